"""Near duplicates, fingerprints, secrets and packing against brute force, with odd rows."""

import hashlib
import itertools
import random
import re
import zlib

import numpy as np
from multisieve import _tokenizer_assets
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from multisieve.llm import configurations, fingerprints, minhash, packing, secrets
from multisieve.llm.common import Scratch
from multisieve.llm.components import connected_components
from multisieve.llm.shingles import shingle_set
from multisieve.llm.tokens import Encoder

SCHEMA = "doc_id long, text string, source string, cls long, row string, key string"


def table(spark, texts, ids=None, source=None):
    rows = [(ids[k] if ids else k, t, source[k] if source else f"s{k}", k, "r", "k") for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


def words_of(text):
    lowered = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall("[^\x20\x09-\x0d]+", lowered)


def set_of(text, width):
    w = words_of(text)
    return {tuple(w[k : k + width]) for k in range(max(1, len(w) - width + 1))} if w else set()


def brute_components(texts, width):
    sets = [set_of(t, width) for t in texts]
    parent = list(range(len(texts)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(texts)):
        for b in range(a):
            n = len(sets[a] & sets[b])
            if n and 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {k: (len(sets[k]), root(k), root(k) == k) for k in range(len(texts))}


def families(seed, groups=6, copies=14):
    rnd = random.Random(seed)
    vocabulary = [f"w{k}" for k in range(400)]
    texts = [None, "", "  \t", "one two", "ONE  two", "x", "É é", "é É"]
    for _ in range(groups):
        base = [rnd.choice(vocabulary) for _ in range(rnd.choice([5, 30, 120]))]
        for _ in range(copies):
            w = list(base)
            for _ in range(rnd.choice([0, 0, 1, 2, 3, 5])):
                w[rnd.randrange(len(w))] = rnd.choice(vocabulary)
            texts.append(" ".join(w))
    texts.append(" ".join(rnd.choice(vocabulary) for _ in range(30_000)))
    return texts


@pytest.mark.parametrize("large", [64, 2])
def test_near_duplicates_equal_brute_force(spark, monkeypatch, large):
    monkeypatch.setattr(minhash, "LARGE_BUCKET", large)
    monkeypatch.setattr(minhash, "BLOCK_SETS", 3)
    texts = families(large)
    got = minhash.near_duplicates(table(spark, texts), width=4).collect()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in got} == brute_components(texts, 4)


def test_near_duplicates_of_repeated_and_null_ids(spark):
    a, b = "a b c d e f g", "h i j k l m n"
    got = minhash.near_duplicates(table(spark, [a, a, b, b, None], [5, 5, 5, None, 2])).collect()
    assert sorted(map(str, ((r["doc_id"], r["component_id"], r["kept"]) for r in got))) == sorted(
        map(str, [(5, 5, True), (5, 5, True), (5, 5, True), (None, 5, False), (2, 2, True)])
    )
    assert minhash.near_duplicates(table(spark, [a]).limit(0)).count() == 0


def test_shingles_of_long_texts_do_not_depend_on_chunks(monkeypatch):
    text = (" ".join(f"word{k % 977}" for k in range(20_000)) + "\n  end").encode()
    whole = shingle_set(text, 5)
    monkeypatch.setattr("multisieve.llm.shingles.CHUNK", 1000)
    assert (shingle_set(text, 5) == whole).all()


def test_spanning_links_find_every_merger():
    import pyarrow as pa

    rnd = random.Random(4)
    base = list(range(100))
    sets = [sorted(set(base) - set(rnd.sample(base, rnd.choice([0, 5, 15]))) | {1000 + 50 * k + j for j in range(rnd.choice([0, 8]))}) for k in range(30)]
    group = pa.table({"cls": list(range(30)), "component": list(range(30)), "block": [k % 2 for k in range(30)], "hashes": pa.array(sets, pa.list_(pa.int64()))})
    us, vs = minhash._spanning_links(group, 80)
    linked = {(a, b) for a in range(30) for b in range(a + 1, 30) if a % 2 != b % 2 and 5 * len(set(sets[a]) & set(sets[b])) >= 4 * len(set(sets[a]) | set(sets[b]))}
    assert set(zip(us, vs, strict=True)) <= linked

    def parts(pairs):
        label = list(range(30))
        for _ in range(30):
            for a, b in pairs:
                label[a] = label[b] = min(label[a], label[b])
        return label

    assert parts(linked) == parts(list(zip(us, vs, strict=True)))


def test_fingerprints_of_neighbours(spark):
    rnd = random.Random(1)
    texts = [None, "", "a", "é" * 7, "x\U0001f600y", *("".join(rnd.choice("abcd é") for _ in range(rnd.choice([3, 50, 700]))) for _ in range(30))]
    ids = [10 * k for k in range(len(texts))]
    got = {r["doc_id"]: r for r in fingerprints.fingerprint_neighbours(table(spark, texts, ids), blocks=5).collect()}
    order = sorted(range(len(texts)), key=lambda k: -ids[k])
    for p, k in enumerate(order):
        text, after = texts[k] or "", texts[order[(p + 1) % len(order)]] or ""
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        row = got[ids[k]]
        assert (row["n_chars"], row["edited_sha256"]) == (len(text), hashlib.sha256(edited.encode()).hexdigest())
        assert row["fingerprint"] == fingerprints.fingerprint(fingerprints.PrefixHashes.of(text))
        assert row["edited_fingerprint"] == fingerprints.fingerprint(fingerprints.PrefixHashes.of(edited))
        assert 0 <= row["near_next"] <= 1 and (row["near_edited"] == 1 or text != edited)
        if len(text) >= 50 and len(edited) == len(text):
            assert row["near_edited"] >= 0.4


def test_fingerprints_of_repeated_ids_one_row_and_none(spark):
    one = fingerprints.fingerprint_neighbours(table(spark, ["abcd"], [3])).first()
    assert one["edited_sha256"] == hashlib.sha256(b"abab").hexdigest() and one["near_next"] == 1
    assert fingerprints.fingerprint_neighbours(table(spark, ["abcd"]).limit(0)).count() == 0
    assert fingerprints.fingerprint_neighbours(table(spark, ["b", "a", "c", "d"], [1, 1, None, 7]), blocks=3).count() == 4


def test_common_extension_by_binary_search():
    a, b = fingerprints.PrefixHashes.of("xxabcdefgh"), fingerprints.PrefixHashes.of("abcdeZgh")
    assert a.common_extension(2, b, 0) == 5 and a.common_extension(0, b, 0) == 0
    assert a.span(2, 5) == b.span(0, 3) and a.span(2, 6) != b.span(1, 5)


def test_likeness_of_copies_and_strangers():
    f = lambda t: fingerprints.fingerprint(fingerprints.PrefixHashes.of(t))
    rnd = random.Random(2)
    text = "".join(rnd.choice("abcdefgh ") for _ in range(3000))
    near = text[:700] + "!" + text[701:2000] + "?" + text[2001:]
    other = "".join(rnd.choice("abcdefgh ") for _ in range(3000))
    assert fingerprints.likeness(f(text), f(near)) > 0.8 > 0.05 > fingerprints.likeness(f(text), f(other))


def slow_spans(text):
    found = []
    for m in re.finditer(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", text, re.I | re.A):
        found += [(m.start(), 0, "assign", m.end())] if len(m[2]) >= 8 else []
    for m in re.finditer(r"AKIA[A-Z0-9]+", text):
        found += [(m.start(), 1, "access", m.end())] if len(m[0]) >= 16 else []
    for m in re.finditer(r"[0-9a-f]+", text):
        found += [(m.start(), 2, "hex", m.end())] if len(m[0]) >= 32 else []
    return ",".join(f"{k}:{s}:{e}" for s, _, k, e in sorted(found))


def test_secret_spans(spark):
    rnd = random.Random(5)
    pieces = ["password=", "PassWD :  '", "api_key\":", "APIKEY=", "token", "secret = ", "AKIA", "ABCDEFGH12345678", "deadbeef" * 4, "é", " ", "x", "\n", "abc12345", "AKIAAKIA", "ſecret=abcdefgh"]
    texts = [None, "", *("".join(rnd.choice(pieces) for _ in range(rnd.randint(1, 25))) for _ in range(200))]
    got = {r["doc_id"]: r for r in secrets.scan_secrets(table(spark, texts)).collect()}
    for k, t in enumerate(texts):
        want = slow_spans(t or "")
        assert got[k]["base_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert [got[k][f"n_{x}"] for x in ("assign", "access", "hex")] == [sum(s.startswith(x) for s in want.split(",")) for x in ("assign", "access", "hex")]
        assert ",".join(s for s in got[k]["spans"].split(",") if not s.startswith("live")) == want


def test_ownership_tells_copied_examples_from_live_keys(spark):
    live, example = "ghp_" + "a1B2" * 9, "ghp_" + "Zz9Y" * 9
    texts = [f"key {example} end" for _ in range(6)] + [f"mine {live}", "nothing here"]
    got = {r["doc_id"]: r for r in secrets.scan_secrets(table(spark, texts)).collect()}
    assert got[6]["spans"] == f"live:5:{5 + len(live)}" and got[0]["spans"] == "" and got[0]["n_example"] == 1
    cleaned = {r["doc_id"]: r["text"] for r in secrets.redact(table(spark, texts)).collect()}
    assert cleaned[6] == "mine [SECRET]" and cleaned[0] == texts[0] and cleaned[7] == texts[7]
    assert secrets.scan_secrets(table(spark, texts).limit(0)).count() == 0


def pem(seed, lines=3, last=9, eol="\n", kind="RSA PRIVATE KEY", fields=""):
    rnd = random.Random(seed)
    body = ["".join(rnd.choice("ABCDEFGHabcdefgh0123456789+/") for _ in range(n)) for n in [64] * lines + [last]]
    return eol.join([f"-----BEGIN {kind}-----{fields}", *body[:-1], body[-1] + "=", f"-----END {kind}-----"])


def test_private_keys_are_whole_and_owned_by_their_bodies(spark):
    shared = pem(99)
    blocks = [pem(k) for k in range(6)] + [pem(10, lines=0, last=12), pem(11, eol="\\n"), pem(12, eol=" "), pem(13, fields="\nProc-Type: 4,ENCRYPTED\nDEK-Info: AES-128-CBC,0A1B\n")]
    blocks += ["\n".join(pem(14).split("\n")[:-1]), pem(15, kind="OPENSSH PRIVATE KEY", eol="\r\n")]
    texts = [f"before é {b}\nafter it" for b in blocks] + [f"like {shared} this" for _ in range(5)]
    texts += [f"secret: {pem(16)} end", "a line -----BEGIN PRIVATE KEY----- and then -----END PRIVATE KEY----- in prose"]
    got = {r["doc_id"]: r["text"] for r in secrets.redact(table(spark, texts)).collect()}
    for k in range(len(blocks)):
        assert got[k] == "before é [SECRET]\nafter it", k
    assert [got[len(blocks) + k] for k in range(5)] == texts[len(blocks) : len(blocks) + 5]
    assert got[len(blocks) + 5] == "[SECRET] end" and got[len(blocks) + 6] == "a line [SECRET] and then -----END PRIVATE KEY----- in prose"


def test_redaction_of_overlaps_nulls_and_repeated_ids(spark):
    key = "0123456789abcdef" * 2
    texts = [f"é token = {key}", None, f"{key} and password: hunter2hunter2!", "clean"]
    out = secrets.redact(table(spark, texts, [1, 2, 1, 1])).orderBy("cls")
    assert [r["text"] for r in out.collect()] == ["é [SECRET]", None, "[SECRET] and [SECRET]!", "clean"]
    assert out.columns == table(spark, texts).columns


PATH = str(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_encoder_equals_the_tokenizer():
    rnd = random.Random(3)
    letters = "ab 'st\n\t  \réÉ9 1.,!?<|endoftext|>½²中x'll 've__-\x1c\x85\xa0ÿĀжÑあ가—…"
    e = Encoder(PATH)
    for _ in range(3000):
        text = "".join(rnd.choice(letters) for _ in range(rnd.randint(0, 30)))
        for _ in range(2):
            assert np.frombuffer(e.encode(text), "<u4").tolist() == e.tokenizer.encode(text, add_special_tokens=False).ids


def test_packing_round_trip(spark):
    rnd = random.Random(6)
    texts = [None, "", *(" ".join(rnd.choice(["alpha", "beta", "gamma!", "é"]) for _ in range(rnd.choice([1, 5, 30, 200]))) for _ in range(80))]
    capacity = 64
    rows = packing.pack(table(spark, texts, [k % 70 for k in range(82)]), PATH, capacity=capacity).collect()
    e = Encoder(PATH)
    want = []
    for k, t in enumerate(texts):
        raw = e.encode(t or "") + b"\0\0\0\0"
        n = len(raw) // 4
        starts = [0, *range(n % capacity or capacity, n, capacity)]
        for p, s in enumerate(starts):
            stop = starts[p + 1] if p + 1 < len(starts) else n
            want.append((k % 70, p, s, stop - s, zlib.crc32(raw[4 * s : 4 * stop])))
    assert sorted((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in rows) == sorted(want)
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for seq in by.values():
        at = 0
        for offset, length in sorted(seq):
            assert offset == at
            at += length
        assert at <= capacity
    assert packing.pack(table(spark, texts).limit(0), PATH).count() == 0


def best_fit_decreasing(histogram, capacity):
    plain = configurations.Bins(capacity)
    for s in sorted(histogram, reverse=True):
        plain.best_fit(s, histogram[s])
    return sum(t for _, t in plain.groups())


def held_by(plan, capacity):
    held: dict[int, int] = {}
    for content, times in plan.groups:
        assert times > 0 and sum(s * c for s, c in content) <= capacity
        for s, c in content:
            held[s] = held.get(s, 0) + c * times
    return held


@pytest.mark.parametrize("seed", range(4))
def test_plan_holds_the_histogram_and_is_tight(seed):
    rnd = random.Random(seed)
    histogram = {rnd.randint(1, 100): rnd.choice([1, 3, 500]) for _ in range(40)}
    plan = configurations.plan(histogram, 100)
    assert held_by(plan, 100) == histogram
    assert plan.sequences <= best_fit_decreasing(histogram, 100) * 1.01 + 1
    assert plan.sequences >= plan.dual_bound - 1e-6 >= sum(s * n for s, n in histogram.items()) / 100 - 1e-3
    assert plan.configured >= 0.9


@pytest.mark.parametrize("times", [1, 50])
def test_rounded_configurations_hold_the_documents(times):
    encoder = Encoder(PATH)
    histogram: dict[int, int] = {}
    for text in pq.read_table("/root/testdata/sf0.01/documents.parquet")["text"].to_pylist():
        for _, length in packing.cut(len(encoder.encode(text or "")) // 4 + 1, packing.CAPACITY):
            histogram[length] = histogram.get(length, 0) + times
    plan = configurations.plan(histogram, packing.CAPACITY)
    assert held_by(plan, packing.CAPACITY) == histogram
    assert plan.configured >= 0.9
    assert plan.sequences <= best_fit_decreasing(histogram, packing.CAPACITY)
    assert plan.program_value <= 1.01 * plan.dual_bound


@pytest.mark.parametrize("histogram, want", [({}, 0), ({5: 0}, 0), ({1: 250}, 3), ({60: 7}, 7), ({100: 4}, 4), ({70: 5, 30: 5}, 5)])
def test_plan_of_plain_histograms(histogram, want):
    assert configurations.plan(histogram, 100).sequences == want


def test_knapsack_pricing():
    rng = np.random.default_rng(5)
    lengths = np.array([3, 5, 7])
    for values in (np.array([0.31, 0.5, 0.9]), rng.random(3), rng.random(3)):
        best = configurations.knapsack(values, lengths, 13)
        for room in range(14):
            fits = (c for c in itertools.product(range(5), repeat=3) if np.dot(c, lengths) <= room)
            assert best[room] == pytest.approx(max(np.dot(c, values) for c in fits))
    assert configurations.complete(2, configurations.knapsack(np.array([0.31, 0.5, 0.9]), lengths, 13), np.array([0.31, 0.5, 0.9]), lengths, np.array([9, 9, 9]), 0.0, rng) == {2: 1, 0: 2}


def test_extra_columns_do_not_clash(spark):
    df = table(spark, ["a b c d e"]).withColumn("component", F.lit(1)).withColumn("length", F.lit("x")).withColumn("block", F.lit(2))
    assert minhash.near_duplicates(df).count() == packing.pack(df, PATH).count() == fingerprints.fingerprint_neighbours(df).count() == 1


@pytest.mark.parametrize("shape", ["star", "chain", "random", "empty"])
def test_components_equal_union_find(spark, shape):
    rnd = random.Random(5)
    links = {
        "star": [(7, k) for k in range(300)] + [(k, k + 1) for k in range(400, 420)] + [(7, 7), (9, 7)],
        "chain": [(k, k + 1) for k in range(-30, 60)],
        "random": [(rnd.randint(0, 400), rnd.randint(0, 400)) for _ in range(250)],
        "empty": [],
    }[shape]
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for u, v in links:
        if u != v:
            a, b = root(u), root(v)
            parent[max(a, b)] = min(a, b)
    got = connected_components(spark.createDataFrame(links, "u long, v long"), Scratch(spark)).collect()
    assert len(got) == len(set(got)) and {tuple(r) for r in got} == {(x, root(x)) for x in parent}
