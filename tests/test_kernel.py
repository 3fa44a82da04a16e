"""The sieve and every baseline against brute force, on texts without Spark."""

import random

import numpy as np
import pytest

from multisieve.engines import lanes
from multisieve.engines.automaton import LAYOUTS, Automaton
from multisieve.engines.bloom import FeedForwardBloom
from multisieve.engines.skipping import BlockShift, QGramBackward
from multisieve.patterns import Pattern, PatternSet, fold
from multisieve.plans.bitmap import WindowBitmap
from multisieve.plans.sieve import SieveConfig, SievePlan
from multisieve.plans.tiers import TierSpec
from multisieve.plans.verify import BucketMarks, keys_at
from multisieve.streaming.flows import flow_step

ALPHABETS = (b"ab", b"aBb%", bytes(range(97, 123)), bytes(range(256)))


def laid_out(rows):
    return np.frombuffer(b"".join(rows), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in rows])]).astype(np.int64)


def brute(patterns, rows):
    out = set()
    for r, text in enumerate(rows):
        for pid, raw, nocase in patterns:
            a, b = (fold(text), fold(raw)) if nocase else (text, raw)
            at = a.find(b)
            while at >= 0:
                out.add((r, at, pid))
                at = a.find(b, at + 1)
    return out


def drawn(rnd, lengths=(1, 2, 3, 4, 5, 7, 8, 9, 12, 20), most=150):
    letters = rnd.choice(ALPHABETS)
    rows = [bytes(rnd.choice(letters) for _ in range(rnd.choice([0, 1, 2, 5, 40, 200]))) for _ in range(rnd.randint(0, 6))]
    patterns = []
    for k in range(rnd.choice([0, 1, 3, 20, most])):
        source = rnd.choice(rows) if rows and rnd.random() < 0.6 else bytes(rnd.choice(letters) for _ in range(50))
        n = rnd.choice(lengths)
        s = rnd.randint(0, max(0, len(source) - n))
        patterns.append((k, source[s : s + n] or b"a", rnd.random() < 0.2))
    return patterns, rows


def found(engine, rows):
    row, start, entry = engine.scan(*laid_out(rows))
    out = [(int(a), int(b), pid) for a, b, c in zip(row, start, entry, strict=True) for pid in engine.patterns.pids[c]]
    assert len(out) == len(set(out))
    return set(out)


@pytest.mark.parametrize("seed", range(6))
def test_sieve_equals_brute_force_under_every_setting(seed):
    rnd = random.Random(seed)
    for _ in range(50):
        patterns, rows = drawn(rnd)
        config = SieveConfig(
            width=rnd.choice([1, 2, 3]), tiers=TierSpec.powers_of_two(rnd.randint(1, 5)), offset_rule=rnd.choice(["first", "min_bits"]),
            tail_rule=rnd.choice(["greedy_bits", "sequential"]), order=rnd.choice(["bits_asc", "declared"]), progressive=rnd.random() < 0.7,
            two_stage=rnd.random() < 0.7, crowd_threshold=rnd.choice([1, 8]), table=rnd.choice(["sorted", "hash"]),
            one_byte=rnd.choice(["shared", "split"]), block_bytes=rnd.choice([7, 64, 1 << 18]), pair_budget=rnd.choice([5, 1 << 20]),
        )
        assert found(SievePlan.compile(patterns, config), rows) == brute(patterns, rows)


@pytest.mark.parametrize("seed", range(4))
def test_baselines_equal_brute_force(seed, monkeypatch):
    rnd = random.Random(100 + seed)
    for _ in range(25):
        patterns, rows = drawn(rnd, rnd.choice([(1, 2, 3, 5, 9, 20), (3, 5, 20, 40), (2, 5)]), 20)
        own = rnd.choice([3, 50, 2048])
        monkeypatch.setattr(lanes.Lanes.__init__, "__defaults__", (0, own))
        ready, want = PatternSet.of(patterns), brute(patterns, rows)
        for engine in [*(Automaton(ready, x) for x in LAYOUTS), BlockShift(ready), FeedForwardBloom(ready, window=8, min_long=8, bits=1 << 12)]:
            assert found(engine, rows) == want
        longer = {m for m in want if len(dict((a, b) for a, b, _ in patterns)[m[2]]) > 1}
        assert found(QGramBackward(ready), rows) == longer


@pytest.mark.parametrize("load", [0.1, 1.0, 8.0])
def test_hash_slots_that_hold_other_keys_equal_brute_force(load):
    rnd = random.Random(11)
    for n in (1, 2, 4, 8, 12):
        patterns = [(k, bytes(rnd.choice(b"abcdef") for _ in range(n)), False) for k in range(40)]
        rows = [bytes(rnd.choice(b"abcdefgh") for _ in range(20_000)), b"".join(p for _, p, _ in patterns)]
        for two_stage in (False, True):
            config = SieveConfig(progressive=False, two_stage=two_stage, crowd_threshold=1, table="hash", load=load)
            assert found(SievePlan.compile(patterns, config), rows) == brute(patterns, rows)


@pytest.mark.parametrize("direct", [0, 64])
def test_crowded_buckets_of_long_strings_equal_brute_force(direct, monkeypatch):
    monkeypatch.setattr(BucketMarks, "DIRECT", direct)
    rnd = random.Random(9)
    for _ in range(20):
        heads = [bytes(rnd.choice(b"abB") for _ in range(rnd.choice([1, 2, 4, 8]))) for _ in range(4)]
        patterns = [(k, rnd.choice(heads) + bytes(rnd.choice(b"abB") for _ in range(rnd.randint(0, 12))), rnd.random() < 0.2) for k in range(150)]
        rows = [b"".join(rnd.choice(patterns)[1] for _ in range(30)) for _ in range(3)]
        assert found(SievePlan.compile(patterns, SieveConfig(crowd_threshold=rnd.choice([1, 3]))), rows) == brute(patterns, rows)


def test_half_sharing_strings_pass_the_bitmaps_and_fail_verification():
    plan = SievePlan.compile([(0, "AABB"), (1, "CCDD")])
    stats = {}
    row, _, _ = plan.scan(*laid_out([b"AADD"]), stats)
    assert len(row) == 0 and stats["verify"] == 1 and stats["hits"] == 0


def test_six_letter_word_is_found_in_the_four_to_seven_tier():
    plan = SievePlan.compile(["attack"])
    assert plan.tiers[0].shortest == 4
    assert found(plan, [b"GET /attack.php"]) == {(0, 5, 0)}


@pytest.mark.parametrize(
    ("patterns", "text", "starts"),
    [
        (["aa"], b"aaaa", {0, 1, 2}),
        (["%"], b"100%", {3}),
        (["abc"], b"abc", {0}),
        (["abcd"], b"abc", set()),
        (["é"], "né é".encode(), {1, 4}),
    ],
)
def test_small_cases(patterns, text, starts):
    assert {s for _, s, _ in found(SievePlan.compile(patterns), [text])} == starts


def test_matches_never_cross_rows_and_duplicates_keep_all_ids():
    plan = SievePlan.compile([(7, "ab"), (9, "ab"), (3, "b")])
    assert found(plan, [b"a", b"b", b"ab"]) == {(1, 0, 3), (2, 0, 7), (2, 0, 9), (2, 1, 3)}


def test_no_patterns_no_rows_and_bad_input():
    assert found(SievePlan.compile([]), [b"abc"]) == set()
    assert found(SievePlan.compile(["a"]), []) == set()
    with pytest.raises(ValueError):
        Pattern(0, b"")
    with pytest.raises(ValueError):
        TierSpec((1, 4, 4))


def test_bitmap_bits():
    assert WindowBitmap.from_fragments([(b"ab", False)]).bits == 1
    assert WindowBitmap.from_fragments([(b"a", False)]).bits == 256
    assert WindowBitmap.from_fragments([(b"a", True)]).bits == 512
    assert WindowBitmap.from_fragments([(b"a1", True)]).bits == 2
    assert WindowBitmap.from_fragments([(b"ab", True)]).bits == 4
    assert WindowBitmap.from_fragments([(b"a", False)], 3).bits == 65536
    assert len(WindowBitmap(2).packed) == 8192


def test_offset_rules_and_survivors_shrink():
    rnd = random.Random(3)
    words = ["".join(rnd.choice("abcdef") for _ in range(rnd.randint(8, 14))) for _ in range(200)]
    text = [" ".join(rnd.choice(words) for _ in range(300)).encode()]
    first = SievePlan.compile(words, SieveConfig(offset_rule="first"))
    least = SievePlan.compile(words, SieveConfig(offset_rule="min_bits"))
    assert least.initial.bits <= first.initial.bits
    counts = {}
    for tails in ((0, 0, 0, 0), (0, 0, 1, 1), (0, 0, 1, 3)):
        stats = {}
        SievePlan.compile(words, SieveConfig(tails=tails)).scan(*laid_out(text), stats)
        counts[tails] = stats["verify"]
        assert stats["windows"] >= stats["pass_init"] and stats["pass_tier"] >= stats["pass_tail"] >= stats["hits"]
    assert list(counts.values()) == sorted(counts.values(), reverse=True)


def test_crowded_bucket_answers_alike_and_second_stage_cuts_pairs():
    strings = ["http" + "".join(chr(97 + (k * j) % 26) for j in range(1, 1 + k % 41)) for k in range(200)]
    strings = list(dict.fromkeys(strings))
    text = [("x".join(strings)).encode()]
    one, two = (SievePlan.compile(strings, SieveConfig(two_stage=t)) for t in (False, True))
    assert found(one, text) == found(two, text) == brute([(k, s.encode(), False) for k, s in enumerate(strings)], text)
    assert any(t.sub for t in two.tables) and not any(t.sub for t in one.tables)


@pytest.mark.parametrize("direct", [0, 64])
def test_every_crowded_bucket_has_its_own_bitmaps(direct, monkeypatch):
    monkeypatch.setattr(BucketMarks, "DIRECT", direct)
    heads = {"http": "abcd", "host": "wxyz"}
    strings = [f"{head}{x}{y}{end}" for head, letters in heads.items() for x in letters for y in letters for end in ("t", "")]
    plan = SievePlan.compile(strings)
    (table,) = plan.tables
    assert len(table.crowded) == 2 and len(table.lookup.flat) == 0
    text, _ = laid_out([b"httpab.." + b"httpwx.." + bytes(8)])
    starts = np.array([0, 8])
    bucket = np.searchsorted(table.crowded, keys_at(text, starts, 4))
    offset, marks = table.sub.marks[0]
    passed = marks.probe(bucket, keys_at(text, starts + 4 + offset, 2))
    assert passed[0] and not passed[1]
    rows = ["x".join(strings).encode(), b"httpwxt hostabt", b"hostwx", b"httpab"[:5]]
    assert found(plan, rows) == brute([(k, x.encode(), False) for k, x in enumerate(strings)], rows)


def test_plan_file_diff_and_footprint(tmp_path):
    old, new = SievePlan.compile([(1, "abcd"), (2, "x")]), SievePlan.compile([(1, "abcd"), (3, "yz")])
    assert new.diff(old) == {"added": [3], "dropped": [2]}
    new.save(str(tmp_path / "plan"))
    again = SievePlan.load(str(tmp_path / "plan"))
    assert again.fingerprint == new.fingerprint != old.fingerprint
    assert found(again, [b"abcdyz"]) == {(0, 0, 1), (0, 4, 3)}
    assert new.footprint()["initial"] == 8192 and Automaton(new.patterns).footprint()["transitions"] >= 7 * 1024


@pytest.mark.parametrize("seed", range(5))
def test_flow_steps_equal_one_scan_in_any_order(seed):
    rnd = random.Random(seed)
    for _ in range(30):
        patterns, _ = drawn(rnd, most=20)
        plan = SievePlan.compile(patterns)
        packets = [bytes(rnd.choice(b"abB%") for _ in range(rnd.randint(0, 9))) for _ in range(rnd.randint(1, 12))]
        order = list(enumerate(packets))
        if rnd.random() < 0.5:
            rnd.shuffle(order)
        state, got = None, []
        while order:
            n = rnd.randint(1, 3)
            state, some = flow_step(plan, state, order[:n])
            got += some
            order = order[n:]
        whole = {(p, s) for _, s, p in found(plan, [b"".join(packets)])}
        assert len(got) == len(set(got)) and {(p, s) for p, s, _ in got} == whole


def test_flow_flush_gives_up_a_gap():
    plan = SievePlan.compile(["ab"])
    state, got = flow_step(plan, None, [(1, b"ab")])
    assert not got and state[3]
    _, got = flow_step(plan, state, [], flush=True)
    assert [(p, s) for p, s, _ in got] == [(0, 0)]
