"""Url filter, nearest neighbours, main text, toxicity, mixing, quality and the pipeline."""

import random
import time

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from multisieve.llm import ann, htmltext, linear, mixing, quality, toxicity, urlfilter
from multisieve.llm.common import Scratch, join_facts, load

RULES = {"com/": "allow", "example.com/en/": "block", "www.example.com/en/": "allow", "net/es/": "block", "net/fr/": "block"}


def slow_rule(host, path):
    fits = [r for r in RULES if (host == r.split("/", 1)[0] or host.endswith("." + r.split("/", 1)[0])) and path.startswith("/" + r.split("/", 1)[1])]
    return max(fits, key=len) if fits else None


def test_urls_follow_the_longest_rule(spark):
    urls = [
        None, "", "no scheme", "http://Example.COM/en/1?x#y", "https://www.example.com/en/", "http://a.www.example.com/en/x", "ftp://x.net/es/", "x://net/fr/1", "http://notexample.com/en/",
        "http://x.com", "http://x.com?/en/", "http://x.com#a", "http://é.net/fr/é", "http://a://b.com/", "http://cheap-pills.example.org/en/1", "http://library.example.org/en/1", "://com/",
    ]
    got = urlfilter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumn("host", F.lit("clash"))).collect()
    for r in got:
        url = urls[r["page_id"]] or ""
        host = path = ""
        if "://" in url:
            rest = url.split("://", 1)[1]
            cut = next((k for k, c in enumerate(rest) if c in "/?#"), len(rest))
            host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:cut])
            tail = rest[cut:]
            path = tail[: next((k for k, c in enumerate(tail) if c in "?#"), len(tail))]
        assert (r["host"], r["path"], r["rule"]) == (host, path, slow_rule(host, path))
        if r["rule"]:
            assert r["verdict"] == RULES[r["rule"]]
    verdicts = {r["page_id"]: r["verdict"] for r in got}
    assert verdicts[14] == "block" and verdicts[15] == verdicts[0] == verdicts[2] == "allow"
    assert urlfilter.judge_urls(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_url_model_on_held_out_words():
    rows = urlfilter.seed_urls()
    rnd = random.Random(1)
    rnd.shuffle(rows)
    w = urlfilter.train(rows[:300])
    right = [(urlfilter.score(w, h, p) >= 0.5) == bool(y) for h, p, y in rows[300:]]
    assert sum(right) / len(right) > 0.9


UNSEEN_GOOD = "kitchen geology hospital gallery painting dentist airport bridge chess pottery fishing choir river bakery".split()
VARIANTS = "casinos pokerstars bestpills lotteries cheaploans replicas torrents jackpots betting24 spamfarm pharmacy24 slotsfun".split()


def test_url_model_on_words_it_has_not_seen(spark):
    weights = urlfilter.train(urlfilter.seed_urls())
    known = {w for w in (*urlfilter.WANTED, *urlfilter.UNWANTED)}
    assert not known & {*UNSEEN_GOOD, *VARIANTS}
    shapes = ("{}.example.org", "www.{}.net", "{}.org")
    good = [urlfilter.score(weights, s.format(w), "/about/") < 0.8 for w in UNSEEN_GOOD for s in shapes]
    bad = [urlfilter.score(weights, s.format(w), "/") >= 0.8 for w in VARIANTS for s in shapes]
    assert sum(good) / len(good) >= 0.9 and sum(bad) / len(bad) >= 0.9
    both = [urlfilter.score(weights, h, "/") >= 0.8 for h in ("casino-win.org", "www.casino-win.org")]
    assert both == [True, True]


def test_url_model_learns_from_a_table(spark):
    pages = spark.createDataFrame([(1, "http://zebra-park.org/a"), (2, "http://lemon-tart.org/a"), (3, None)], "page_id long, url string")
    table = spark.createDataFrame(
        [(f"http://zebra{k}.org/", 1) for k in range(20)] + [(f"http://lemon{k}.org/", 0) for k in range(20)] + [(None, 1), ("http://x.org/", None)], "url string, unwanted int"
    )
    got = {r["page_id"]: r["verdict"] for r in urlfilter.judge_urls(pages, labelled=table).collect()}
    assert got == {1: "block", 2: "allow", 3: "allow"}
    assert {r["verdict"] for r in urlfilter.judge_urls(pages, labelled=table.limit(0)).collect()} == {"allow"}


def test_recall_and_answers_with_clashing_columns_and_repeated_ids(spark):
    rows = [(k // 2, [float(k % 7), 1.0, float(k % 3)], "x", 1) for k in range(80)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, leaf string, ask int")
    got = ann.nearest(df, is_query=F.pmod("id", F.lit(20)) == 0, k=5).collect()
    assert {r["query_id"] for r in got} == {0, 20}
    for q in (0, 20):
        mine = sorted((r["rank"], r["score"]) for r in got if r["query_id"] == q)
        assert [r for r, _ in mine] == list(range(1, len(mine) + 1)) and [s for _, s in mine] == sorted((s for _, s in mine), reverse=True)
        assert q not in {r["vec_id"] for r in got if r["query_id"] == q}


def brute_nearest(rows, k):
    ok = {i: np.array(v, float) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    out = {}
    for q in (i for i in ok if i % 20 == 0):
        scored = sorted((-float(ok[q] @ v), i) for i, v in ok.items() if i != q)
        out[q] = [i for _, i in scored[:k]]
    return out


def test_nearest_of_odd_vectors_and_ties(spark):
    rnd = random.Random(2)
    rows = [(k, [float(rnd.randint(-2, 2)) for _ in range(4)]) for k in range(300)]
    rows += [(400, None), (420, [0.0] * 4), (440, [float("nan")] * 4), (460, [None, 1.0, 1.0, 1.0]), (480, [float("inf")] * 4), (500, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("label", F.lit(1))
    got = ann.nearest(df, is_query=F.pmod("id", F.lit(20)) == 0, k=20, visit=1.0, leaf_rows=40).collect()
    want = brute_nearest([r for r in rows if r[1] is None or len(r[1]) == 4], 20)
    ours: dict = {}
    for r in sorted(got, key=lambda r: (r["query_id"], r["rank"])):
        ours.setdefault(r["query_id"], []).append(r["vec_id"])
    assert ours == want
    assert ann.nearest(df.limit(0), is_query=F.lit(True)).count() == 0


def test_nearest_of_one_common_vector(spark):
    df = spark.range(100).select(F.col("id").alias("vec_id"), F.array(F.lit(1.0), F.lit(0.5)).alias("embedding"))
    got = ann.nearest(df, is_query=F.pmod("id", F.lit(20)) == 0).collect()
    assert len(got) == 5 * 20
    assert [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"]) if r["query_id"] == 0] == list(range(1, 21))


def test_recall_on_the_given_vectors(spark, sf_dir):
    df = load(spark, sf_dir, "embeddings")
    got: dict = {}
    for r in ann.nearest(df, is_query=F.pmod("id", F.lit(20)) == 0).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    want = brute_nearest([(r["vec_id"], r["embedding"]) for r in df.collect()], 20)
    assert np.mean([len(got[q] & set(v)) / len(v) for q, v in want.items()]) >= 0.9


def test_recall_with_deeper_trees(spark):
    df = load(spark, "/root/testdata/sf0.1", "embeddings")
    got: dict = {}
    for r in ann.nearest(df, is_query=F.pmod("id", F.lit(20)) == 0).collect():
        got.setdefault(r["query_id"], set()).add(r["vec_id"])
    want = brute_nearest([(r["vec_id"], r["embedding"]) for r in df.collect()], 20)
    assert len(want) == 100 and np.mean([len(got[q] & set(v)) / len(v) for q, v in want.items()]) >= 0.9


ARTICLE = "A sentence of real text that goes on about its subject for a while, as articles do. " * 3


@pytest.mark.parametrize(
    ("page", "want"),
    [
        (None, ""),
        ("", ""),
        ("plain words", "plain words"),
        (f"<html><body><nav><a href='/'>Home</a></nav><article><h1>T &amp; U</h1><p>{ARTICLE}<p>Short<br>one.</article><footer>c</footer>", f"T & U\n{ARTICLE.strip()}\nShort one."),
        (f"<body><div class='sidebar'><p>{ARTICLE}</p></div><div id=main-col><p>{ARTICLE}</p><ul><li>a<li>b</ul></div><div class='comments'><p>{ARTICLE}</p></div></body>", f"{ARTICLE.strip()}\na\nb"),
        (f"<article><p>{ARTICLE}</p><div class='ad'>Buy</div><script>var x='</p>';</script><aside>See</aside><form><p>in</p></form><p>End&nbsp;&#33;</p></article>", f"{ARTICLE.strip()}\nEnd !"),
        (f"<main><section><p>{ARTICLE}</p></section><section><p>tail</p></section></main>", f"{ARTICLE.strip()}\ntail"),
        ("<p title='a > b'>x</p><!-- <p>no</p> --><style>p{}</style>", "x"),
    ],
)
def test_main_text(page, want):
    assert htmltext.main_text(page) == want


SHORT = "<p>A short note.</p>"


@pytest.mark.parametrize(
    ("page", "want"),
    [
        (f"<body><nav>n</nav><div class='content with-sidebar'><p>{ARTICLE}</p><div class='sidebar'>{SHORT}</div></div></body>", ARTICLE.strip()),
        (f"<body><article class='post comments-open'><p>{ARTICLE}</p><section id='related-work'><h2>Related work</h2><p>Others did it.</p></section></article></body>", f"{ARTICLE.strip()}\nRelated work\nOthers did it."),
        (f"<body><div class='widget'><article><p>{ARTICLE}</p></article></div><div class='comments'><article class='comment'><p>{ARTICLE * 9}</p></article></div></body>", ARTICLE.strip()),
        (f"<body><div class='promo'><p>{ARTICLE}</p></div><div class='banner'><p>{ARTICLE}</p></div></body>", f"{ARTICLE.strip()}\n{ARTICLE.strip()}"),
        (f"<body><article><p>{ARTICLE}</p><section class='related-posts'><h2>More</h2><a href='/'>One</a> <a href='/'>Two more</a></section></article></body>", ARTICLE.strip()),
    ],
)
def test_class_words_do_not_cut_the_content(page, want):
    assert htmltext.main_text(page) == want


def test_pages_table(spark):
    df = spark.createDataFrame([(1, "u", None), (2, None, "<p>é  x</p>"), (2, None, "<p>é  x</p>")], "page_id long, url string, html string").withColumn("text", F.lit(0))
    got = sorted(map(str, map(tuple, htmltext.extract_text(df).collect())))
    assert got == sorted(map(str, [(1, "u", "", 0), (2, None, "é x", 3), (2, None, "é x", 3)]))
    assert htmltext.extract_text(df.limit(0)).count() == 0


def test_density_falls_with_links():
    assert htmltext.density(1000, 10, 0, 0, 0.1) > htmltext.density(1000, 10, 500, 5, 0.1) > htmltext.density(1000, 10, 900, 9, 0.1)
    assert htmltext.density(0, 3, 0, 0, 0.0) == 0


def labelled_docs(spark, n=400):
    rnd = random.Random(3)
    clean = [f"word{k}" for k in range(300)]
    docs, labels = [], []
    for k in range(n):
        w = [rnd.choice(clean) for _ in range(40)]
        toxic, junk = k % 5 == 0, k % 4 == 0
        if toxic:
            w[rnd.randrange(40)] = rnd.choice(["idiotic", "idiots", "moron", "scum"])
        if junk:
            w = [x + "***" for x in w]
        docs.append((k, " ".join(w), "en", f"s{k % 7}"))
        labels.append((k, int(not junk), int(toxic)))
    docs += [(1000, None, None, None), (1001, "", "en", "s0"), (1001, "", "en", "s0"), (1002, "Idiot " + "calm " * 50, "en", "s1")]
    return spark.createDataFrame(docs, "doc_id long, text string, lang string, source string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_toxicity_chain(spark):
    docs, labels = labelled_docs(spark)
    got = {r["doc_id"]: r for r in toxicity.score_toxicity(docs.withColumn("toxic", F.lit("clash")), labels).collect()}
    right = [got[k]["toxic"] == (k % 5 == 0) for k in range(400)]
    assert sum(right) / 400 > 0.97
    assert not got[1000]["toxic"] and not got[1001]["toxic"] and len(got) == 403
    none = toxicity.score_toxicity(docs, labels.limit(0)).collect()
    assert not any(r["toxic"] for r in none)
    assert toxicity.score_toxicity(docs.limit(0), labels).count() == 0


def test_chain_trains_on_out_of_fold_predictions():
    rnd = np.random.default_rng(1)
    lists = [np.unique(rnd.integers(0, 50, 6)) for _ in range(300)]
    y0 = np.array([7 in x for x in lists], float)
    x = linear.Sparse.of(lists, toxicity.WIDTH)
    links, held = toxicity.train_chain(x, np.column_stack([y0, y0]), np.arange(300) % toxicity.FOLDS)
    assert held.shape == (300, 2) and len(links[1].v) == 1 and links[1].v[0] > 0
    assert ((held[:, 1] >= 0.5) == (y0 > 0)).mean() > 0.95


def test_mixing_meets_its_targets_and_equals_plain_descent(spark, sf_dir):
    docs, labels = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    weights = {"en": 0.5, "de": 0.2, "fr": 0.2, "es": 0.1}
    rows = mixing.mix(docs, labels, weights).collect()
    p = np.array([[r[f"p_{d}"] for d in sorted(weights)] for r in rows])
    t, rate = np.array([r["tokens"] for r in rows], float), np.array([r["rate"] for r in rows])
    totals = (rate * t) @ p
    assert np.allclose(totals / t.sum(), [weights[d] for d in sorted(weights)], atol=2e-3) and (rate >= 0).all()
    assert np.allclose(p.sum(axis=1), 1)
    plain, now = (t[:, None] * p).sum(axis=0), np.ones(len(t))
    target = np.array([weights[d] for d in sorted(weights)]) * t.sum()
    for _ in range(mixing.ITERATIONS):
        gap = (now * t) @ p - target
        if abs(gap).max() <= mixing.TOLERANCE * target.sum():
            break
        now = np.clip(now - (p @ (gap / plain) + mixing.PULL * (now - 1)), 0, 20)
    assert np.allclose(now, rate, atol=1e-6)
    assert all(abs(r["copies"] - r["rate"]) < 1 for r in rows)


def test_mixing_odd_rows_and_native_plan(spark):
    docs, labels = labelled_docs(spark, 60)
    docs = docs.withColumn("rate", F.lit("clash"))
    assert mixing.mix(docs, labels, {"en": 1, "xx": 1}).count() == 64
    assert mixing.mix(docs.limit(0), labels, {"en": 1}).count() == mixing.mixed_documents(docs.limit(0), labels, {"en": 1}).count() == 0
    out = mixing.mixed_documents(docs, labels, {"en": 1})
    assert out.columns == docs.columns and out.count() >= 64
    plan = out._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))


@pytest.mark.parametrize("scarce", [2, 6])
def test_mixing_meets_targets_of_scarce_domains(spark, scarce):
    rnd = random.Random(7)
    rows = [(k, " ".join(rnd.choice("abcdefgh" if k >= scarce else "pqrstuvw") * 3 for _ in range(30)), "en" if k >= scarce else "de") for k in range(1000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    labels = docs.select("doc_id", F.lit(1).alias("quality"))
    gaps: dict = {}
    got = mixing.mix(docs, labels, {"en": 0.85, "de": 0.15}, gaps=gaps).collect()
    total = sum(r["rate"] * r["tokens"] * r["p_de"] for r in got)
    assert total == pytest.approx(0.15 * 30_000, rel=0.01) and max(r["rate"] for r in got) > 24
    assert gaps["de"] == pytest.approx(total - 4500, abs=1)
    gaps = {}
    out = mixing.mixed_documents(docs, labels, {"en": 0.85, "de": 0.15}, gaps=gaps).groupBy("lang").count().collect()
    n = {r["lang"]: r["count"] for r in out}
    assert n["en"] >= 1000 - scarce and n["de"] / (n["de"] + n["en"]) == pytest.approx(0.15, abs=0.01)
    capped: dict = {}
    mixing.mix(docs, labels, {"en": 0.85, "de": 0.15}, high=20.0, gaps=capped)
    assert capped["de"] < -0.1 * 4500


def test_quality_keeps_good_and_shrinks_sites(spark):
    docs, labels = labelled_docs(spark)
    got = {r["doc_id"]: r for r in quality.score_quality(docs.withColumn("keep", F.lit(0)), labels).collect()}
    right = [got[k]["keep"] == (k % 4 != 0) for k in range(400)]
    assert sum(right) / 400 > 0.97 and len(got) == 403
    assert all(0 <= r["path_share"] <= 1 for r in got.values())
    assert quality.score_quality(docs.limit(0), labels).count() == 0
    assert quality.score_quality(docs, labels.limit(0)).count() == 404


def test_quality_shrinkage_against_plain_sums(spark):
    rnd = random.Random(8)
    rows = [(k % 50, " ".join(rnd.choice(["fine", "text", "$$", "buy", "now!"]) for _ in range(rnd.randint(0, 20))), rnd.choice(["a", "b", "c", None]), rnd.choice(["x", "y", None])) for k in range(120)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(30)], "doc_id long, quality int")
    got = quality.score_quality(docs, labels).collect()
    assert len(got) == len(rows)
    # Strengths follow from three rows' shares; then every row must agree with plain sums.
    site = {k: (h or "", p or "") for k, (_, _, h, p) in enumerate(rows)}
    ps = [r["p_text"] for r in sorted(got, key=lambda r: r["doc_id"])]
    prior = sum(ps) / len(ps)
    texts = {}
    for r in got:
        texts.setdefault(r["doc_id"], []).append(r)
    judge = quality.fit_evidence(docs, labels, F.col("quality") == 1, quality.SAMPLE)
    own = [judge.score(t) for _, t, _, _ in rows]
    assert sorted(map(float, own)) == pytest.approx(sorted(ps))
    hs, hn, qs, qn = {}, {}, {}, {}
    for k, x in enumerate(own):
        h, p = site[k]
        hs[h], hn[h] = hs.get(h, 0) + x, hn.get(h, 0) + 1
        qs[h, p], qn[h, p] = qs.get((h, p), 0) + x, qn.get((h, p), 0) + 1

    def strength(groups):
        some = [(m, q, n) for m, q, n in groups if n > 1]
        n = sum(x for *_, x in some)
        within = sum(x * q * (1 - q) for _, q, x in some) / n
        between = max(sum(x * (m - q) ** 2 for m, q, x in some) / n - within / (n / len(some)), 1e-6)
        return min(1e4, max(1.0, within / between - 1))

    a = strength([(hs[h] / hn[h], prior, hn[h]) for h in hs])
    b = strength([(qs[g] / qn[g], (hs[g[0]] + a * prior) / (hn[g[0]] + a), qn[g]) for g in qs])
    want = []
    for k, x in enumerate(own):
        h, p = site[k]
        host = (hs[h] - x + a * prior) / (hn[h] - 1 + a)
        want.append((rows[k][0], host, (qs[h, p] - x + b * host) / (qn[h, p] - 1 + b)))
    got = sorted((r["doc_id"], r["host_share"], r["path_share"]) for r in got)
    assert np.array(got) == pytest.approx(np.array(sorted(want)), abs=1e-9)


@pytest.mark.parametrize("hot", [0.9, 0.0])
def test_facts_reach_every_row_whether_hot_or_not(spark, hot):
    rows = spark.range(3000).select(F.when(F.rand(1) < hot, F.lit(0)).otherwise(F.pmod("id", F.lit(1700))).alias("k"), F.col("id"))
    facts = rows.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.max("id").alias("last"))
    got = join_facts(rows, facts, ["k"], "n", 3000)
    want = rows.join(facts, "k").select(*got.columns)
    assert got.count() == 3000 and got.exceptAll(want).count() == 0


def test_dedup_stage_keeps_one_row_of_each_group(spark):
    def words(tag, *edits):
        w = [f"{tag}{k}" for k in range(120)]
        for e in edits:
            w[e] = "new"
        return " ".join(w)

    rows = [(7, words("a")), (7, words("a", 3)), (7, words("a", 3)), (9, words("a", 5)), (3, words("b")), (7, words("b", 4)), (None, words("c")), (None, words("c", 8)), (4, ""), (4, ""), (5, ""), (8, words("d"))]
    docs = spark.createDataFrame([(*r, k) for k, r in enumerate(rows)], "doc_id long, text string, text_key int")
    out = corpus_pipeline.without_near_duplicates(spark, docs, "")
    assert out.columns == docs.columns
    got = sorted((str(r["doc_id"]), r["text"][:1]) for r in out.collect())
    assert got == sorted([("7", "a"), ("3", "b"), ("None", "c"), ("4", ""), ("5", ""), ("8", "d")])
    assert corpus_pipeline.without_near_duplicates(spark, docs.limit(0), "").count() == 0


def test_pipeline_stages(spark, sf_dir):
    scratch = Scratch(spark)
    docs = load(spark, sf_dir, "documents")
    labels = {r["doc_id"]: r["toxic"] for r in load(spark, sf_dir, "labels").collect()}
    seen = [docs]
    for name, stage in corpus_pipeline.STAGES:
        seen.append(scratch.stash(stage(spark, seen[-1], sf_dir)))
        if name != "best_fit_packing":
            assert seen[-1].columns == docs.columns
    calm, fresh, hidden, mixed, packed = seen[1:]
    kept = {r["doc_id"] for r in calm.collect()}
    clean = [d for d, toxic in labels.items() if not toxic]
    assert sum(d in kept for d in clean) / len(clean) > 0.97
    from tests.llm.test_pairs_and_texts import brute_components

    rows = sorted(calm.collect(), key=lambda r: r["doc_id"])
    want = {rows[k]["doc_id"] for k, (n, _, keep) in brute_components([r["text"] for r in rows], 5).items() if keep}
    assert {r["doc_id"] for r in fresh.collect()} == want
    assert hidden.count() == fresh.count() and {r["doc_id"] for r in mixed.collect()} == want
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == want


def plain_sums(node, page_links):
    """Density sums from the definition, each subtree counted anew."""

    def inside(x, linked):
        for part in x.parts:
            if isinstance(part, str):
                yield part, linked
            elif not part.cut:
                yield part, linked or part.tag == "a"
                yield from inside(part, linked or part.tag == "a")

    def density_of(x):
        every = list(inside(x, x.tag == "a"))
        tags = [linked for y, linked in every if not isinstance(y, str)]
        marks = [linked for y, linked in every if isinstance(y, str) for c in y if not c.isspace()]
        return htmltext.density(len(marks), len(tags), sum(marks), sum(tags), page_links) * (htmltext.LOWERING if x.lowered else 1.0)

    def text_density(x, text):
        chars = sum(not c.isspace() for c in text)
        return htmltext.density(chars, 1, chars if x.tag == "a" else 0, int(x.tag == "a"), page_links)

    return sum(text_density(node, y) if isinstance(y, str) else density_of(y) for y in node.parts if isinstance(y, str) or not y.cut)


def test_density_sums_against_their_definition():
    rnd = random.Random(4)
    for _ in range(40):
        def some(depth):
            if depth == 0 or rnd.random() < 0.3:
                return "text " * rnd.randint(0, 30)
            tag = rnd.choice(["div", "p", "span", "section", "a", "ul", 'div class="ad"', "nav"])
            return f"<{tag}>" + "".join(some(depth - 1) for _ in range(rnd.randint(0, 4))) + f"</{tag.split()[0]}>"

        root = htmltext.parse("<body>" + some(5) + some(4) + "</body>")
        htmltext.count(root)
        htmltext.lower(root)
        htmltext.measure(root)
        body = root.kids()[0]
        nodes = list(htmltext._walk(root))
        links = body.link_chars / max(1, body.chars)
        for node in nodes:
            assert node.total == pytest.approx(plain_sums(node, links))
        best = htmltext.best_sums(root)[id(root)]
        assert best.total == max(x.total for x in nodes if not any(y.lowered for y in ancestors(x)))


def ancestors(node):
    while node is not None:
        yield node
        node = node.parent


@pytest.mark.parametrize(
    "page, text",
    [
        ('<article class="post comment-status-open"><h1>T</h1><p>Text of it.</p></article>', "T\nText of it."),
        ('<div class="content has-sidebar"><p>Long text of the article, all of it.</p></div>', "Long text of the article, all of it."),
        ("<body><div title=it's><p>Hello world.</p></div></body>", "Hello world."),
        ("<body><div class=x><p>A long paragraph that goes on for a while.</p><p>Another one of them.</p></div><div class=y><p>Tiny end.</p></div></body>",
         "A long paragraph that goes on for a while.\nAnother one of them.\nTiny end."),
        ('<article><p>One two three four.</p><p id="share-price">The share price rose.</p></article>', "One two three four.\nThe share price rose."),
        ('<article><p>One two three four five.</p><div class="comments"><p>I think so.</p><p>So do I, friend.</p></div></article>', "One two three four five."),
        ("a < b and <3 c <d", "a < b and <3 c <d"),
    ],
)
def test_names_lower_but_do_not_remove(page, text):
    assert htmltext.main_text(page) == text


@pytest.mark.parametrize("part", ["<div>", '<div title="', "<div a='", "<a ", '<a ="', "<ul><li>", "<!--", "<!", "<p>abc", '<div class="ad">x</div>', "<p><button><div>"])
def test_hostile_pages_take_linear_time(part):
    begin = time.process_time()
    htmltext.main_text("<p>start" + part * 40_000 + "end>")
    assert time.process_time() - begin < 15
