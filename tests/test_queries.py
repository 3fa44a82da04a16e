"""Operators on Spark: registered queries against DuckDB, Arrow shapes, sources and sinks."""

import duckdb
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from multisieve import queries as Q
from multisieve.functions.sql import window_bitmaps
from multisieve.operators import apps, measure, relational, scan
from multisieve.patterns import PatternSet
from multisieve.plans.sieve import SieveConfig, SievePlan
from multisieve.sources import catalogs, workloads
from multisieve.streaming import flows

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"
CHECKED = [
    "q_find_all_bench", "q_find_all_waf_pages", "q_find_all_nocase", "q_find_all_one_byte", "q_find_all_mixed_lengths", "q_find_all_prefix_crowd",
    "q_find_all_segmented", "q_packets_isolated_128", "q_group_restricted", "q_pattern_sets", "q_hits_per_pattern", "q_bloom_hybrid_20", "q_qgram",
    "q_relational_merge", "q_inject_50", "q_near_miss", "q_ids_alerts", "q_waf_verdicts", "q_host_classes", "q_av_wildcard", "q_regex_prefilter",
    "q_stream_flow_matches", "q_stream_session_alerts", "q_udtf_hits", "q_bucket_occupancy", "q_bitmap_bits",
]


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES.split():
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, sf_dir, duck, name):
    got = Q.QUERIES[name](spark, sf_dir)
    columns = sorted(got.columns)
    want = duck.sql(Q.ORACLES[name])
    assert sorted(want.columns) == columns
    ours = sorted((tuple(r[c] for c in columns) for r in got.collect()), key=repr)
    theirs = sorted((tuple(r[want.columns.index(c)] for c in columns) for r in want.fetchall()), key=repr)
    assert ours == theirs


def test_hash_tables_equal_sql(spark, sf_dir, duck):
    test_query_equals_sql(spark, sf_dir, duck, "q_table_hash")


def test_entry_and_registers(spark):
    df = __spark_entry__.entry(spark)
    assert df.columns == ["doc_id", "lang", "pid", "start", "len"] and df.count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_scan_is_narrow_and_pruned(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").filter("lang = 'en'")
    plan = scan.find_all(docs, SievePlan.compile(["of"]), "text", ["doc_id"])._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "n_chars" not in plan and "PushedFilters" in plan


@pytest.mark.parametrize("kind", [pa.string(), pa.large_string(), pa.binary(), pa.large_binary()])
def test_arrow_shapes(kind):
    column = pa.array(["ab", None, "", "xab", "b"]).cast(kind).slice(1, 3)
    plan = SievePlan.compile(["ab"])
    row, start, _ = plan.scan(*scan.flatten(column))
    assert list(zip(row, start, strict=True)) == [(2, 1)]
    none = plan.scan(*scan.flatten(pa.array([None, None], kind)))[0]
    assert len(none) == 0 and len(plan.scan(*scan.flatten(pa.array([], kind)))[0]) == 0


def test_null_rows_empty_tables_and_wrong_types(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "xay")], "k long, t string")
    plan = SievePlan.compile(["a"])
    assert [tuple(r) for r in scan.find_all(df, plan, "t", ["k"]).collect()] == [(3, 0, 1, 1)]
    assert scan.find_all(df.limit(0), plan, "t", ["k"]).count() == 0
    assert [r["k"] for r in scan.matches_none(df, plan, "t").collect()] == [1, 2]
    with pytest.raises(TypeError):
        scan.find_all(df, plan, "k")


def test_relational_and_naive_agree_with_the_sieve(spark):
    df = spark.createDataFrame([(1, "aé%ab"), (2, "%%"), (3, "abababab")], "k long, t string")
    rules = spark.createDataFrame([(0, "ab"), (1, "%"), (2, "é"), (3, "abababab"), (4, "bab"), (5, "abab")], "pid long, pat string")
    want = sorted(map(tuple, scan.find_all(df, SievePlan.compile(rules), "t", ["k"]).collect()))
    assert sorted(map(tuple, relational.find_all_sql(df, rules, "t", ["k"]).collect())) == want
    assert sorted(map(tuple, relational.find_all_naive(df, rules, "t", ["k"]).collect())) == want


def test_rule_files_and_partitioned_sink(spark, tmp_path):
    rules = spark.createDataFrame([(1, 'a"b,c', False, "en"), (2, "x", True, None)], "pid long, pat string, nocase boolean, grp string")
    rules.write.option("header", True).option("escape", '"').csv(str(tmp_path / "csv"))
    rules.write.json(str(tmp_path / "json"))
    for kind in ("csv", "json"):
        back = catalogs.read_rules(spark, str(tmp_path / kind), kind)
        assert sorted(map(tuple, back.collect())) == sorted(map(tuple, rules.collect()))
    (tmp_path / "rules.txt").write_text("one\ntwo\n")
    assert {r["pat"] for r in catalogs.read_rules(spark, str(tmp_path / "rules.txt"), "text").collect()} == {"one", "two"}
    df = spark.createDataFrame([(1, "xX")], "k long, t string")
    scan.find_all(df, SievePlan.compile(rules), "t", ["k"]).write.partitionBy("pid").parquet(str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == 2


@pytest.mark.parametrize(
    ("regex", "literal"),
    [("abc[0-9]+def", "abc"), ("a|b", None), ("x*yz+w", "yz"), (r"foo\.bar", "foo.bar"), ("(ab)?cdef", "cdef"), ("ab{2}", "a"), ("[abc]+", None)],
)
def test_required_literal(regex, literal):
    assert apps.required_literal(regex) == literal


def test_tuning_keeps_answers(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    patterns = SievePlan.compile(["the", "and", "%", "License"]).patterns
    config = measure.tune(patterns, docs, "text")
    wide = measure.choose_width(patterns, docs, "text", fraction=1.0)
    base = scan.count_hits(docs, SievePlan.compile(patterns), "text").orderBy("pid").collect()
    for c in (config, SieveConfig(width=wide)):
        assert scan.count_hits(docs, SievePlan.compile(patterns, c), "text").orderBy("pid").collect() == base


def test_bitmap_soup_passes_everything(spark):
    plan = SievePlan.compile(["abcd", "wxyz"], SieveConfig(offset_rule="first"))
    row = scan.phase_stats(workloads.bitmap_soup(plan, spark, 3, 50), plan, "body").first()
    assert row["pass_init"] >= row["windows"] / 2


def test_injection_share(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    rules = spark.createDataFrame([(0, "\u0001planted\u0001")], "pid long, pat string")
    for percent, low, high in ((0, 0, 0), (50, 0.35, 0.65), (100, 1, 1)):
        share = workloads.inject(docs, rules, percent).agg(F.avg(F.col("text").contains("planted").cast("int"))).first()[0]
        assert low <= share <= high


def test_whole_catalogs_search_every_word(spark, sf_dir, tmp_path, monkeypatch):
    for t in ("documents", "benchmark", "pages", "conversations"):
        spark.read.parquet(f"{sf_dir}/{t}.parquet").limit(12).coalesce(1).write.parquet(str(tmp_path / f"{t}.parquet"))
    small = str(tmp_path)
    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    numbered = [tuple(r) for r in catalogs.table(spark, small, catalogs.words("spark", None, 3)).collect()]
    assert sorted(map(tuple, catalogs.numbered_whole(catalogs.table(spark, small, catalogs.word_rows("spark", 3))).collect())) == sorted(numbered)
    assert len(numbered) > 1000
    monkeypatch.setattr(Q, "BLOCK", 700)
    fold = str.maketrans(catalogs.UPPER, catalogs.LOWER)

    def brute(pats, text_of):
        out = []
        for d, r in docs.items():
            raw = text_of(r["text"] or "").encode()
            for pid, pat in pats:
                at = raw.find(pat.encode())
                while at >= 0:
                    out.append((d, pid, at, len(pat.encode())))
                    at = raw.find(pat.encode(), at + 1)
        return sorted(out)

    want = brute(numbered, lambda t: t.translate(fold))
    assert {pid for _, pid, _, _ in want} == set(range(len(numbered)))
    for name in ("words", "nocase"):
        assert sorted(map(tuple, Q.QUERIES[f"q_find_all_{name}_whole"](spark, small).collect())) == want
    counted = {r["pid"]: (r["docs"], r["hits"]) for r in Q.QUERIES["q_hits_words_whole"](spark, small).collect()}
    assert sum(h for _, h in counted.values()) == len(want) and len(counted) == len(numbered)
    mixed = [tuple(r) for r in catalogs.table(spark, small, catalogs.mixed_fixed("spark")).collect()]
    mixed += [(r["pid"] + 100_000, r["pat"]) for r in catalogs.table(spark, small, catalogs.words("spark", None, 2)).collect()]
    assert sorted(map(tuple, Q.QUERIES["q_find_all_mixed_whole"](spark, small).collect())) == brute(mixed, lambda t: t)
    group = {r["pid"]: (r["pat"], r["grp"]) for r in catalogs.table(spark, small, catalogs.grouped_words("spark", None)).collect()}
    got = sorted(map(tuple, Q.QUERIES["q_group_restricted_whole"](spark, small).collect()))
    assert got == [x for x in brute([(p, w) for p, (w, _) in group.items()], lambda t: t) if group[x[1]][1] == docs[x[0]]["lang"]]
    turns = spark.read.parquet(f"{small}/conversations.parquet").collect()
    clean = sorted((r["conv_id"], r["turn"]) for r in turns if not any(w in (r["text"] or "") for _, w in numbered))
    assert sorted(map(tuple, Q.QUERIES["q_keyword_filter_whole"](spark, small).collect())) == clean


def test_published_sizes_and_sweep(spark, sf_dir):
    for k in (1_000, 15_000):
        assert Q.QUERIES[f"q_sweep_words_{k}"](spark, sf_dir).count() == k
    pats = {r["pid"]: r["pat"] for r in catalogs.table(spark, sf_dir, catalogs.fragments("spark", catalogs.SIZES["rsd"], "rsd")).collect()}
    texts = [r["text"] for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect() if r["text"]]
    want = {p: sum(x in t for t in texts) for p, x in pats.items()}
    assert len(pats) > 300 and {r["pid"]: r["docs"] for r in Q.QUERIES["q_rules_rsd_published"](spark, sf_dir).collect()} == want
    many = catalogs.table(spark, sf_dir, catalogs.many_hosts("spark", 100_000))
    assert many.count() == many.select("pid").distinct().count() == 100_000
    few, all_ = (sorted(map(tuple, Q.QUERIES[n](spark, sf_dir).collect())) for n in ("q_host_classes", "q_host_classes_100k"))
    assert few == all_


@pytest.mark.parametrize("files", [1, 3])
def test_flows_with_gaps_and_repeated_turns_are_matched_whole(spark, tmp_path, files):
    turns = [(1, 0, "ab"), (1, 1, "cab"), (2, 1, "abc"), (2, 2, "ab"), (3, 0, "a"), (3, 2, "b"), (3, 5, "cc"), (4, 0, "xa"), (4, 0, "ba"), (4, 1, "b"), (5, None, "c"), (5, 0, "ab"), (6, 3, None)]
    schema = "conv_id long, turn long, text string"
    for k in range(files):
        part = [t for t in turns if t[0] % files == k] if files > 1 else turns
        spark.createDataFrame(part, schema).coalesce(1).write.parquet(str(tmp_path / f"in/{k}"))
    plan = SievePlan.compile(["abc", "ab", "ba", "cc"])
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in/*"))
    got = sorted(map(tuple, flows.find_all_available(stream, plan, "conv_id", "turn", "text", f"gaps_{files}").collect()))
    want = []
    for conv in {t[0] for t in turns}:
        text = "".join(x[2] or "" for x in sorted((t for t in turns if t[0] == conv), key=lambda t: (t[1] is None, t[1])))
        want += [(conv, p, at, len(w)) for p, w in enumerate(["abc", "ab", "ba", "cc"]) for at in range(len(text)) if text.startswith(w, at)]
    assert got == sorted(want)


def test_flow_run_over_nothing(spark, tmp_path):
    (tmp_path / "in").mkdir()
    stream = spark.readStream.schema("conv_id long, turn long, text string").parquet(str(tmp_path / "in"))
    assert flows.find_all_available(stream, SievePlan.compile(["a"]), "conv_id", "turn", "text", "nothing").count() == 0


def test_flow_goes_on_after_a_gap_and_from_its_middle():
    plan = SievePlan.compile([(1, "needle")])
    state, found = flows.flow_step(plan, None, [(57, b"..need"), (58, b"le..")])
    assert not found and state[3]
    state, found = flows.flow_step(plan, state, [], flush=True)
    assert found == [(1, 2, 6)] and state[2] == 59 and not state[3]
    state, found = flows.flow_step(plan, state, [(59, b"a needle")])
    assert found == [(1, 12, 6)]


def test_hosts_count_at_label_borders(spark):
    pages = spark.createDataFrame(
        [(1, "http://example.com/"), (2, "http://a.example.com/x"), (3, "http://notexample.com/"), (4, "http://example.com.evil.org/"), (5, None), (6, "http://deep.a.example.com")],
        "page_id long, url string",
    )
    hosts = spark.createDataFrame([(1, "example.com", "plain"), (2, "a.example.com", "deeper")], "pid long, pat string, app string")
    got = {r["page_id"]: r["app"] for r in apps.classify_hosts(pages, hosts).collect()}
    assert got == {1: "plain", 2: "deeper", 3: None, 4: None, 5: None, 6: "deeper"}


def test_detect_with_repeated_keys_nulls_and_groups(spark):
    docs = spark.createDataFrame([(1, "ab cd 12", "x"), (1, "ab", "x"), (2, None, "x"), (3, "ab cd", "y"), (None, "ab cd 7", None)], "k long, text string, g string")
    plan = SievePlan.compile([(0, "ab"), (1, "cd")])
    rules = [(10, [0], None, None), (11, [0, 1], None, "x"), (12, [1, 0, 1], "[0-9]", None)]
    got = sorted(map(tuple, apps.detect(docs, "text", "k", rules, plan, group="g").collect()), key=str)
    assert got == sorted([(1, 10), (1, 10), (3, 10), (None, 10), (1, 11), (1, 12), (None, 12)], key=str)


def test_window_bitmaps_equal_plain_sets(spark):
    rows = [("a", "hello"), ("a", "he"), ("b", "x"), (None, "zé"), ("c", None), ("b", "")]
    df = spark.createDataFrame(rows, "g string, text string")
    want = {}
    for g, t in rows:
        raw = (t or "").encode()
        for k in range(len(raw) - 1):
            want.setdefault(g, set()).add(raw[k : k + 2])
    got = {}
    for r in window_bitmaps(df, "g", "text").collect():
        for i in range(8 * len(r["bits"])):
            if r["bits"][i >> 3] >> (i & 7) & 1:
                got.setdefault(r["g"], set()).add((r["half"] * 32768 + i).to_bytes(2, "big"))
    assert got == want


def test_primitives_and_build_rows(spark):
    docs = spark.createDataFrame([("needle in hay needle" * 2000,), (None,)], "text string")
    patterns = PatternSet.of([(0, "needle"), (1, "hay")])
    rows = {r["primitive"]: r for r in measure.primitive_rows(docs, "text", patterns).collect()}
    assert rows["bitmap"]["passes"] == rows["two_bit_table"]["passes"] == 6000 and rows["bitmap"]["reads"] == 40_000
    assert rows["skip_0"]["reads"] > rows["skip_1"]["reads"] > rows["skip_4"]["reads"]
    assert rows["transitions"]["passes"] >= 30_000
    built = measure.build_rows(spark, [(0, "needle"), (1, "hay")], (1, 2, 5), {"sieve": 5, "automaton": 1}).collect()
    assert sorted((r["engine"], r["patterns"]) for r in built) == [("automaton", 1), ("sieve", 1), ("sieve", 2)]
