"""Headline timings: one JSON line, seconds per query (best of BENCH_RUNS, after one warm-up query).

A query's time holds building its catalog and plan; the engines' rates are of scans alone.
"""

from __future__ import annotations

import json
import os
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = HERE + os.pathsep + os.environ.get("PYTHONPATH", "")

import pyarrow as pa  # noqa: E402
from pyspark.sql import SparkSession  # noqa: E402
from pyspark.sql import functions as F  # noqa: E402

from multisieve import queries as matcher  # noqa: E402
from multisieve.operators import scan  # noqa: E402
from multisieve.patterns import PatternSet  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
BUDGET = float(os.environ.get("BENCH_BUDGET_S", "240"))  # no further engine begins after that
RUNS = int(os.environ.get("BENCH_RUNS", "3"))

QUERIES = (
    "q_find_all_bench", "q_find_all_license", "q_find_all_waf_pages", "q_find_all_words", "q_find_all_mixed_lengths", "q_no_progressive",
    "q_hits_per_pattern", "q_ids_alerts", "q_waf_verdicts", "q_av_scan", "q_regex_prefilter",
)
ENGINES = (
    ("sieve", {}), ("automaton_full", {"layout": "full"}), ("bloom", {}), ("automaton_banded", {"layout": "banded"}), ("block_shift", {}), ("qgram", {}),
)


def timed(f) -> list[float]:
    took = []
    for _ in range(RUNS):
        began = time.perf_counter()
        f()
        took.append(time.perf_counter() - began)
    return took


def kernel_rate(docs, plan) -> float:
    """MB/s of one core over the first 16 MB of texts, without Spark; best of RUNS."""
    column, size = [], 0
    for row in docs.filter("text is not null").limit(8_000).toLocalIterator():
        column.append(row[0])
        size += len(row[0])
        if size > 16_000_000:
            break
    buf, offs = scan.flatten(pa.array(column))
    return round(float(offs[-1]) / 1e6 / min(timed(lambda: plan.scan(buf, offs))), 1)


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.files.maxPartitionBytes", "4m").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    sink = lambda df: df.write.format("noop").mode("overwrite").save()
    seconds, began_all = {}, time.perf_counter()
    sink(matcher.QUERIES["q_find_all_mixed_lengths"](spark, SF_DIR))  # starts workers and compiles code
    for name in QUERIES:
        seconds[name] = round(min(timed(lambda n=name: sink(matcher.QUERIES[n](spark, SF_DIR)))), 3)
        print(name, seconds[name], file=sys.stderr, flush=True)

    docs = spark.read.parquet(f"{SF_DIR}/documents.parquet").select("text")
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] / 1e6
    rates = {}
    sets = {n: PatternSet.of(matcher._cat(spark, SF_DIR, c)) for n, c in (("bench", matcher.BENCH), ("mixed", matcher.MIXED), ("words", matcher.WORDS))}
    for name, options in ENGINES:
        for label, patterns in sets.items():
            if time.perf_counter() - began_all > BUDGET:
                rates[f"{label}:{name}"] = "not run: out of time"
                continue
            plan = scan.build_engine(patterns, name.split("_full")[0].split("_banded")[0], **options)
            took = timed(lambda p=plan: scan.count_hits(docs, p, "text").collect())
            rates[f"{label}:{name}"] = {"min": round(min(took), 3), "mean": round(sum(took) / len(took), 3), "max": round(max(took), 3), "mb_s": round(size / min(took), 1)}
    kernels = {f"{label}:{name}": kernel_rate(docs, scan.build_engine(patterns, name)) for name in ("sieve", "automaton") for label, patterns in sets.items()}
    print(
        json.dumps(
            {
                "metric": "headline_queries_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds,
                "sf": os.path.basename(SF_DIR.rstrip("/")), "runs": RUNS, "documents_mb": round(size, 1), "engines": rates, "kernel_mb_s": kernels,
            }
        )
    )


if __name__ == "__main__":
    main()
