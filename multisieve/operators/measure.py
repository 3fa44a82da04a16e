"""Cost and accuracy measures, as rows."""

from __future__ import annotations

import time
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from multisieve.engines import primitives
from multisieve.engines.automaton import LAYOUTS, Automaton
from multisieve.operators.scan import build_engine, count_hits, find_all, flatten, traffic_histogram
from multisieve.patterns import PatternSet
from multisieve.plans.bitmap import WindowBitmap
from multisieve.plans.sieve import SieveConfig, SievePlan
from multisieve.plans.tiers import TierSpec


def footprint_rows(spark: SparkSession, patterns: PatternSet, engines: Sequence[str] = ("sieve", "automaton", "block_shift", "qgram", "bloom")) -> DataFrame:
    """engine, part, bytes, share of each structure."""
    rows = []
    for name in engines:
        parts = build_engine(patterns, name).footprint()
        whole = max(1, sum(parts.values()))
        rows += [(name, k, int(v), round(v / whole, 4)) for k, v in parts.items()]
    return spark.createDataFrame(rows, "engine string, part string, bytes long, share double")


def numbered_patterns(patterns: DataFrame) -> list[tuple[int, str]]:
    """(pid, pat) of a catalog in the order of pid; the first k of them are a smaller set."""
    return sorted((r["pid"], r["pat"]) for r in patterns.select("pid", "pat").collect())


def build_rows(spark: SparkSession, patterns: list[tuple[int, str]], sizes: Sequence[int], limits: dict[str, int]) -> DataFrame:
    """engine, patterns, seconds, bytes: time to build each engine for the first k patterns, and its size.

    ``limits`` names the engines, each with the largest set it is built for.
    """
    rows = []
    for k in sorted({min(k, len(patterns)) for k in sizes}):
        some = PatternSet.of(patterns[:k])
        for name, most in limits.items():
            if k <= most:
                began = time.perf_counter()
                plan = build_engine(some, name)
                rows.append((name, k, time.perf_counter() - began, int(sum(plan.footprint().values()))))
    return spark.createDataFrame(rows, "engine string, patterns long, seconds double, bytes long")


def footprint_sweep(spark: SparkSession, patterns: list[tuple[int, str]], sizes: Sequence[int]) -> DataFrame:
    """patterns, engine, layout, bytes: the sieve against every layout of the automaton."""
    rows = []
    for k in sorted({min(k, len(patterns)) for k in sizes}):
        some = PatternSet.of(patterns[:k])
        for width in (1, 2, 3):
            rows.append((k, "sieve", f"width {width}", int(sum(SievePlan.compile(some, SieveConfig(width=width)).footprint().values()))))
        for layout in LAYOUTS:
            rows.append((k, "automaton", layout, int(sum(Automaton.build(some, layout=layout).footprint().values()))))
    return spark.createDataFrame(rows, "patterns long, engine string, layout string, bytes long")


def primitive_rows(df: DataFrame, text: str, patterns: PatternSet, skips: Sequence[int] = (0, 1, 2, 3, 4)) -> DataFrame:
    """primitive, table_bytes, bytes, reads, passes, seconds, mb_s of the probing primitives, each over all rows.

    A window bitmap against a two-bit table, walks that skip, a small Bloom filter of two
    rolling hashes, and a walk of state transitions. Seconds are those of the tasks.
    """
    bitmap = WindowBitmap.from_fragments(((r[:2], bool(n)) for r, n in zip(patterns.raw, patterns.nocase, strict=True)), 2)
    two_bit = bitmap.table | 2
    machine = Automaton.build(patterns).machines[0][1]
    bloom = np.zeros(1 << 16, dtype=np.uint8)
    bloom[np.random.default_rng(1).integers(0, 1 << 16, bitmap.bits)] = 1
    runs = {
        "bitmap": (8192, lambda buf: (len(buf), primitives.bitmap_probe(buf, bitmap))),
        "two_bit_table": (16384, lambda buf: (len(buf), primitives.two_bit_probe(buf, two_bit))),
        "bloom_two_hashes": (8192, lambda buf: (2 * len(buf), primitives.bloom_probe(buf, bloom))),
        "transitions": (machine.nbytes, lambda buf: (len(buf), primitives.transition_walk(buf, machine.table, machine.states))),
    }
    for k in skips:
        runs[f"skip_{k}"] = (16384, lambda buf, table=np.full(1 << 16, k): (primitives.skip_walk(buf, table), 0))
    shared = df.sparkSession.sparkContext.broadcast((bitmap, two_bit, bloom, machine))

    def run(batches):
        shared.value  # the tables travel once an executor
        for batch in batches:
            buf, offs = flatten(batch.column(0))
            buf = np.ascontiguousarray(buf[int(offs[0]) : int(offs[-1])])
            rows = []
            for name, (size, walk) in runs.items():
                began = time.perf_counter()
                reads, passes = walk(buf)
                rows.append((name, size, len(buf), reads, passes, time.perf_counter() - began))
            yield pa.RecordBatch.from_pylist(
                [dict(zip(("primitive", "table_bytes", "bytes", "reads", "passes", "seconds"), r, strict=True)) for r in rows],
                schema=pa.schema([("primitive", pa.string()), *((c, pa.int64()) for c in ("table_bytes", "bytes", "reads", "passes")), ("seconds", pa.float64())]),
            )

    parts = df.select(text).mapInArrow(run, "primitive string, table_bytes long, bytes long, reads long, passes long, seconds double")
    sums = [F.sum(c).alias(c) for c in ("bytes", "reads", "passes", "seconds")]
    return parts.groupBy("primitive", "table_bytes").agg(*sums).withColumn("mb_s", F.try_divide(F.col("bytes") / 1e6, "seconds"))


def bitmap_rows(spark: SparkSession, plan: SievePlan) -> DataFrame:
    """Bits set in each bitmap, with the pass rate expected on uniform input."""
    return spark.createDataFrame(
        [(r["part"], r["shortest"], r["offset"], r["bits"], float(r["expected"]), r["patterns"]) for r in plan.describe()],
        "part string, shortest int, offset int, bits long, expected double, patterns long",
    )


def window_bits(patterns: DataFrame) -> DataFrame:
    """bits: distinct first two bytes of the patterns of two or more bytes, by bitmap aggregation."""
    pair = F.expr("cast(conv(hex(substring(encode(pat, 'utf-8'), 1, 2)), 16, 10) as bigint)")
    chunks = patterns.filter(F.octet_length("pat") >= 2).select(pair.alias("w")).groupBy(F.bitmap_bucket_number("w").alias("bucket")).agg(
        F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position("w"))).alias("n")
    )
    return chunks.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("bits"))


def length_histogram(patterns: DataFrame) -> DataFrame:
    """bucket (1-4, 5-8, 9+), patterns."""
    n = F.octet_length("pat")
    bucket: Column = F.when(n.between(1, 4), "1-4").when(n.between(5, 8), "5-8").otherwise("9+")
    return patterns.groupBy(bucket.alias("bucket")).agg(F.count(F.lit(1)).alias("patterns"))


def bucket_occupancy(patterns: DataFrame) -> DataFrame:
    """shortest, buckets, largest, crowded: patterns per verify key of each tier."""
    n = F.octet_length("pat")
    tier = F.when(n >= 8, 8).when(n >= 4, 4).when(n >= 2, 2).otherwise(1)
    keyed = patterns.select(tier.alias("shortest"), F.encode("pat", "utf-8").alias("raw")).withColumn("k", F.expr("hex(substring(raw, 1, shortest))"))
    sizes = keyed.groupBy("shortest", "k").agg(F.count(F.lit(1)).alias("n"))
    return sizes.groupBy("shortest").agg(F.count(F.lit(1)).alias("buckets"), F.max("n").alias("largest"), F.count_if(F.col("n") > 8).alias("crowded"))


def choose_width(patterns: PatternSet, traffic: DataFrame, text: str, *, fraction: float = 0.01) -> int:
    """Window width by measured pass rate on a sample and the table's cache cost.

    A probe costs 1 while its table fits a core's cache and 1.6 beyond; every survivor
    costs about twelve probes of later phases.
    """
    best = None
    for width, probe in ((1, 1.0), (2, 1.0), (3, 1.6)):
        plan = SievePlan.compile(patterns, SieveConfig(width=width))
        seen = traffic_histogram(traffic, text, width, fraction)
        passed = float(seen[plan.initial.table > 0].sum() / max(1.0, seen.sum()))
        cost = probe + 12 * passed
        if best is None or cost < best[0] - 1e-9:
            best = (cost, width)
    return best[1]


def tune(patterns: PatternSet, sample: DataFrame, text: str, grid: Sequence[SieveConfig] | None = None) -> SieveConfig:
    """The configuration of the grid with the least modelled work on a sample."""
    from multisieve.operators.scan import phase_stats

    grid = grid or [SieveConfig(tiers=TierSpec.powers_of_two(n), one_byte=o) for n in (2, 3, 4, 5) for o in ("shared", "split")]
    sample = sample.select(text)
    best = None
    for config in grid:
        plan = SievePlan.compile(patterns, config)
        row = phase_stats(sample, plan, text).first()
        cost = row["windows"] + len(plan.tiers) * row["pass_init"] + 2 * row["pass_tier"] + 20 * row["verify"]
        if best is None or cost < best[0]:
            best = (cost, config)
    return best[1]


def bench(df: DataFrame, text: str, patterns: PatternSet, engines: Sequence[str], runs: int = 3) -> list[dict]:
    """Engine, seconds (min, mean, max), MB/s and hits of whole-table counts."""
    size = df.agg(F.sum(F.octet_length(text))).first()[0] or 0
    out = []
    for name in engines:
        plan = build_engine(patterns, name)
        took, hits = [], 0
        for _ in range(runs):
            began = time.perf_counter()
            hits = count_hits(df, plan, text).agg(F.sum("hits")).first()[0] or 0
            took.append(time.perf_counter() - began)
        out.append({"engine": name, "min": min(took), "mean": sum(took) / runs, "max": max(took), "mb_s": size / 1e6 / min(took), "hits": hits})
    return out


def engine_diff(df: DataFrame, text: str, key: str, patterns: PatternSet, engines: Sequence[str]) -> DataFrame:
    """engine, missing, extra against the sieve's matches."""
    base = find_all(df, SievePlan.compile(patterns), text, [key])
    out = None
    for name in engines:
        other = find_all(df, build_engine(patterns, name), text, [key])
        counts = (
            base.withColumn("side", F.lit(1)).union(other.withColumn("side", F.lit(-1)))
            .groupBy(key, "pid", "start", "len").agg(F.sum("side").alias("d"))
            .agg(F.count_if(F.col("d") > 0).alias("missing"), F.count_if(F.col("d") < 0).alias("extra"))
            .select(F.lit(name).alias("engine"), "missing", "extra")
        )
        out = counts if out is None else out.union(counts)
    return out
