"""Generated workloads; the random numbers come from md5, the same in every SQL engine."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.plans.sieve import SievePlan


def h(text: Column) -> Column:
    """First 32 bits of the md5 of a text, as a number."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def random_payload(docs: DataFrame, pieces: int = 8) -> DataFrame:
    """doc_id, text: pseudo-random hex text keyed by doc_id, 64 characters a piece."""
    parts = [F.sha2(F.concat(F.col("doc_id").cast("string"), F.lit(f":{k}")), 256) for k in range(pieces)]
    return docs.select("doc_id", F.concat(*parts).alias("text"))


def inject(docs: DataFrame, patterns: DataFrame, percent: int) -> DataFrame:
    """Put one pattern into ``percent`` of the rows, at a place and of a kind set by doc_id.

    ``patterns`` has pids 0..n-1.
    """
    total = patterns.agg(F.count(F.lit(1)).alias("total"))
    key = F.col("doc_id").cast("string")
    chosen = docs.join(F.broadcast(total)).withColumn("pick", h(F.concat(F.lit("p"), key)) % F.greatest("total", F.lit(1)))
    joined = chosen.join(F.broadcast(patterns.select(F.col("pid").alias("pick"), F.col("pat").alias("put"))), "pick", "left")
    at = (h(F.concat(F.lit("a"), key)) % (F.char_length("text") + 1)).cast("int")
    changed = F.concat(F.substring("text", F.lit(1), at), F.col("put"), F.expr("substr(text, 1 + cast(cast(conv(substr(md5(concat('a', doc_id)), 1, 8), 16, 10) as bigint) % (char_length(text) + 1) as int))"))
    hit = (h(F.concat(F.lit("i"), key)) % 100 < percent) & F.col("put").isNotNull()
    return joined.withColumn("text", F.when(hit, changed).otherwise(F.col("text"))).select(*docs.columns)


def soup(patterns: DataFrame, rows: int, per_row: int, drop_last: bool = False) -> DataFrame:
    """doc_id, text: patterns set end to end; with ``drop_last`` each without its last character."""
    pat = F.expr("substr(pat, 1, char_length(pat) - 1)") if drop_last else F.col("pat")
    spark = patterns.sparkSession
    total = patterns.agg(F.count(F.lit(1)).alias("total"))
    places = spark.range(rows * per_row).select(
        F.expr(f"id div {per_row}").cast("long").alias("doc_id"), (F.col("id") % per_row).alias("k"), h(F.concat(F.lit("s"), F.col("id").cast("string"))).alias("r")
    )
    return (
        places.join(F.broadcast(total))
        .withColumn("pid", F.col("r") % F.greatest("total", F.lit(1)))
        .join(F.broadcast(patterns.select("pid", pat.alias("piece"))), "pid")
        .groupBy("doc_id")
        .agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "piece"))), lambda x: x["piece"]), "").alias("text"))
    )


def bitmap_soup(plan: SievePlan, spark, rows: int, per_row: int) -> DataFrame:
    """doc_id, body: bytes made only of windows that the initial bitmap lets pass."""
    values = np.flatnonzero(plan.initial.table).astype(">u4")
    width = plan.config.width
    made = []
    rng = np.random.default_rng(11)
    for r in range(rows):
        picked = rng.choice(values, per_row) if len(values) else values
        made.append((r, picked.astype(">u4").view(np.uint8).reshape(-1, 4)[:, 4 - width :].tobytes()))
    return spark.createDataFrame(made, "doc_id long, body binary")
