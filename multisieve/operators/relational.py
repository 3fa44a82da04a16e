"""The sieve as joins and filters: windows, a bitmap of windows, prefixes, equality.

For pattern sets that are too large for a plan on the driver, and for SQL users. Only
candidate windows leave the narrow stage; the patterns stay distributed.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TIERS = (1, 2, 4, 8)


#: A pattern table of more rows is not broadcast.
BROADCAST_PATTERNS = 100_000


def _tiered(patterns: DataFrame) -> DataFrame:
    pat = F.col("pat") if dict(patterns.dtypes)["pat"] == "binary" else F.encode("pat", "utf-8")
    size = F.octet_length("raw")
    shortest = F.when(size >= 8, 8).when(size >= 4, 4).when(size >= 2, 2).otherwise(1)
    return (
        patterns.select("pid", pat.alias("raw"))
        .withColumn("shortest", shortest)
        .withColumn("prefix", F.expr("substring(raw, 1, shortest)"))
        .withColumn("size", size)
    )


def find_all_sql(df: DataFrame, patterns: DataFrame, text: str, keep: Sequence[str] = (), hint: str | None = None) -> DataFrame:
    """Same result as find_all. ``hint`` may ask for merge or shuffle_hash prefix joins.

    Each tier has a window bitmap of 65,536 bits, built from the patterns by a distributed
    aggregation and sent along as a literal. Windows are filtered by the tiers' bitmaps
    before the join, and take along only as many bytes as the longest pattern has.
    """
    rules = _tiered(patterns)
    head = F.expr("cast(conv(hex(substring(prefix, 1, 2)), 16, 10) as int)")
    seen = {(r["w"], r["shortest"]) for r in rules.select(head.alias("w"), "shortest").distinct().collect()}
    longest = rules.agg(F.max("size")).first()[0] or 0
    maps = {t: [0] * 1024 for _, t in sorted(seen)}
    for w, t in seen:
        for value in range(w << 8, (w + 1) << 8) if t == 1 else (w,):
            maps[t][value >> 6] |= 1 << (value & 63)

    def passes(t: int):
        signed = ",".join(str(x - (1 << 64) if x >= 1 << 63 else x) for x in maps[t])
        bits = F.split(F.lit(signed), ",").cast("array<bigint>")
        return F.getbit(F.element_at(bits, F.shiftright("rel_w", 6) + 1), F.col("rel_w").bitwiseAND(63)) == 1

    body = F.encode(F.col(text), "utf-8") if df.schema[text].dataType.simpleString() == "string" else F.col(text)
    tiers = F.array_compact(F.array(*(F.when(passes(t), F.lit(t)) for t in maps))) if maps else F.array().cast("array<int>")
    tried = (
        df.select(*(F.col(f"`{c}`") for c in keep), body.alias("rel_body"))
        .filter(F.octet_length("rel_body") > 0)
        .withColumn("rel_pos", F.explode(F.sequence(F.lit(1), F.octet_length("rel_body"))))
        .withColumn("rel_w", F.expr("cast(conv(hex(substring(rel_body, rel_pos, 2)), 16, 10) as int)"))
        .withColumn("rel_w", F.when(F.col("rel_pos") == F.octet_length("rel_body"), F.col("rel_w") * 256).otherwise(F.col("rel_w")))
        .withColumn("rel_piece", F.expr(f"substring(rel_body, rel_pos, {longest})"))
        .drop("rel_body")
        .withColumn("shortest", F.explode(tiers))
        .withColumn("prefix", F.expr("substring(rel_piece, 1, shortest)"))
    )
    if hint:
        rules = rules.hint(hint)
    return (
        tried.join(rules, ["shortest", "prefix"])
        .filter(F.expr("substring(rel_piece, 1, size) = raw"))
        .select(*(F.col(f"`{c}`") for c in keep), "pid", (F.col("rel_pos") - 1).cast("long").alias("start"), F.col("size").cast("int").alias("len"))
    )


def find_all_naive(df: DataFrame, patterns: DataFrame, text: str, keep: Sequence[str] = ()) -> DataFrame:
    """Every position and every pattern length, by equality: the brute force."""
    pat = F.col("pat") if dict(patterns.dtypes)["pat"] == "binary" else F.encode("pat", "utf-8")
    rules = patterns.select("pid", pat.alias("raw")).withColumn("size", F.octet_length("raw"))
    sizes = [r["size"] for r in rules.select("size").distinct().collect()]
    body = F.encode(F.col(text), "utf-8") if df.schema[text].dataType.simpleString() == "string" else F.col(text)
    places = (
        df.select(*(F.col(f"`{c}`") for c in keep), body.alias("naive_body"))
        .filter(F.octet_length("naive_body") > 0)
        .withColumn("naive_pos", F.explode(F.sequence(F.lit(1), F.octet_length("naive_body"))))
        .withColumn("size", F.explode(F.array(*map(F.lit, sizes)) if sizes else F.array().cast("array<int>")))
        .withColumn("raw", F.expr("substring(naive_body, naive_pos, size)"))
    )
    few = rules.limit(BROADCAST_PATTERNS + 1).count() <= BROADCAST_PATTERNS
    return places.join(F.broadcast(rules) if few else rules, ["size", "raw"]).select(
        *(F.col(f"`{c}`") for c in keep), "pid", (F.col("naive_pos") - 1).cast("long").alias("start"), F.col("size").cast("int").alias("len")
    )
