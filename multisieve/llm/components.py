"""Connected components of a link table by alternating star contractions.

Links stay distributed; the driver sees only a count and a checksum per round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch


def _nearest(links: DataFrame) -> DataFrame:
    """Smallest partner of each left end, itself included."""
    return links.groupBy("u").agg(F.min("v").alias("low")).withColumn("low", F.least("u", "low"))


def _to_neighbours(links: DataFrame) -> DataFrame:
    """Hang every larger neighbour of u on u's smallest neighbour (rows may repeat)."""
    both = links.union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    return (
        both.join(_nearest(both), "u")
        .filter(F.col("v") > F.col("u"))
        .select(F.col("v").alias("u"), F.col("low").alias("v"))
    )


def _to_smaller(links: DataFrame) -> DataFrame:
    """Hang u and its smaller neighbours on the smallest of them (links have u > v)."""
    joined = links.join(_nearest(links), "u")
    return (
        joined.select(F.col("v").alias("u"), F.col("low").alias("v"))
        .union(joined.select("u", F.col("low").alias("v")))
        .filter("u > v")
        .distinct()
    )


def _mark(links: DataFrame) -> tuple:
    row = links.agg(
        F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))
    ).first()
    return tuple(row)


def connected_components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) for every node with a link; component is its smallest node.

    ``links`` has two long columns u, v. Self links and repeated links do no harm; an
    empty table gives an empty result.
    """
    now = scratch.stash(
        links.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    )
    mark = _mark(now)
    while mark[0]:
        after = scratch.stash(_to_smaller(_to_neighbours(now)))
        scratch.drop(now)
        now, before, mark = after, mark, _mark(after)
        if mark == before:
            break
    members = now.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return members.union(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
