"""SQL functions of a plan: scalar any and ids, a list of hits for LATERAL, a table function; window bitmaps by group."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from multisieve.operators.scan import expand, flatten


def register(spark: SparkSession, plan, prefix: str = "sieve") -> None:
    """Register <prefix>_any(text), <prefix>_ids(text), <prefix>_hits(text) and table <prefix>_table(text)."""
    shared = spark.sparkContext.broadcast(plan)

    @F.arrow_udf("boolean")
    def any_(text: pa.Array) -> pa.Array:
        hit = np.zeros(len(text), dtype=bool)
        hit[shared.value.scan(*flatten(text))[0]] = True
        return pa.array(hit)

    @F.arrow_udf("array<bigint>")
    def ids(text: pa.Array) -> pa.Array:
        plan = shared.value
        row, _, pid, _ = expand(plan.patterns, *plan.scan(*flatten(text)))
        pairs = np.unique(np.column_stack([row, pid]), axis=0)
        return pa.ListArray.from_arrays(pa.array(np.searchsorted(pairs[:, 0], np.arange(len(text) + 1)).astype(np.int32)), pa.array(pairs[:, 1]))

    @F.arrow_udf("array<struct<pid:bigint,start:bigint,len:int>>")
    def hits(text: pa.Array) -> pa.Array:
        plan = shared.value
        row, start, pid, size = expand(plan.patterns, *plan.scan(*flatten(text)))
        values = pa.StructArray.from_arrays([pa.array(pid), pa.array(start), pa.array(size.astype(np.int32))], ["pid", "start", "len"])
        return pa.ListArray.from_arrays(pa.array(np.searchsorted(row, np.arange(len(text) + 1)).astype(np.int32)), values)

    @F.udtf(returnType="pid bigint, start bigint, len int")
    class Table:
        def eval(self, text: str):
            if text is not None:
                raw = np.frombuffer(text.encode(), dtype=np.uint8)
                plan = shared.value
                _, start, pid, size = expand(plan.patterns, *plan.scan(raw, np.array([0, len(raw)])))
                for k in range(len(pid)):
                    yield int(pid[k]), int(start[k]), int(size[k])

    spark.udf.register(f"{prefix}_any", any_)
    spark.udf.register(f"{prefix}_ids", ids)
    spark.udf.register(f"{prefix}_hits", hits)
    spark.udtf.register(f"{prefix}_table", Table)


def any_of(text: Column | str, literals: list[str], spark: SparkSession) -> Column:
    """One sieve call in place of a chain of contains conditions."""
    from multisieve.plans.sieve import SievePlan

    shared = spark.sparkContext.broadcast(SievePlan.compile(literals))

    @F.arrow_udf("boolean")
    def hit(column: pa.Array) -> pa.Array:
        out = np.zeros(len(column), dtype=bool)
        out[shared.value.scan(*flatten(column))[0]] = True
        return pa.array(out)

    return hit(text)


HALF = 1 << 15  # positions of one of Spark's bitmaps


def window_bitmaps(df: DataFrame, by: str, text: str) -> DataFrame:
    """by, half (0 or 1), bits: which two-byte windows the group's texts hold.

    Each task makes one bitmap a group and batch; they are merged by the native aggregate
    bitmap_or_agg, partially before the shuffle. Windows stay within a row.
    """

    def run(batches):
        for batch in batches:
            groups = batch.column(0).dictionary_encode()
            number = groups.indices.fill_null(len(groups.dictionary)).to_numpy(zero_copy_only=False).astype(np.int64)
            buf, offs = flatten(batch.column(1))
            first, last = int(offs[0]), int(offs[-1])
            if last - first < 2:
                continue
            part = buf[first:last].astype(np.int64)
            inside = np.ones(len(part), dtype=bool)
            inside[offs[1:][np.diff(offs) > 0] - first - 1] = False
            owner = np.repeat(number, np.diff(offs))
            code = np.unique((owner[:-1] << 16 | part[:-1] << 8 | part[1:])[inside[:-1]])
            for half in np.unique(code // HALF):
                marks = np.zeros(HALF, dtype=np.uint8)
                marks[code[code // HALF == half] % HALF] = 1
                g = int(half) >> 1
                value = groups.dictionary[g : g + 1] if g < len(groups.dictionary) else pa.nulls(1, groups.dictionary.type)
                yield pa.RecordBatch.from_arrays([value, pa.array([int(half) & 1], pa.int32()), pa.array([np.packbits(marks, bitorder="little").tobytes()], pa.binary())], [by, "half", "bits"])

    kind = df.schema[by].dataType.simpleString()
    made = df.select(F.col(f"`{by}`"), F.col(f"`{text}`").alias("scanned_text")).mapInArrow(run, f"`{by}` {kind}, half int, bits binary")
    return made.groupBy(by, "half").agg(F.bitmap_or_agg("bits").alias("bits"))
