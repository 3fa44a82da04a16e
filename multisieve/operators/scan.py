"""Scans of a text column: narrow Arrow passes, one vectorised kernel call a batch."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from multisieve.engines.automaton import Automaton
from multisieve.engines.bloom import FeedForwardBloom
from multisieve.engines.skipping import BlockShift, QGramBackward
from multisieve.patterns import PatternSet
from multisieve.plans.sieve import SieveConfig, SievePlan

ENGINES = {"automaton": Automaton, "block_shift": BlockShift, "qgram": QGramBackward, "bloom": FeedForwardBloom}


def build_engine(patterns, engine: str = "sieve", **options):
    """A matcher with scan(buf, offs); ``options`` are the engine's own."""
    if engine == "sieve":
        return SievePlan.compile(patterns, SieveConfig(**options))
    return ENGINES[engine].build(patterns, **options)


def flatten(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, row offsets) of a string or binary column; null rows are empty, slices are honoured."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null(b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    kind = np.int64 if wide else np.int32
    offs = np.frombuffer(offsets, dtype=kind)[column.offset : column.offset + len(column) + 1].astype(np.int64) if offsets else np.zeros(1, np.int64)
    buf = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, np.uint8)
    return buf, offs


def _checked(df: DataFrame, text: str) -> None:
    kind = df.schema[text].dataType.simpleString()
    if kind not in ("string", "binary") and not kind.startswith(("varchar", "char")):
        raise TypeError(f"column {text} is {kind}, not string or binary")


def _fields(df: DataFrame, keep: Sequence[str]) -> str:
    return "".join(f"`{c}` {df.schema[c].dataType.simpleString()}, " for c in keep)


def expand(patterns: PatternSet, row: np.ndarray, start: np.ndarray, entry: np.ndarray):
    """One element per pattern id for matches given by entry."""
    n = patterns.pid_starts[entry + 1] - patterns.pid_starts[entry]
    nth = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    pid = patterns.pid_flat[np.repeat(patterns.pid_starts[entry], n) + nth]
    return np.repeat(row, n), np.repeat(start, n), pid, np.repeat(patterns.lengths[entry], n)


def find_all(df: DataFrame, plan, text: str, keep: Sequence[str] = (), group: str | None = None) -> DataFrame:
    """keep columns, pid, start (byte, from 0), len: every occurrence in every row.

    ``plan`` is any matcher, or with ``group`` a mapping from group value to matcher; the
    entry None then serves rows of all groups. Null text has no matches. No shuffle.
    """
    _checked(df, text)
    shared = df.sparkSession.sparkContext.broadcast(plan)
    keep = list(keep)
    count = len(keep)

    def matches(batch, plan, rows=None):
        column = batch.column(count)
        if rows is not None:
            column = column.take(pa.array(rows))
        row, start, entry = plan.scan(*flatten(column))
        row, start, pid, size = expand(plan.patterns, row, start, entry)
        return (rows[row] if rows is not None else row), start, pid, size

    def run(batches):
        plan = shared.value
        for batch in batches:
            if group is None:
                parts = [matches(batch, plan)]
            else:
                tags = np.array(batch.column(count + 1).to_pylist(), dtype=object)
                parts = [matches(batch, plan[None])] if None in plan else []
                for tag in {t for t in tags if t is not None and t in plan}:
                    parts.append(matches(batch, plan[tag], np.flatnonzero(tags == tag)))
            for row, start, pid, size in parts:
                for a in range(0, len(row), 200_000):
                    z = slice(a, a + 200_000)
                    kept = [batch.column(k).take(pa.array(row[z])) for k in range(count)]
                    yield pa.RecordBatch.from_arrays(
                        [*kept, pa.array(pid[z]), pa.array(start[z]), pa.array(size[z].astype(np.int32))], [*keep, "pid", "start", "len"]
                    )

    columns = [F.col(f"`{c}`") for c in keep] + [F.col(text).alias("scanned_text")]
    if group is not None:
        columns.append(F.col(group).cast("string").alias("scanned_group"))
    return df.select(*columns).mapInArrow(run, _fields(df, keep) + "pid long, start long, len int")


def flagged(df: DataFrame, plan, text: str, name: str = "any_match") -> DataFrame:
    """``df`` with a boolean column: whether any pattern occurs (false for null text)."""
    _checked(df, text)
    names = df.columns
    shared = df.sparkSession.sparkContext.broadcast(plan)
    place = names.index(text)

    def run(batches):
        for batch in batches:
            row, _, _ = shared.value.scan(*flatten(batch.column(place)))
            hit = np.zeros(batch.num_rows, dtype=bool)
            hit[row] = True
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(hit)], [*names, name])

    return df.mapInArrow(run, _fields(df, names) + f"`{name}` boolean")


def matches_any(df: DataFrame, plan, text: str) -> DataFrame:
    return flagged(df, plan, text, "any_match__").filter("any_match__").drop("any_match__")


def matches_none(df: DataFrame, plan, text: str) -> DataFrame:
    return flagged(df, plan, text, "any_match__").filter("not any_match__").drop("any_match__")


def pattern_sets(df: DataFrame, plan, text: str, keep: Sequence[str], name: str = "pids") -> DataFrame:
    """keep columns and the sorted distinct pattern ids of each row."""
    _checked(df, text)
    keep = list(keep)
    shared = df.sparkSession.sparkContext.broadcast(plan)

    def run(batches):
        for batch in batches:
            plan = shared.value
            row, start, entry = plan.scan(*flatten(batch.column(len(keep))))
            row, _, pid, _ = expand(plan.patterns, row, start, entry)
            pairs = np.unique(np.column_stack([row, pid]), axis=0) if len(row) else np.zeros((0, 2), np.int64)
            offs = np.searchsorted(pairs[:, 0], np.arange(batch.num_rows + 1)).astype(np.int32)
            sets = pa.ListArray.from_arrays(pa.array(offs), pa.array(pairs[:, 1]))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(len(keep))), sets], [*keep, name])

    return df.select(*(F.col(f"`{c}`") for c in keep), F.col(text).alias("scanned_text")).mapInArrow(run, _fields(df, keep) + f"{name} array<long>")


def count_hits(df: DataFrame, plan, text: str) -> DataFrame:
    """pid, docs, hits: counted within each batch first, then added up."""
    _checked(df, text)
    shared = df.sparkSession.sparkContext.broadcast(plan)

    def run(batches):
        for batch in batches:
            plan = shared.value
            row, start, entry = plan.scan(*flatten(batch.column(0)))
            row, _, pid, _ = expand(plan.patterns, row, start, entry)
            ids, hits = np.unique(pid, return_counts=True)
            docs = np.unique(np.unique(np.column_stack([pid, row]), axis=0)[:, 0], return_counts=True)[1] if len(pid) else hits
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(docs.astype(np.int64)), pa.array(hits.astype(np.int64))], ["pid", "docs", "hits"])

    return df.select(text).mapInArrow(run, "pid long, docs long, hits long").groupBy("pid").agg(F.sum("docs").alias("docs"), F.sum("hits").alias("hits"))


def phase_stats(df: DataFrame, plan: SievePlan, text: str) -> DataFrame:
    """One row: windows, survivors of each phase, verified positions, hit positions, matches."""
    names = ["windows", "pass_init", "pass_tier", "pass_tail", "verify", "hits", "matches"]
    shared = df.sparkSession.sparkContext.broadcast(plan)

    def run(batches):
        for batch in batches:
            stats = dict.fromkeys(names, 0)
            shared.value.scan(*flatten(batch.column(0)), stats)
            yield pa.RecordBatch.from_arrays([pa.array([stats[n]], pa.int64()) for n in names], names)

    found = df.select(text).mapInArrow(run, ", ".join(f"{n} long" for n in names))
    return found.agg(*(F.coalesce(F.sum(n), F.lit(0)).alias(n) for n in names))


def segment(df: DataFrame, text: str, size: int, overlap: int, keep: Sequence[str] = ()) -> DataFrame:
    """Rows cut into segments of ``size`` bytes with ``overlap`` bytes of the next one behind.

    A segment owns the matches that begin in its first ``own`` bytes, so none is found twice.
    """
    body = F.encode(F.col(text), "utf-8") if df.schema[text].dataType.simpleString() == "string" else F.col(text)
    n = F.octet_length("segment_body")
    return (
        df.select(*(F.col(f"`{c}`") for c in keep), body.alias("segment_body"))
        .filter(n > 0)
        .withColumn("seg_no", F.explode(F.sequence(F.lit(0), F.floor((n - 1) / size).cast("int"))))
        .withColumn("base", F.col("seg_no").cast("long") * size)
        .withColumn("own", F.least(F.lit(size), n - F.col("base")).cast("int"))
        .withColumn("body", F.expr(f"substring(segment_body, seg_no * {size} + 1, {size + overlap})"))
        .drop("segment_body")
    )


def find_all_segmented(df: DataFrame, plan, text: str, keep: Sequence[str], size: int) -> DataFrame:
    """find_all over segments: long rows are shared out, each match is reported once."""
    parts = segment(df, text, size, max(0, plan.patterns.longest - 1), keep)
    found = find_all(parts, plan, "body", [*keep, "base", "own"])
    return found.filter(F.col("start") < F.col("own")).select(*(F.col(f"`{c}`") for c in keep), "pid", (F.col("base") + F.col("start")).alias("start"), "len")


def find_all_bloom(df: DataFrame, bloom: FeedForwardBloom, text: str, keep: Sequence[str] = ()) -> DataFrame:
    """The hybrid over a whole table: the second filter is united over all rows first.

    The united filter comes to the driver as at most ``bloom.bits`` places.
    """
    shared = df.sparkSession.sparkContext.broadcast(bloom)

    def places(batches):
        for batch in batches:
            _, found = shared.value.flags(*flatten(batch.column(0)))
            yield pa.RecordBatch.from_arrays([pa.array(np.unique(found.ravel()))], ["place"])

    fed = df.select(text).mapInArrow(places, "place long").distinct().toArrow().column(0).to_numpy()
    exact = bloom.second_pass(bloom.possible(fed)) if len(fed) else None
    short = find_all(df, Automaton(bloom.short), text, keep)
    if exact is None or not len(exact.patterns):
        return short
    keep = list(keep)
    second = df.sparkSession.sparkContext.broadcast(exact)
    count = len(keep)

    def run(batches):
        for batch in batches:
            buf, offs = flatten(batch.column(count))
            at, _ = shared.value.flags(buf, offs)
            rows = np.unique(np.searchsorted(offs, at, side="right") - 1)
            plan = second.value
            row, start, entry = plan.scan(*flatten(batch.column(count).take(pa.array(rows))))
            row, start, pid, size = expand(plan.patterns, rows[row] if len(row) else row, start, entry)
            kept = [batch.column(k).take(pa.array(row)) for k in range(count)]
            yield pa.RecordBatch.from_arrays([*kept, pa.array(pid), pa.array(start), pa.array(size.astype(np.int32))], [*keep, "pid", "start", "len"])

    columns = [F.col(f"`{c}`") for c in keep] + [F.col(text).alias("scanned_text")]
    return short.union(df.select(*columns).mapInArrow(run, _fields(df, keep) + "pid long, start long, len int"))


def bloom_candidates(df: DataFrame, bloom: FeedForwardBloom, text: str, keep: Sequence[str]) -> DataFrame:
    """keep columns and flagged windows of each row, the inexact stage alone."""
    keep = list(keep)
    shared = df.sparkSession.sparkContext.broadcast(bloom)

    def run(batches):
        for batch in batches:
            buf, offs = flatten(batch.column(len(keep)))
            at, _ = shared.value.flags(buf, offs)
            n = np.bincount(np.searchsorted(offs, at, side="right") - 1, minlength=batch.num_rows) if len(at) else np.zeros(batch.num_rows, np.int64)
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(len(keep))), pa.array(n.astype(np.int64))], [*keep, "flagged"])

    return df.select(*(F.col(f"`{c}`") for c in keep), F.col(text).alias("scanned_text")).mapInArrow(run, _fields(df, keep) + "flagged long")


def group_plans(patterns: DataFrame, config: SieveConfig | None = None) -> Mapping[str | None, SievePlan]:
    """One plan per value of grp; patterns without a group are in the plan None."""
    rows: dict[str | None, list] = {}
    for r in patterns.select("pid", "pat", "grp").collect():
        rows.setdefault(r["grp"], []).append((r["pid"], r["pat"]))
    return {g: SievePlan.compile(ps, config) for g, ps in rows.items()}


def pattern_blocks(patterns: DataFrame, size: int) -> Iterator[DataFrame]:
    """All of a catalog with pids from 0 in pieces of ``size`` pids, each small enough to collect."""
    last = patterns.agg(F.max("pid")).first()[0]
    for low in range(0, -1 if last is None else last + 1, size):
        yield patterns.filter((F.col("pid") >= low) & (F.col("pid") < low + size))


def traffic_histogram(df: DataFrame, text: str, width: int = 2, fraction: float = 0.01, seed: int = 5) -> np.ndarray:
    """Window frequencies of a sample of rows, for the min_traffic offset rule."""
    def run(batches):
        from multisieve.plans.bitmap import windows_of

        for batch in batches:
            buf, offs = flatten(batch.column(0))
            part = buf[offs[0] : offs[-1]]
            seen, n = np.unique(windows_of(np.concatenate([part, np.zeros(width, np.uint8)]), len(part), width), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(seen.astype(np.int64)), pa.array(n.astype(np.int64))], ["w", "n"])

    sample = df if fraction >= 1 else df.sample(fraction, seed)
    out = np.zeros(1 << (8 * width))
    for r in sample.select(text).mapInArrow(run, "w long, n long").groupBy("w").agg(F.sum("n").alias("n")).collect():
        out[r["w"]] = r["n"]
    return out
