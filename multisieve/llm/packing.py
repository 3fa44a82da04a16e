"""Packing of token sequences by a configuration linear program over the length histogram.

Texts are tokenized once, in a narrow pass that keeps only piece lengths, checksums and
each piece's running number among those of its length and task. The histogram of lengths
(at most ``capacity`` rows) goes to the driver, where ``configurations.plan`` solves and
rounds the configuration program. The plan is a table of rank ranges a length; pieces find
their place by their rank.

What is broadcast depends on the histogram's lengths, not on the rows: a round of the
program adds a configuration or two for each length at most, every length of crumbs opens
up to three more groups, and a sequence holds 63 different lengths at most.
"""

from __future__ import annotations

import logging
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch
from multisieve.llm.configurations import plan
from multisieve.llm.tokens import EOS, Encoder

log = logging.getLogger(__name__)

CAPACITY = 2048
PIECES = "part int, nth long, doc_id long, piece int, start long, length long, ids_crc32 long"

_ENCODERS: dict[str, Encoder] = {}


def _encoder(path: str) -> Encoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def cut(total: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces; only the first may be shorter than full."""
    first = total % capacity or min(total, capacity)
    return [(0, first), *((s, capacity) for s in range(first, total, capacity))]


def segments(groups: list[tuple[tuple, int]], capacity: int) -> dict[str, np.ndarray]:
    """Rank ranges by length: where the pieces of each length go."""
    rows, base, used = [], 0, defaultdict(int)
    for content, times in groups:
        at = 0
        for size, c in content:
            rows.append((size, used[size], times, base, at))
            used[size] += times * c
            at += size * c
        base += times
    table = np.array(sorted(rows), dtype=np.int64).reshape(-1, 5)
    return dict(zip(("size", "rank", "times", "base", "at"), table.T, strict=True))


def tokenize(docs: DataFrame, path: str, capacity: int) -> DataFrame:
    def run(batches):
        seen: dict[int, int] = defaultdict(int)
        task = TaskContext.get()
        part = task.partitionId() if task else 0
        encoder = _encoder(path)
        for batch in batches:
            out = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                raw = encoder.encode(text or "") + EOS.to_bytes(4, "little")
                view = memoryview(raw)
                for k, (start, length) in enumerate(cut(len(raw) // 4, capacity)):
                    out.append((part, seen[length], doc_id, k, start, length, zlib.crc32(view[4 * start : 4 * (start + length)])))
                    seen[length] += 1
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
            columns = list(zip(*out, strict=True)) if out else [[]] * len(kinds)
            names = [x.split()[0] for x in PIECES.split(",")]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, PIECES)


def pack(docs: DataFrame, tokenizer_path: str, *, capacity: int = CAPACITY) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    A document is its text's ids, then id 0; null and empty texts are that id alone. Longer
    documents are cut into full pieces, the first takes the remainder. Rows that repeat a
    doc_id are packed each on its own. An empty table gives an empty result; other columns
    are not read.
    """
    scratch = Scratch(docs.sparkSession)
    pieces = scratch.stash(tokenize(docs, tokenizer_path, capacity))
    held = scratch.stash(pieces.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n")))
    histogram = {int(r["length"]): int(r["n"]) for r in held.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    solved = plan(histogram, capacity)
    log.info(
        "%d sequences, bound %.1f, program %.1f, %.3f of the tokens in %d configurations",
        solved.sequences, solved.dual_bound, solved.program_value, solved.configured, solved.configurations,
    )
    table = docs.sparkSession.sparkContext.broadcast(segments(solved.groups, capacity))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    firsts = held.withColumn("first", F.coalesce(F.sum("n").over(before), F.lit(0))).select("part", "length", "first")

    def place(batches):
        t = table.value
        keys = t["size"] << np.int64(44) | t["rank"]
        for batch in batches:
            size = batch.column(4).to_numpy()
            rank = batch.column(6).to_numpy()
            row = np.searchsorted(keys, size << np.int64(44) | rank, side="right") - 1
            inside = rank - t["rank"][row]
            yield pa.RecordBatch.from_arrays(
                [
                    *(batch.column(k) for k in (0, 1, 2, 4, 5)),
                    pa.array(t["base"][row] + inside % t["times"][row]),
                    pa.array(t["at"][row] + inside // t["times"][row] * size),
                ],
                ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"],
            )

    ranked = pieces.join(firsts, ["part", "length"]).select(
        "doc_id", "piece", "start", "part", "length", "ids_crc32", (F.col("first") + F.col("nth")).alias("rank")
    )
    return ranked.mapInArrow(
        place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    )
