"""Nearest vectors by a forest of random-projection trees with one shared priority queue.

Equal vectors are one class, so a vector that a third of all rows share is stored once and
only its smallest ids travel. The forest's hyperplanes are fitted on a bounded sample of
classes and broadcast; every class is dealt to one leaf of each tree. A query ranks the
leaves of all trees together by the smallest signed margin on the way down and visits the
best part of them; candidates there are scored exactly in double precision. Queries go in
blocks of bounded size, rows stream through leaf by leaf.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch, join_facts

TREES = 8
LEAF_ROWS = 200
FIT_ROWS = 40_000
VISIT = 0.18
QUERY_BLOCK = 10_000  # queries broadcast at once, each with 8 bytes a component and a bit a leaf
RANK_BLOCK = 256  # queries whose leaves are ranked at once, in 8 bytes a leaf


class Forest:
    """Complete trees in heap order; ``planes[level]`` is (trees, nodes, dim), ``cuts`` (trees, nodes)."""

    def __init__(self, planes: list[np.ndarray], cuts: list[np.ndarray], trees: int):
        self.planes, self.cuts, self.trees = planes, cuts, trees
        self.leaves = 1 << len(planes)

    @classmethod
    def fit(cls, sample: np.ndarray, rows: int, trees: int, leaf_rows: int, seed: int = 7) -> Forest:
        """Median splits of random projections; depth follows the row count, up to what the sample bears."""
        rng = np.random.default_rng(seed)
        depth = 0
        while rows / (1 << depth) > leaf_rows and len(sample) / (1 << depth) >= 32:
            depth += 1
        groups = [[np.arange(len(sample))] for _ in range(trees)]
        planes, cuts = [], []
        for level in range(depth):
            normal = rng.standard_normal((trees, 1 << level, sample.shape[1]))
            normal /= np.linalg.norm(normal, axis=2, keepdims=True)
            cut = np.zeros((trees, 1 << level))
            for t in range(trees):
                below = []
                for k, members in enumerate(groups[t]):
                    side = sample[members] @ normal[t, k]
                    cut[t, k] = np.median(side) if len(side) else 0.0
                    below += [members[side < cut[t, k]], members[side >= cut[t, k]]]
                groups[t] = below
            planes.append(normal)
            cuts.append(cut)
        return cls(planes, cuts, trees)

    def leaf_of(self, x: np.ndarray) -> np.ndarray:
        """(rows, trees) leaf numbers, counted over the whole forest."""
        out = np.zeros((len(x), self.trees), dtype=np.int64)
        for normal, cut in zip(self.planes, self.cuts, strict=True):
            for t in range(self.trees):
                at = out[:, t]
                side = np.einsum("ij,ij->i", x, normal[t, at]) >= cut[t, at]
                out[:, t] = 2 * at + side
        return out + np.arange(self.trees) * self.leaves

    def visits(self, q: np.ndarray, part: float) -> np.ndarray:
        """(queries, leaves) bits, packed: the best ``part`` of all trees' leaves by shared priority."""
        return np.concatenate([self._visits(q[a : a + RANK_BLOCK], part) for a in range(0, max(1, len(q)), RANK_BLOCK)])

    def _visits(self, q: np.ndarray, part: float) -> np.ndarray:
        ranked = []
        for t in range(self.trees):
            margin = np.full((len(q), 1), np.inf)
            for normal, cut in zip(self.planes, self.cuts, strict=True):
                m = q @ normal[t].T - cut[t]
                margin = np.stack([np.minimum(margin, -m), np.minimum(margin, m)], axis=2).reshape(len(q), -1)
            ranked.append(margin)
        priority = np.concatenate(ranked, axis=1)
        keep = min(priority.shape[1], max(self.trees, int(np.ceil(part * priority.shape[1]))))
        out = np.zeros(priority.shape, dtype=bool)
        np.put_along_axis(out, np.argpartition(-priority, keep - 1, axis=1)[:, :keep], True, axis=1)
        return np.packbits(out, axis=1)


def _vectors(column: pa.Array, dim: int) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    return flat.reshape(-1, dim)


def valid_vectors(rows: DataFrame, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(id, v): rows whose vector is not null, not zero and holds only finite numbers.

    Of vectors of different lengths only those of the most common length take part.
    """
    v = F.col(vector).cast("array<double>")
    ok = F.coalesce(
        F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0), F.lit(False)
    )
    return rows.select(F.col(key).cast("long").alias("id"), v.alias("v")).filter(F.col("id").isNotNull()).filter(ok)


def nearest(
    rows: DataFrame,
    *,
    is_query: Column,
    k: int = 20,
    trees: int = TREES,
    visit: float = VISIT,
    leaf_rows: int = LEAF_ROWS,
    fit_rows: int = FIT_ROWS,
    query_block: int = QUERY_BLOCK,
) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's ``k`` best found, by inner product.

    ``is_query`` is a condition on the column ``id``. Ties go to the smaller vec_id; a
    query never finds its own row, but finds other rows with the same vector. Null ids and
    invalid vectors (see ``valid_vectors``) take no part; of rows that repeat an id each
    takes part. An empty table gives an empty result.
    """
    spark = rows.sparkSession
    scratch = Scratch(spark)
    valid = valid_vectors(rows)
    common = valid.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    schema = "query_id long, rank int, vec_id long, score double"
    if common is None:
        return spark.createDataFrame([], schema)
    dim = common["dim"]
    valid = valid.filter(F.size("v") == dim)
    # The k + 1 smallest ids of each class suffice: ties go to smaller ids, one may be the query's own row.
    by_vector = Window.partitionBy("v").orderBy("id")
    members = scratch.stash(valid.withColumn("n", F.row_number().over(by_vector)).filter(F.col("n") <= k + 1))
    classes = scratch.stash(members.groupBy("v").agg(F.min("id").alias("cls"), F.sort_array(F.collect_list("id")).alias("ids")))
    total = classes.count()
    picked = classes.orderBy(F.xxhash64("cls")).limit(fit_rows).select("v").toArrow().column(0).combine_chunks()
    forest = Forest.fit(_vectors(picked, dim), total, trees, leaf_rows)
    shared = spark.sparkContext.broadcast(forest)

    def deal(batches):
        for batch in batches:
            leaves = shared.value.leaf_of(_vectors(batch.column(1), dim))
            for t in range(trees):
                yield pa.RecordBatch.from_arrays([pa.array(leaves[:, t]), batch.column(0), batch.column(1)], ["leaf", "cls", "v"])

    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    dealt = scratch.stash(
        classes.select("cls", "v").mapInArrow(deal, "leaf long, cls long, v array<double>").repartition(parts, "leaf").sortWithinPartitions("leaf")
    )
    queries = valid.filter(is_query)

    def rank(batches):
        for batch in batches:
            bits = shared.value.visits(_vectors(batch.column(1), dim), visit)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([x.tobytes() for x in bits], pa.binary())], ["ask", "v", "visits"])

    asked = scratch.stash(
        queries.groupBy("v").agg(F.min("id").alias("ask")).select("ask", "v").mapInArrow(rank, "ask long, v array<double>, visits binary")
    )
    blocks = max(1, -(-asked.count() // query_block))
    found = None
    for b in range(blocks):
        mine = asked.filter(F.pmod(F.xxhash64("ask"), F.lit(blocks)) == b).select("ask", "v", "visits").toArrow()
        if not mine.num_rows:
            continue
        bits = np.frombuffer(b"".join(mine.column(2).to_pylist()), dtype=np.uint8).reshape(mine.num_rows, -1)
        some = _search(dealt, mine.column(0).to_numpy(), _vectors(mine.column(1).combine_chunks(), dim), bits, k + 1, dim)
        found = some if found is None else found.union(some)
    if found is None:
        return spark.createDataFrame([], schema)
    best = Window.partitionBy("ask").orderBy(F.desc("score"), "cls")
    top = found.distinct().withColumn("n", F.row_number().over(best)).filter(F.col("n") <= k + 1).drop("n")
    hits = top.join(classes.select("cls", "ids"), "cls").select("ask", "score", F.explode("ids").alias("vec_id"))
    # Queries of one vector share its answers; a vector that many rows have is not dealt to one task.
    same = queries.groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    sizes = scratch.stash(asked.select("ask", "v").join(same, "v"))
    total = sizes.agg(F.sum("n")).first()[0] or 0
    asks = join_facts(queries, sizes, ["v"], "n", total).select("ask", F.col("id").alias("query_id"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return (
        asks.distinct()
        .join(hits, "ask")
        .filter(F.col("query_id") != F.col("vec_id"))
        .withColumn("rank", F.row_number().over(order))
        .filter(F.col("rank") <= k)
        .select("query_id", "rank", "vec_id", "score")
    )


def _search(dealt: DataFrame, ids: np.ndarray, q: np.ndarray, bits: np.ndarray, keep: int, dim: int) -> DataFrame:
    """Best ``keep`` classes of each query within each partition of the dealt rows."""
    asked = dealt.sparkSession.sparkContext.broadcast((ids, q, bits))

    def run(batches):
        ask, qs, visiting = asked.value
        floor = np.full(len(qs), -np.inf)
        pool: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        held = 0

        def squeeze() -> None:
            nonlocal pool, held
            who, score, cls = (np.concatenate(x) for x in zip(*pool, strict=True))
            order = np.lexsort((cls, -score, who))
            who, score, cls = who[order], score[order], cls[order]
            fresh = np.ones(len(who), dtype=bool)
            fresh[1:] = (who[1:] != who[:-1]) | (cls[1:] != cls[:-1])
            who, score, cls = who[fresh], score[fresh], cls[fresh]
            first = np.searchsorted(who, who)
            place = np.arange(len(who)) - first
            full = place == keep - 1
            floor[who[full]] = score[full]
            stay = place < keep
            pool = [(who[stay], score[stay], cls[stay])]
            held = int(stay.sum())

        for batch in batches:
            leaves, cls, x = batch.column(0).to_numpy(), batch.column(1).to_numpy(), _vectors(batch.column(2), dim)
            starts = np.flatnonzero(np.concatenate([[True], leaves[1:] != leaves[:-1]])) if len(leaves) else []
            for s, e in zip(starts, [*starts[1:], len(leaves)], strict=True):
                who = np.flatnonzero(visiting[:, leaves[s] >> 3] >> (7 - (leaves[s] & 7)) & 1)
                for a in range(0, len(who), 4096):
                    some = who[a : a + 4096]
                    rough = qs[some] @ x[s:e].T
                    slack = 1e-9 * np.maximum(1.0, np.abs(floor[some]))
                    i, j = np.nonzero(rough >= np.where(np.isinf(floor[some]), -np.inf, floor[some] - slack)[:, None])
                    if not len(i):
                        continue
                    exact = (qs[some[i]] * x[s + j]).sum(axis=1)
                    pool.append((some[i], exact, cls[s + j]))
                    held += len(i)
                    if held > 40 * keep * len(qs) ** 0.5 + 2 * keep * len(qs):
                        squeeze()
        if pool:
            squeeze()
            who, score, found = pool[0]
            for a in range(0, len(who), 10_000):
                z = slice(a, a + 10_000)
                yield pa.RecordBatch.from_arrays([pa.array(ask[who[z]]), pa.array(found[z]), pa.array(score[z])], ["ask", "cls", "score"])

    return dealt.mapInArrow(run, "ask long, cls long, score double")
