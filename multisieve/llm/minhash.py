"""Near-duplicate groups by min-max hashing.

Each of ``PERMUTATIONS`` hash functions gives two signature values, its minimum and its
maximum over a document's shingle hashes, so half the evaluations buy the signature.
Five values make a band; documents that share a band meet in its bucket.

1. One narrow pass writes per row: set size, digest of the set, band keys.
2. Rows with equal digests are one class (exact copies never meet in a bucket).
3. In each bucket the classes are held against one centre, not against each other; links
   are confirmed on the full sets (of 64-bit shingle hashes). Buckets whose classes are then in one component are
   done. In the rest, classes that share too few shingles with all others together are
   settled without a comparison. A second centre, the least edited class of each bucket,
   goes over what is left. Last come all pairs of one bucket that still are in different
   components and whose counts allow a link: as rows for buckets of up to 64 classes, block
   against block of sets for larger ones. No bucket is capped, no link in one is lost.
4. Components of the confirmed links by star contraction.

At a likeness of exactly 0.8 a pair shares none of the 32 bands with probability
(1 - 0.8^5)^32 = 3e-6, above that less.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch
from multisieve.llm.components import connected_components
from multisieve.llm.shingles import mix, shingle_set

PERMUTATIONS, BAND_ROWS = 80, 5
LARGE_BUCKET, BLOCK_SETS, BLOCK_CONTENT = 64, 256, 100_000
SIGNED = "doc_id long, n_shingles long, digest binary, bands array<long>"


def _hash_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    seeds = mix(np.arange(1, 2 * n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return (seeds[:n] | np.uint64(1))[:, None], seeds[n:][:, None]


def min_max_signature(hashes: np.ndarray, a: np.ndarray, b: np.ndarray, step: int = 2048) -> np.ndarray:
    """Both extremes of each permutation, as [min0, max0, min1, ...]."""
    low = np.full(len(a), np.iinfo(np.uint64).max, dtype=np.uint64)
    high = np.zeros(len(a), dtype=np.uint64)
    for at in range(0, len(hashes), step):
        permuted = a * hashes[None, at : at + step] + b
        np.minimum(low, permuted.min(axis=1), out=low)
        np.maximum(high, permuted.max(axis=1), out=high)
    return np.column_stack([low, high]).ravel()


def band_keys(signature: np.ndarray, rows: int) -> np.ndarray:
    bands = signature.reshape(-1, rows)
    key = np.arange(1, len(bands) + 1, dtype=np.uint64)
    for k in range(rows):
        key = mix(key * np.uint64(0x9E3779B97F4A7C15) + bands[:, k])
    return key.view(np.int64)


def _texts(column: pa.Array) -> Iterator[bytes]:
    for x in column.cast(pa.large_binary()):
        yield x.as_py() or b""


def sign(docs: DataFrame, width: int, keyed: bool = False) -> DataFrame:
    """doc_id, n_shingles, digest and band keys of each row; digest is null without words.

    With ``keyed`` also text_key, a hash of the text itself.
    """
    a, b = _hash_family(PERMUTATIONS)

    def run(batches):
        for batch in batches:
            sizes, digests, bands = [], [], []
            for text in _texts(batch.column(1)):
                s = shingle_set(text, width)
                sizes.append(len(s))
                digests.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None)
                bands.append(band_keys(min_max_signature(s, a, b), BAND_ROWS) if len(s) else None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(bands, pa.list_(pa.int64())), *batch.columns[2:]],
                ["doc_id", "n_shingles", "digest", "bands", *keys],
            )

    keys = ["text_key"] if keyed else []
    key = [F.xxhash64("text").alias("text_key")] if keyed else []
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", *key).mapInArrow(run, SIGNED + "".join(f", {k} long" for k in keys))


def _full_sets(docs: DataFrame, width: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            sets = [shingle_set(t, width) for t in _texts(batch.column(1))]
            digests = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() for s in sets]
            yield pa.RecordBatch.from_arrays(
                [pa.array(digests, pa.binary()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))],
                ["digest", "hashes"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "digest binary, hashes array<long>")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    left = sets.select(F.col("cls").alias("u"), F.col("hashes").alias("hu"))
    right = sets.select(F.col("cls").alias("v"), F.col("hashes").alias("hv"))
    both = F.size(F.array_intersect("hu", "hv"))
    return (
        pairs.join(right, "v")
        .join(left, "u")
        .filter(100 * both >= percent * (F.size("hu") + F.size("hv") - both))
        .select("u", "v")
    )


def _may_link(percent: int):
    """Whether sizes alone allow a link.

    su, sv count the shingles that at least one other open class has too; only those can
    be in the intersection, so it has at most the smaller of them.
    """
    shared = F.least("su", "sv")
    return 100 * shared >= percent * (F.col("nu") + F.col("nv") - shared)


def _against_centre(rows: DataFrame, pick, percent: int) -> DataFrame:
    centre = rows.groupBy("key").agg(pick(F.struct("cls", "n", "s")).alias("c")).select(
        "key", F.col("c.cls").alias("u"), F.col("c.n").alias("nu"), F.col("c.s").alias("su")
    )
    return (
        rows.select("key", F.col("cls").alias("v"), F.col("n").alias("nv"), F.col("s").alias("sv"))
        .join(centre, "key")
        .filter(F.col("u") != F.col("v"))
        .filter(_may_link(percent))
        .select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"))
        .distinct()
    )


def _mixed(rows: DataFrame, components: DataFrame) -> DataFrame:
    """Rows of the buckets whose classes are not all in one component."""
    placed = rows.drop("component").join(components.withColumnRenamed("node", "cls"), "cls", "left").withColumn(
        "component", F.coalesce("component", "cls")
    )
    open_keys = placed.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).filter("lo <> hi")
    return placed.join(open_keys.select("key"), "key", "left_semi")


def _against_core(rows: DataFrame, percent: int) -> DataFrame:
    """Pairs with each bucket's least edited class: few shingles of its own, then the most shingles."""
    edited = F.struct((F.col("n") - F.col("s")) / F.col("n"), -F.col("n"), F.col("cls"))
    return _against_centre(rows, lambda x: F.min_by(x, edited), percent)


def _across_components(rows: DataFrame, percent: int) -> DataFrame:
    """All pairs of one bucket that are still in different components."""
    one, two = (
        rows.select(
            "key", F.col("cls").alias(x), F.col("n").alias(f"n{x}"), F.col("s").alias(f"s{x}"), F.col("component").alias(f"c{x}")
        )
        for x in "uv"
    )
    return (
        one.join(two, "key")
        .filter((F.col("cu") != F.col("cv")) & (F.col("u") < F.col("v")))
        .filter(_may_link(percent))
        .select("u", "v")
        .distinct()
    )


def _spanning_links(group: pa.Table, percent: int) -> tuple[list[int], list[int]]:
    """Links between the components of up to two blocks of sets, one for each merger."""
    cls, comp = group.column("cls").to_numpy(), group.column("component").to_numpy()
    block = group.column("block").to_numpy()
    lists = group.column("hashes").combine_chunks()
    flat = lists.flatten().to_numpy()
    size = np.diff(lists.offsets.to_numpy())
    owner = np.repeat(np.arange(len(cls)), size)
    number = np.unique(flat, return_inverse=True)[1]
    often = np.bincount(number)[number] > 1
    owner, number = owner[often], np.unique(number[often], return_inverse=True)[1]
    order = np.argsort(number, kind="stable")
    owner, number = owner[order], number[order]
    common = np.zeros((len(cls), len(cls)), dtype=np.float32)
    width = 1024
    for at in range(0, int(number[-1]) + 1 if len(number) else 0, width):
        lo, hi = np.searchsorted(number, (at, at + width))
        has = np.zeros((len(cls), width), dtype=np.float32)
        has[owner[lo:hi], number[lo:hi] - at] = 1
        common += has @ has.T
    linked = 100 * common >= percent * (size[:, None] + size[None, :] - common)
    linked &= comp[:, None] != comp[None, :]
    if block.min() != block.max():
        linked &= block[:, None] != block[None, :]
    parent = {int(c): int(c) for c in comp}

    def root(c: int) -> int:
        while parent[c] != c:
            parent[c] = c = parent[parent[c]]
        return c

    us, vs = [], []
    for i, j in zip(*np.nonzero(np.triu(linked, 1)), strict=True):
        a, b = root(int(comp[i])), root(int(comp[j]))
        if a != b:
            parent[a] = b
            us.append(int(min(cls[i], cls[j])))
            vs.append(int(max(cls[i], cls[j])))
    return us, vs


def _block_against_block(rows: DataFrame, sets: DataFrame, percent: int, scratch: Scratch) -> DataFrame:
    """Links across components within large buckets; sets meet in blocks, no pair becomes a row.

    Large buckets with a common class are one field. A field is cut into blocks of bounded
    content, and each two blocks meet in one task.
    """
    low = rows.groupBy("key").agg(F.min("cls").alias("v"))
    fields = connected_components(rows.join(low, "key").select(F.col("cls").alias("u"), "v"), scratch)
    placed = scratch.stash(
        rows.select("cls", "n", "component").distinct().join(fields.select(F.col("node").alias("cls"), F.col("component").alias("field")), "cls")
    )
    extent = placed.groupBy("field").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("content")).select(
        "field", F.greatest(F.ceil(F.col("m") / BLOCK_SETS), F.ceil(F.col("content") / BLOCK_CONTENT)).cast("int").alias("blocks")
    )
    dealt = (
        placed.join(extent, "field")
        .withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int"))
        .join(sets, "cls")
        .withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        .select("field", "cls", "component", "block", "hashes", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))
    )

    def meet(group: pa.Table) -> pa.Table:
        us, vs = _spanning_links(group, percent)
        return pa.table({"u": pa.array(us, pa.int64()), "v": pa.array(vs, pa.int64())})

    return dealt.groupBy("field", "i", "j").applyInArrow(meet, "u long, v long")


def _merged(components: DataFrame, links: DataFrame, scratch: Scratch) -> DataFrame:
    """Components after further links, which join the old components."""
    known = components.select(F.col("node"), F.col("component"))
    ends = links
    for x in "uv":
        ends = ends.join(known.withColumnRenamed("node", x), x, "left").withColumn(
            x, F.coalesce("component", x)
        ).drop("component")
    joined = connected_components(ends.select("u", "v"), scratch)
    moved = known.join(joined.select(F.col("node").alias("component"), F.col("component").alias("now")), "component", "left")
    fresh = joined.join(known.select("node"), "node", "left_anti")
    return moved.select("node", F.coalesce("now", "component").alias("component")).union(fresh.select("node", "component"))


def _able(rows: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Open bucket rows with their shared-shingle counts, without classes that can have no link.

    A shingle that no other open class has is in no intersection with any of them. Texts
    that differ from their group by edits of their own lose so many shingles that this
    settles them without a comparison.
    """
    open_sets = sets.join(rows.select("cls").distinct(), "cls", "left_semi")
    spread = open_sets.select("cls", F.explode("hashes").alias("h"))
    alone = spread.groupBy("h").agg(F.min("cls").alias("cls"), F.count(F.lit(1)).alias("m")).filter("m = 1")
    lone = alone.groupBy("cls").agg(F.count(F.lit(1)).alias("lone"))
    counted = rows.drop("s", "component").join(lone, "cls", "left").withColumn("s", F.col("n") - F.coalesce("lone", F.lit(0)))
    return counted.drop("lone").filter(100 * F.col("s") >= percent * F.col("n"))


def near_duplicates(docs: DataFrame, *, width: int = 5, percent: int = 80) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id, kept.

    Two texts are linked when their sets of ``width``-word shingles have a Jaccard
    likeness of at least ``percent``/100. Null and empty texts have no shingles and are
    linked with nothing; a null doc_id forms groups as any other and is never the
    smallest. Rows that repeat a doc_id are told apart by their texts. Other columns of
    ``docs`` are not read. An empty table gives an empty result.
    """
    grouped = _grouped(docs, width, percent, keyed=False)
    smallest = grouped.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    return grouped.join(smallest, "component").select(
        "doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept")
    )


def representatives(docs: DataFrame, *, width: int = 5, percent: int = 80) -> DataFrame:
    """doc_id and text_key (xxhash64 of the text) of one text of each group of near_duplicates.

    It is that of the smallest doc_id, and of several texts with that id the one with the
    smallest key; a null doc_id comes last.
    """
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "text_key")).alias("first")
    return _grouped(docs, width, percent, keyed=True).groupBy("component").agg(first).select("first.doc_id", "first.text_key")


def _grouped(docs: DataFrame, width: int, percent: int, keyed: bool) -> DataFrame:
    """Each row of ``docs`` with its component."""
    spark = docs.sparkSession
    scratch = Scratch(spark)
    signed = scratch.stash(sign(docs, width, keyed).withColumn("row", F.monotonically_increasing_id()))
    classes = scratch.stash(
        signed.filter("digest is not null").groupBy("digest").agg(F.min("row").alias("cls"))
    )
    banded = (
        signed.join(classes.select(F.col("cls").alias("row")), "row", "left_semi")
        .select(F.explode("bands").alias("key"), F.col("row").alias("cls"), F.col("n_shingles").alias("n"))
        .withColumn("s", F.col("n"))
    )
    busy = banded.groupBy("key").agg(F.count(F.lit(1)).alias("m")).filter("m > 1").select("key")
    buckets = scratch.stash(banded.join(busy, "key", "left_semi"))

    first = _against_centre(buckets, F.min, percent)
    active = buckets.select("cls").distinct()
    wanted = scratch.stash(
        signed.join(active.withColumnRenamed("cls", "row"), "row", "left_semi").select(
            F.col("row").alias("cls"), "doc_id", "digest"
        )
    )
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(
        wanted.select(F.col("doc_id").alias("wanted_id")).distinct(),
        F.col("doc_id").eqNullSafe(F.col("wanted_id")),
        "left_semi",
    )
    sets = scratch.stash(
        _full_sets(texts, width).join(wanted.select("cls", "digest"), "digest").select("cls", "hashes")
    )
    if sets.count() > wanted.count():  # rows that repeat a doc_id and its text: one set a class
        repeated, sets = sets, scratch.stash(sets.groupBy("cls").agg(F.first("hashes").alias("hashes")))
        scratch.drop(repeated)

    components = scratch.stash(connected_components(scratch.stash(_confirmed(first, sets, percent)), scratch))
    rest = scratch.stash(_mixed(_able(scratch.stash(_mixed(buckets, components)), sets, percent), components))
    def by_core(rows: DataFrame) -> DataFrame:
        return _confirmed(_against_core(rows, percent), sets, percent)

    def across(rows: DataFrame) -> DataFrame:
        crowd = rows.groupBy("key").agg((F.count(F.lit(1)) > LARGE_BUCKET).alias("large"))
        sized = scratch.stash(rows.join(crowd, "key"))
        few = _confirmed(_across_components(sized.filter("not large"), percent), sets, percent)
        many = sized.filter("large").drop("large")
        return few if many.isEmpty() else few.union(_block_against_block(many, sets, percent, scratch))

    for compare in (by_core, across):
        if rest.isEmpty():
            break
        links = scratch.stash(compare(rest))
        if not links.isEmpty():
            components = scratch.stash(_merged(components, links, scratch))
            rest = scratch.stash(_mixed(rest, components))
    scratch.drop(sets, buckets)

    placed = signed.join(classes, "digest", "left").select(
        "doc_id", "n_shingles", F.coalesce("cls", "row").alias("cls"), *(["text_key"] if keyed else [])
    )
    return placed.join(components.withColumnRenamed("node", "cls"), "cls", "left").withColumn(
        "component", F.coalesce("component", "cls")
    )
