"""Document fingerprints from prefix polynomial hashes.

``PrefixHashes`` keeps, for one text, the modular prefix sums of its code points under two
prime moduli. Any two spans, of one text or of two, are compared in constant time, and the
longest common extension of two positions is found by binary search over its length.

A fingerprint is made of spans of that array and stays comparable without the text:

* the length and the hash of the whole text (equal texts, equal fingerprints),
* hashes of prefixes and of suffixes at lengths of a fixed geometric grid: two
  fingerprints give their longest common prefix and suffix, to a grid step, by binary
  search over the grid,
* a sketch: all spans of ``SPAN`` code points are hashed from the array, and the smallest
  hash of each of ``SLOTS`` residue classes is kept.

Likeness is 1 for equal whole hashes, else the larger of the shared prefix and suffix as a
part of the longer text and of the Dice likeness that the sketches show.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.llm.shingles import mix

MODULI = (2147483647, 2147483629)
BASES = (911382323, 972663749)
SPAN, SLOTS = 12, 64
GRID = (*range(1, 8), *dict.fromkeys(int(round(8 * 2 ** (k / 4))) for k in range(89)))


class _Powers:
    """base^i and base^-i modulo each prime, grown to the longest text met."""

    def __init__(self):
        self.up = [np.ones(1, np.uint64) for _ in MODULI]
        self.down = [np.ones(1, np.uint64) for _ in MODULI]

    def reach(self, n: int) -> None:
        for k, (p, base) in enumerate(zip(MODULI, BASES, strict=True)):
            for table, factor in ((self.up, base), (self.down, pow(base, -1, p))):
                while len(table[k]) < n:
                    jump = np.uint64(pow(factor, len(table[k]), p))
                    table[k] = np.concatenate([table[k], table[k] * jump % np.uint64(p)])


_POWERS = _Powers()


class PrefixHashes:
    """Span equality and longest common extensions of a text, by its modular prefix sums."""

    def __init__(self, codes: np.ndarray):
        self.n = len(codes)
        _POWERS.reach(self.n + 1)
        values = codes.astype(np.uint64) + np.uint64(1)
        self.sums = []
        for k, p in enumerate(MODULI):
            terms = values * _POWERS.up[k][: self.n] % np.uint64(p)
            self.sums.append(np.concatenate([np.zeros(1, np.uint64), np.cumsum(terms) % np.uint64(p)]))

    @classmethod
    def of(cls, text: str) -> PrefixHashes:
        return cls(np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32))

    def spans(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        """One 62-bit hash for each span [start, stop), equal for equal spans anywhere."""
        both = []
        for k, p in enumerate(MODULI):
            q = np.uint64(p)
            both.append((self.sums[k][stop] + q - self.sums[k][start]) % q * _POWERS.down[k][start] % q)
        return both[0] << np.uint64(31) | both[1]

    def span(self, start: int, stop: int) -> int:
        return int(self.spans(np.array([start]), np.array([stop]))[0])

    def common_extension(self, i: int, other: PrefixHashes, j: int) -> int:
        """Length of the longest common run that begins at i here and at j there."""
        low, high = 0, min(self.n - i, other.n - j)
        while low < high:
            mid = (low + high + 1) // 2
            if self.span(i, i + mid) == other.span(j, j + mid):
                low = mid
            else:
                high = mid - 1
        return low


def _hex(values: np.ndarray, digits: int) -> str:
    raw = values.astype(">u8").tobytes().hex()
    return "".join(raw[k + 16 - digits : k + 16] for k in range(0, len(raw), 16))


def fingerprint(hashes: PrefixHashes) -> str:
    """length : whole hash : prefix hashes : suffix hashes : sketch."""
    n = hashes.n
    whole = hashes.span(0, n)
    sizes = np.array([g for g in GRID if g <= n], dtype=np.int64)
    ends = mix(hashes.spans(np.zeros_like(sizes), sizes))
    tails = mix(hashes.spans(n - sizes, np.full_like(sizes, n)))
    slots = np.full(SLOTS, np.iinfo(np.uint64).max, np.uint64)
    if n >= SPAN:
        at = np.arange(n - SPAN + 1)
        grams = mix(hashes.spans(at, at + SPAN))
        np.minimum.at(slots, (grams & np.uint64(SLOTS - 1)).astype(np.intp), grams >> np.uint64(6))
    return f"{n}:{whole:016x}:{_hex(ends, 6)}:{_hex(tails, 6)}:{_hex(slots, 6)}"


def _shared_grid(a: str, b: str) -> int:
    """Longest grid length at which the two agree, by binary search (agreement is monotone)."""
    low, high = 0, min(len(a), len(b)) // 6
    while low < high:
        mid = (low + high + 1) // 2
        if a[6 * mid - 6 : 6 * mid] == b[6 * mid - 6 : 6 * mid]:
            low = mid
        else:
            high = mid - 1
    return GRID[low - 1] if low else 0


def likeness(one: str, two: str) -> float:
    """Likeness of two fingerprints, 0 to 1; symmetric, 1 for equal texts."""
    if one == two:
        return 1.0
    n, _, ends, tails, sketch = one.split(":")
    m, _, ends2, tails2, sketch2 = two.split(":")
    longer, shorter = max(int(n), int(m)), min(int(n), int(m))
    if not shorter:
        return 0.0
    affix = min(shorter, _shared_grid(ends, ends2) + _shared_grid(tails, tails2)) / longer
    same = used = 0
    for k in range(0, 6 * SLOTS, 6):
        x, y = sketch[k : k + 6], sketch2[k : k + 6]
        if x != "ffffff" or y != "ffffff":
            used += 1
            same += x == y
    jaccard = same / used if used else 0.0
    return min(1.0, max(affix, 2 * jaccard / (1 + jaccard)))


RESULT = (
    "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string,"
    " near_edited double, near_next double"
)


def _cuts_from(cuts: list[int], value: Column) -> Column:
    """How many of the sorted ``cuts`` are no smaller than ``value``: 0 for the highest ids.

    The cuts stand in rows of about the square root of their number; one row is picked by
    its largest cut, so neither the expression nor the work grows with the cuts themselves.
    """
    if not cuts:
        return F.lit(0)
    width = max(1, math.isqrt(len(cuts)))
    rows = [cuts[k : k + width] for k in range(0, len(cuts), width)]
    numbers = lambda x: F.split(x, ",").cast("array<bigint>")
    tops = numbers(F.lit(",".join(str(r[-1]) for r in rows)))
    whole = F.split(F.lit(";".join(",".join(map(str, r)) for r in rows)), ";")
    above = F.size(F.filter(tops, lambda t: t < value))  # rows that lie below the value
    inside = F.when(above >= len(rows), 0).otherwise(F.size(F.filter(numbers(F.get(whole, above)), lambda c: c < value)))
    return (F.lit(len(cuts)) - F.least(above * width + inside, F.lit(len(cuts)))).cast("int")


def _with_next(docs: DataFrame, blocks: int) -> DataFrame:
    """Rows dealt into blocks of neighbouring doc_id, each block followed by the next one's first row.

    Only doc_id is read to find the block limits and each block's first row; the texts are
    shuffled once. Rows of one doc_id share a block.
    """
    spark = docs.sparkSession
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"))
    cuts = ids.agg(F.percentile_approx("doc_id", [k / blocks for k in range(1, blocks)], 20 * blocks)).first()[0]
    cuts = sorted(set(cuts or []))
    block = F.when(F.col("doc_id").isNull(), F.lit(len(cuts) + 1)).otherwise(_cuts_from(cuts, F.col("doc_id")))
    heads = ids.groupBy(block.alias("block")).agg(F.max("doc_id").alias("head")).orderBy("block").collect()
    follows = {}  # block -> the block whose tail takes this block's head
    for k, row in enumerate(heads):
        follows[row["head"], row["block"]] = heads[k - 1]["block"]
    links = spark.createDataFrame(
        [(b, h, t) for (h, b), t in follows.items()], "head_block int, head_id long, tail_of int"
    )
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), block.alias("block"))
    ghosts = base.join(
        F.broadcast(links),
        (F.col("block") == F.col("head_block")) & F.col("doc_id").eqNullSafe(F.col("head_id")),
    ).select("doc_id", "text", F.col("tail_of").alias("block"), F.lit(1).alias("ghost"))
    return base.withColumn("ghost", F.lit(0)).select("doc_id", "text", "block", "ghost").union(ghosts)


def fingerprint_neighbours(docs: DataFrame, *, blocks: int | None = None) -> DataFrame:
    """Fingerprints of every text and of its edited text, with their likenesses.

    The edited text is the text with its last floor(n/2) code points replaced by the first
    as many (or all) of the next document in descending doc_id, the first one after the
    last. Null texts count as empty. Rows that repeat a doc_id follow one another by text;
    a null doc_id comes after all others. A single row is its own next one. An empty table
    gives an empty result; other columns are not read.
    """
    spark = docs.sparkSession
    blocks = blocks or max(8, 16 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = _with_next(docs, blocks).repartition("block").sortWithinPartitions(
        "block", "ghost", F.col("doc_id").desc_nulls_last(), "text"
    )

    def rows(batches):
        for batch in batches:
            yield from zip(*(batch.column(k).to_pylist() for k in range(4)), strict=True)

    def emit(doc_id, text, hashes, print_, next_text, next_print):
        half = hashes.n // 2
        edited = text[: hashes.n - half] + next_text[:half]
        edited_print = fingerprint(PrefixHashes.of(edited))
        return (
            doc_id,
            hashes.n,
            hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(),
            print_,
            edited_print,
            likeness(print_, edited_print),
            likeness(print_, next_print),
        )

    def run(batches):
        held, out = None, []
        for doc_id, text, block, ghost in rows(batches):
            if held and held[0] == block and held[5]:
                continue  # later rows of a ghost head with a repeated doc_id
            hashes = PrefixHashes.of(text)
            print_ = fingerprint(hashes)
            if held and held[0] == block:
                out.append(emit(*held[1:5], text, print_))
            held = (block, doc_id, text, hashes, print_, ghost)
            if len(out) >= 500:
                yield _batch(out)
                out = []
        if out:
            yield _batch(out)

    return dealt.mapInArrow(run, RESULT)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
    names = [x.split()[0] for x in RESULT.split(",")]
    columns = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)
