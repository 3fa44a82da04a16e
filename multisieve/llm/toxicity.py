"""Toxicity by a chain of linear classifiers.

Categories are predicted one after another. The model of each category sees hashed words
and word beginnings, and the probabilities of the categories before it. In training those
are out-of-fold predictions, so a later link learns how reliable an earlier one is on texts
it has not seen; in use they come from the model fitted on all folds.

Training takes a bounded sample of labelled rows (``sample`` rows, of each class of the
last category at most half); scoring is one narrow pass over all whole texts.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.llm.linear import Sparse, fit, informative, sigmoid

WIDTH = 1 << 20
SAMPLE = 10_000
FOLDS = 3
FEATURES = 3000
_WORD = re.compile(r"[^\W\d_]+")


def features(text: str) -> np.ndarray:
    """Distinct buckets of a text's words and of their first four to six letters."""
    found = set()
    for w in set(_WORD.findall(text.lower())):
        raw = w.encode("utf-8", "surrogatepass")
        found.add(zlib.crc32(raw) % WIDTH)
        for n in (4, 5, 6):
            if len(w) > n:
                found.add(zlib.crc32(w[:n].encode("utf-8", "surrogatepass"), n) % WIDTH)
    return np.fromiter(found, dtype=np.int64, count=len(found))


class Link:
    """One category's model: chosen features, weights for them and for earlier categories."""

    def __init__(self, x: Sparse, earlier: np.ndarray, y: np.ndarray):
        self.chosen = informative(x, y, FEATURES)
        self.w, self.v, self.b = fit(x.only(self.chosen), earlier, y)

    def predict(self, x: Sparse, earlier: np.ndarray) -> np.ndarray:
        return sigmoid(x.only(self.chosen).dot(self.w) + earlier @ self.v + self.b)

    def table(self) -> np.ndarray:
        out = np.zeros(WIDTH, dtype=np.float32)
        out[self.chosen] = self.w
        return out


def train_chain(x: Sparse, labels: np.ndarray, fold: np.ndarray) -> tuple[list[Link], np.ndarray]:
    """The chain's models and the out-of-fold probabilities, one column a category."""
    held_out = np.zeros((x.rows, 0))
    links = []
    for c in range(labels.shape[1]):
        y, column = labels[:, c].astype(float), np.zeros(x.rows)
        for k in range(FOLDS):
            inside = fold != k
            if inside.any() and not inside.all():
                model = Link(x.take(inside), held_out[inside], y[inside])
                column[~inside] = model.predict(x.take(~inside), held_out[~inside])
        links.append(Link(x, held_out, y))
        held_out = np.column_stack([held_out, column])
    return links, held_out


def labelled_sample(docs: DataFrame, labels: DataFrame, categories: Sequence[tuple[str, Column]], sample: int) -> DataFrame:
    """doc_id, text and 0/1 categories of at most ``sample`` labelled rows, chosen by hash."""
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), *(c.cast("int").alias(f"is_{n}") for n, c in categories)).dropna()
    last = f"is_{categories[-1][0]}"
    order = [F.xxhash64("doc_id"), F.col("doc_id"), *(F.col(f"is_{n}") for n, _ in categories)]
    sides = [marks.filter(F.col(last) == side).orderBy(*order).limit(sample // 2) for side in (0, 1)]
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(sides[0].union(sides[1])), "doc_id")


def fit_chain(
    docs: DataFrame, labels: DataFrame, categories: Sequence[tuple[str, Column]], *, sample: int = SAMPLE
) -> tuple[list[Link], dict[str, float]]:
    """Models in chain order and, for each category, the out-of-fold share judged right."""
    names = [n for n, _ in categories]

    def run(batches):
        for batch in batches:
            lists = [features(t or "") for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(lists, pa.list_(pa.int32())), *(batch.column(2 + k) for k in range(len(names)))],
                ["doc_id", "found", *(f"is_{n}" for n in names)],
            )

    schema = "doc_id long, found array<int>, " + ", ".join(f"is_{n} int" for n in names)
    got = labelled_sample(docs, labels, categories, sample).mapInArrow(run, schema).toArrow().combine_chunks()
    order = np.lexsort((got.column(0).to_numpy(),))
    lists = [np.asarray(x) for x in got.column(1).combine_chunks().to_numpy(zero_copy_only=False)] if len(got) else []
    x = Sparse.of([lists[k] for k in order], WIDTH)
    y = np.column_stack([got.column(2 + k).to_numpy()[order] for k in range(len(names))]) if len(got) else np.zeros((0, len(names)))
    fold = np.array([zlib.crc32(str(k).encode()) % FOLDS for k in got.column(0).to_numpy()[order]], dtype=int)
    links, held_out = train_chain(x, y, fold)
    right = {n: float(((held_out[:, k] >= 0.5) == (y[:, k] > 0.5)).mean()) if len(y) else 1.0 for k, n in enumerate(names)}
    return links, right


def score_toxicity(
    docs: DataFrame,
    labels: DataFrame,
    *,
    categories: Sequence[tuple[str, Column]] | None = None,
    sample: int = SAMPLE,
    threshold: float = 0.5,
    keep: Sequence[str] = ("doc_id",),
) -> DataFrame:
    """``keep`` columns, one probability p_<category> a category, and toxic (boolean).

    The last category is the verdict; by default the chain is low quality, then toxic, from
    the 0/1 columns of ``labels``. Null and empty texts have probability 0 and are not
    toxic. Without labelled rows every probability is that of the untrained model and
    nothing is toxic. Repeated rows are judged alike; an empty table gives an empty result.
    """
    categories = categories or (("low_quality", F.col("quality") == 0), ("toxic", F.col("toxic") == 1))
    links, _ = fit_chain(docs, labels, categories, sample=sample)
    trained = bool(links) and any(len(k.chosen) for k in links)
    shared = docs.sparkSession.sparkContext.broadcast([(k.table(), k.v, k.b) for k in links])
    fields = [docs.schema[c] for c in keep]
    count = len(fields)
    names = [*(f.name for f in fields), *(f"p_{n}" for n, _ in categories), "toxic"]
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in fields), *(f"p_{n} double" for n, _ in categories), "toxic boolean"])

    def run(batches):
        models = shared.value
        for batch in batches:
            probs = np.zeros((batch.num_rows, len(models)))
            for r, text in enumerate(batch.column(count).to_pylist()):
                if not text or not trained:
                    continue
                f = features(text)
                for c, (w, v, b) in enumerate(models):
                    probs[r, c] = sigmoid(w[f].sum() + probs[r, :c] @ v + b)
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(k) for k in range(count)), *(pa.array(probs[:, c]) for c in range(len(models))), pa.array(probs[:, -1] >= threshold)],
                names,
            )

    return docs.select(*(F.col(f"`{c}`") for c in keep), F.col("text").alias("scored_text")).mapInArrow(run, schema)
