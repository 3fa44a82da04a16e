"""Document quality by a classifier shrunk through a site hierarchy.

A linear model over hashed words and a few text measures gives each document's own evidence,
calibrated so that labelled documents get the label rate on average. Hosts and the
paths below them add theirs: the expected share of good documents of a path is shrunk
towards its host's, the host's towards the corpus's, each with a prior strength estimated
from how much the groups differ (method of moments). A document's own evidence is left out
of its site's, so a site with one document says nothing about it. All statistics are
grouped aggregations over the whole corpus; only the classifier is fitted on a bounded
sample of labelled rows.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch, join_facts
from multisieve.llm.linear import Sparse, fit, informative, sigmoid

SAMPLE = 10_000
BUCKETS, FEATURES = 1 << 17, 4000
SITE_WEIGHT = 0.5
_SYMBOL = re.compile(r"[^\w\s]")
_UPPER = re.compile(r"[A-ZÀ-ÖØ-Þ]")
_MARKS = re.compile(r"[#$%&*|~^<>{}\[\]\\=+@]")
MEASURES = 8
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))


def measures(text: str) -> list[float]:
    """Shares and ratios of a whole text; all zero for an empty one."""
    n = len(text)
    words = text.split()
    if not words:
        return [0.0] * MEASURES
    lines = text.split("\n")
    return [
        min(1.0, 4 * len(_SYMBOL.findall(text)) / n),
        min(1.0, 4 * len(_UPPER.findall(text)) / n),
        min(1.0, 10 * len(_MARKS.findall(text)) / n),
        min(1.0, 8 * text.count("!") / n),
        len(set(words)) / len(words),
        len(set(lines)) / len(lines),
        sum(a == b for a, b in zip(words, words[1:], strict=False)) / len(words),
        min(1.0, sum(w == "|" for w in words) / len(words) * 2),
    ]


def word_features(text: str) -> np.ndarray:
    """Buckets of the distinct words and word pairs of a whole text, A-Z lower-cased."""
    words = text.encode("utf-8", "surrogatepass").translate(_LOWER).split()
    found = set(words)
    found.update(a + b" " + b for a, b in zip(words, words[1:], strict=False))
    return np.fromiter({zlib.crc32(w) % BUCKETS for w in found}, dtype=np.int64)


@dataclass
class Evidence:
    """Weights of the document classifier; ``shift`` moves scores to the label rate."""

    chosen: np.ndarray
    words: np.ndarray
    measures: np.ndarray
    bias: float
    shift: float

    def score(self, text: str) -> float:
        f = word_features(text)
        place = np.minimum(np.searchsorted(self.chosen, f), max(0, len(self.chosen) - 1))
        known = place[self.chosen[place] == f] if len(self.chosen) else place[:0]
        z = self.words[known].sum() / np.sqrt(max(1, len(known))) + np.dot(self.measures, measures(text))
        return float(sigmoid(np.array([z + self.bias + self.shift]))[0])


def fit_evidence(docs: DataFrame, labels: DataFrame, good: Column, sample: int) -> Evidence:
    """The document classifier, fitted on at most ``sample`` labelled rows, half of each sort."""
    marks = labels.select(F.col("doc_id").cast("long").alias("doc_id"), good.cast("int").alias("good")).dropna()
    half = [marks.filter(F.col("good") == g).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample // 2) for g in (0, 1)]

    def run(batches):
        for batch in batches:
            texts = [t or "" for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0), batch.column(1), pa.array([measures(t) for t in texts], pa.list_(pa.float64())),
                    pa.array([np.sort(word_features(t)).astype(np.int32) for t in texts], pa.list_(pa.int32())),
                ],
                ["doc_id", "good", "x", "f"],
            )

    chosen = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(half[0].union(half[1])), "doc_id").select("doc_id", "good", "text")
    got = chosen.mapInArrow(run, "doc_id long, good int, x array<double>, f array<int>").toArrow()
    none = np.zeros(0, np.int64)
    if not got.num_rows:
        return Evidence(none, np.zeros(0), np.zeros(MEASURES), 0.0, 0.0)
    order = np.lexsort((got.column(1).to_numpy(), got.column(0).to_numpy()))
    x = got.column(2).combine_chunks().flatten().to_numpy().reshape(-1, MEASURES)[order]
    y = got.column(1).to_numpy()[order].astype(float)
    lists = got.column(3).combine_chunks().take(pa.array(order))
    every = Sparse(np.repeat(np.arange(len(y)), np.diff(lists.offsets.to_numpy())), lists.flatten().to_numpy().astype(np.int64), len(y), BUCKETS)
    kept = informative(every, y, FEATURES)
    some = every.only(kept)
    scale = 1 / np.sqrt(np.maximum(1, np.bincount(some.owner, minlength=len(y))))
    some.scale = scale
    w, v, b = fit(some, x, y, rounds=300, rate=0.6, ridge=0.3)
    z = some.dot(w) + x @ v + b
    rate = marks.agg(F.avg("good")).first()[0]
    # The sample is balanced and the labels are not: each row counts as its sort's part of the labels.
    part = np.where(y > 0, rate / max(y.mean(), 1e-9), (1 - rate) / max(1 - y.mean(), 1e-9))
    low, high = -20.0, 20.0
    for _ in range(50):
        shift = (low + high) / 2
        low, high = (shift, high) if np.average(sigmoid(z + shift), weights=part) < rate else (low, shift)
    return Evidence(kept, w, v, b, shift)


def _strength(groups: DataFrame, mean: Column, prior: Column, n: Column) -> float:
    """Prior strength: how many documents a group's prior is worth (method of moments)."""
    row = groups.filter(n > 1).agg(
        F.sum(n * (mean - prior) ** 2).alias("ss"), F.sum(n).alias("n"), F.sum(n * prior * (1 - prior)).alias("v"), F.count(F.lit(1)).alias("k")
    ).first()
    if not row["n"] or not row["v"] or row["k"] < 2:
        return 50.0
    within = row["v"] / row["n"]
    size = row["n"] / row["k"]
    between = max(row["ss"] / row["n"] - within / size, 1e-6)
    return float(min(1e4, max(1.0, within / between - 1)))


def _logit(p: Column) -> Column:
    bounded = F.least(F.greatest(p, F.lit(1e-6)), F.lit(1 - 1e-6))
    return F.log(bounded / (1 - bounded))


def score_quality(
    docs: DataFrame, labels: DataFrame, *,
    host: str = "source", path: str = "lang", good: Column | None = None, sample: int = SAMPLE, threshold: float = 0.5,
) -> DataFrame:
    """doc_id, p_text, host_share, path_share, quality (posterior) and keep of every row.

    ``host`` and ``path`` name the columns of the site hierarchy; null hosts and paths are
    a group of their own. Empty and null texts have all measures zero. Without labelled
    rows the text says nothing (0.5). Repeated rows are judged alike up to what they leave
    out of their site. An empty table gives an empty result; other columns are not read.
    """
    evidence = docs.sparkSession.sparkContext.broadcast(fit_evidence(docs, labels, F.col("quality") == 1 if good is None else good, sample))

    def run(batches):
        for batch in batches:
            judge = evidence.value
            scores = [judge.score(t or "") for t in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(3)), pa.array(scores, pa.float64())], ["doc_id", "host", "path", "p_text"])

    scratch = Scratch(docs.sparkSession)
    scored = scratch.stash(
        docs.select(
            F.col("doc_id").cast("long").alias("doc_id"),
            F.coalesce(F.col(host).cast("string"), F.lit("")).alias("host"),
            F.coalesce(F.col(path).cast("string"), F.lit("")).alias("path"),
            "text",
        ).mapInArrow(run, "doc_id long, host string, path string, p_text double")
    )
    paths = scratch.stash(scored.groupBy("host", "path").agg(F.sum("p_text").alias("ps"), F.count(F.lit(1)).alias("pn")))
    hosts = scratch.stash(paths.groupBy("host").agg(F.sum("ps").alias("hs"), F.sum("pn").alias("hn")))
    whole = hosts.agg(F.sum("hs").alias("s"), F.sum("hn").alias("n")).first()
    prior = float(whole["s"] / whole["n"]) if whole["n"] else 0.5
    host_strength = _strength(hosts, F.col("hs") / F.col("hn"), F.lit(prior), F.col("hn"))
    both = paths.join(hosts, "host")
    path_strength = _strength(
        both, F.col("ps") / F.col("pn"), (F.col("hs") + host_strength * prior) / (F.col("hn") + host_strength), F.col("pn")
    )
    own = F.col("p_text")
    host_share = (F.col("hs") - own + host_strength * prior) / (F.col("hn") - 1 + host_strength)
    path_share = (F.col("ps") - own + path_strength * F.col("host_share")) / (F.col("pn") - 1 + path_strength)
    logit = _logit(own) + SITE_WEIGHT * (_logit(F.col("path_share")) - _logit(F.lit(prior)))
    return (
        join_facts(scored, both, ["host", "path"], "pn", int(whole["n"] or 0))
        .withColumn("host_share", host_share)
        .withColumn("path_share", path_share)
        .withColumn("quality", 1 / (1 + F.exp(-logit)))
        .select("doc_id", "p_text", "host_share", "path_share", "quality", (F.col("quality") >= threshold).alias("keep"))
    )
