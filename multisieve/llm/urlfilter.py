"""URL filter: longest matching rule, else logistic regression on hashed character n-grams.

A rule is ``host/path-prefix``. It fits its host and every subdomain when the url's path
starts with the rule's path; the longest fitting rule decides (of equally long ones that
with the longer host). Lookup walks the url's own host suffixes, so its cost does not grow
with the number of rules. Urls that no rule fits go to a linear model over hashed n-grams
of host and path, trained on the driver from a small labelled url table.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RULES = (
    ("allow", "com/"),
    ("block", "example.com/en/"),
    ("allow", "www.example.com/en/"),
    ("block", "net/es/"),
    ("block", "net/fr/"),
)
BUCKETS, GRAMS = 1 << 15, (3, 4, 5)
LABELLED = 20_000

# The small labelled url table: hosts and paths are put together from these words.
UNWANTED = (
    "casino win poker bet slots pills cheap viagra pharmacy loan payday replica porn xxx adult escort"
    " spam farm seo backlinks crypto giveaway jackpot lottery torrent crack keygen clickbait hack weight-loss"
).split()
WANTED = (
    "news wiki docs library university research school museum health science travel recipes garden music"
    " blog forum weather sports history archive journal city council review photo learning code support"
    " family books theatre nature market radio"
).split()
ENDINGS = ("example.com", "example.org", "example.net", "site.org", "portal.net")
SHAPES = ("{w}.{e}/en/{n}", "www.{w}-{v}.{e}/en/{n}.html", "blog.{w}.{e}/de/{n}/", "{w}{v}.{e}/fr/{n}", "{v}-{w}.{e}/es/{n}", "m.{v}.{e}/{w}/{n}")

_URL = re.compile(r"\A.*?://([^/?#]*)([^?#]*)", re.S)
_UPPER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def split_url(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty for null or where ``://`` is missing."""
    m = _URL.match(url or "")
    return (m[1].translate(_UPPER), m[2]) if m else ("", "")


class Rules:
    """Rules by host; each host's path prefixes from long to short."""

    def __init__(self, rules: Iterable[tuple[str, str]]):
        self.by_host: dict[str, list[tuple[str, str, str]]] = {}
        for verdict, rule in rules:
            host, slash, path = rule.partition("/")
            self.by_host.setdefault(host, []).append((slash + path, rule, verdict))
        for paths in self.by_host.values():
            paths.sort(key=lambda x: -len(x[0]))

    def find(self, host: str, path: str) -> tuple[str, str] | None:
        """(rule, verdict) of the longest rule that fits, or None."""
        best, at = None, 0
        while host and at >= 0:
            for prefix, rule, verdict in self.by_host.get(host[at:], ()):
                if path.startswith(prefix):
                    if best is None or len(rule) > len(best[0]):
                        best = rule, verdict
                    break
            at = host.find(".", at) + 1 or -1
        return best


def labelled_rows(labelled: DataFrame) -> list[tuple[str, str, int]]:
    """(host, path, 1 for unwanted) of a labelled url table with columns url and unwanted.

    Urls without ``://`` and null labels are left out; of tables beyond ``LABELLED`` rows a
    fixed sample by hash is taken.
    """
    some = labelled.select("url", F.col("unwanted").cast("int").alias("unwanted")).dropna().orderBy(F.xxhash64("url"), "url", "unwanted").limit(LABELLED)
    rows = [(*split_url(r["url"]), r["unwanted"]) for r in some.collect()]
    return [r for r in rows if r[0] or r[1]]


def seed_urls() -> list[tuple[str, str, int]]:
    """(host, path, 1 for unwanted) rows of the labelled table, a few hundred."""
    rows = []
    for label, words in ((1, UNWANTED), (0, WANTED)):
        for i, w in enumerate(words):
            for j, shape in enumerate(SHAPES):
                v = words[(i * 7 + j * 3 + 1) % len(words)]
                url = shape.format(w=w, v=v, e=ENDINGS[(i + j) % len(ENDINGS)], n=100 + (37 * i + 11 * j) % 900)
                host, _, path = url.partition("/")
                rows.append((host, "/" + path, label))
    return rows


def features(host: str, path: str) -> np.ndarray:
    """Buckets of the distinct n-grams of the whole host and of the path, digits as one sign."""
    found = set()
    for tag, text in (("h", "^" + re.sub(r"\d+", "0", host) + "$"), ("p", re.sub(r"\d+", "0", path))):
        for n in GRAMS:
            found.update(tag + text[k : k + n] for k in range(max(0, len(text) - n + 1)))
    return np.array(sorted({zlib.crc32(x.encode("utf-8", "surrogatepass")) % BUCKETS for x in found}), dtype=np.int64)


def train(rows: list[tuple[str, str, int]], *, rounds: int = 300, rate: float = 0.5, ridge: float = 1e-3) -> np.ndarray:
    """Weights of the logistic regression, the last one is the bias (full-batch AdaGrad); all zero without rows."""
    if not rows:
        return np.zeros(BUCKETS + 1)
    sets = [features(h, p) for h, p, _ in rows]
    y = np.array([label for *_, label in rows], dtype=float)
    owner = np.repeat(np.arange(len(rows)), [len(s) for s in sets])
    flat = np.concatenate(sets)
    scale = 1 / np.sqrt(np.array([max(1, len(s)) for s in sets], dtype=float))
    w, seen = np.zeros(BUCKETS + 1), np.full(BUCKETS + 1, 1e-8)
    for _ in range(rounds):
        z = np.bincount(owner, w[flat], len(rows)) * scale + w[-1]
        error = (1 / (1 + np.exp(-z)) - y) / len(rows)
        g = np.append(np.bincount(flat, (error * scale)[owner], BUCKETS), error.sum()) + ridge * w / len(rows)
        seen += g * g
        w -= rate * g / np.sqrt(seen)
    return w


def score(weights: np.ndarray, host: str, path: str) -> float:
    f = features(host, path)
    z = weights[f].sum() / np.sqrt(max(1, len(f))) + weights[-1]
    return float(1 / (1 + np.exp(-z)))


def judge_urls(
    pages: DataFrame,
    *,
    rules: Iterable[tuple[str, str]] = RULES,
    labelled: DataFrame | list[tuple[str, str, int]] | None = None,
    threshold: float = 0.8,
) -> DataFrame:
    """page_id, host, path, rule, verdict and the model's score of every row of ``pages``.

    ``labelled`` is a small table of labelled urls (see ``labelled_rows``), or its rows;
    without it the model learns from ``seed_urls``. ``rule`` is null where none fits and the model decides (block at ``threshold`` or
    more). Null urls and urls without ``://`` have empty host and path and are judged by
    the model, which allows them. Repeated rows are judged alike; other columns are not
    read; an empty table gives an empty result.
    """
    table = Rules(list(rules))
    rows = seed_urls() if labelled is None else labelled_rows(labelled) if isinstance(labelled, DataFrame) else labelled
    weights = train(rows)
    shared = pages.sparkSession.sparkContext.broadcast(weights)

    def run(batches):
        w = shared.value
        for batch in batches:
            hosts, paths, names, verdicts, scores = [], [], [], [], []
            for url in batch.column(1).to_pylist():
                host, path = split_url(url)
                found = table.find(host, path)
                s = score(w, host, path) if host or path else 0.0
                hosts.append(host)
                paths.append(path)
                names.append(found[0] if found else None)
                verdicts.append(found[1] if found else "block" if s >= threshold else "allow")
                scores.append(s)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(x, pa.string()) for x in (hosts, paths, names, verdicts)), pa.array(scores, pa.float64())],
                ["page_id", "host", "path", "rule", "verdict", "score"],
            )

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "url").mapInArrow(
        run, "page_id long, host string, path string, rule string, verdict string, score double"
    )
