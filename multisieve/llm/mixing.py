"""Soft-membership mixing of sources to target weights, in DataFrame functions only.

1. A classifier over hashed words is counted from the labelled table (a bounded sample of
   labelled rows): log-likelihoods of ``BUCKETS`` word buckets for each domain.
2. Every whole text gets its domain posterior by one narrow expression: words are hashed,
   their weights summed and put through a softmax. Long texts are tempered, so membership
   stays soft.
3. Projected-gradient least squares finds nonnegative rates, one a document, for which the
   expected tokens of each domain meet their targets, with a small pull towards rate 1. A
   step changes a document's rate by its posterior times one number per domain, so a rate
   is a fold of the document's posterior over the few gradient vectors so far; each
   iteration is one aggregation to one row, and no rate is ever collected. Rates have no
   upper bound unless one is given. What remains of the gap to each target is logged, and
   handed out on request.
"""

from __future__ import annotations

import logging
import math
from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch

BUCKETS = 1024
SAMPLE = 20_000
WORDS_AT_FULL_WEIGHT = 30
PULL = 1e-3
ITERATIONS = 25
MOST_ITERATIONS = 100  # where a target is still missed by more than MISSED of itself, and the gap shrinks
MISSED = 0.01
TOLERANCE = 1e-6
LEAST_TOKENS = 1.0  # a domain with less expected tokens in the corpus has no documents to repeat

LOG = logging.getLogger(__name__)


def _words(text: Column) -> Column:
    """Words of a text; null and empty texts have none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), " "), lambda w: w != "")


def _bucket(word: Column) -> Column:
    return F.pmod(F.xxhash64(word), F.lit(BUCKETS)).cast("int")


def labelled_rows(docs: DataFrame, labels: DataFrame, domain: str, sample: int = SAMPLE) -> DataFrame:
    """(text, domain) of at most ``sample`` labelled documents, chosen by hash."""
    chosen = labels.select(F.col("doc_id").cast("long").alias("labelled_id")).dropna().distinct()
    chosen = chosen.orderBy(F.xxhash64("labelled_id"), "labelled_id").limit(sample)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col(domain).cast("string").alias("domain")).join(
        F.broadcast(chosen), F.col("doc_id") == F.col("labelled_id")
    ).select("text", "domain")


def fit_domains(labelled: DataFrame, domains: list[str]) -> tuple[list[list[float]], list[float]]:
    """Log-likelihoods (a list of BUCKETS for each domain) and log-priors."""
    counted = (
        labelled.filter(F.col("domain").isin(domains))
        .select("domain", F.explode(_words(F.col("text"))).alias("word"))
        .groupBy("domain", _bucket(F.col("word")).alias("bucket"))
        .agg(F.count(F.lit(1)).alias("n"))
    )
    per_domain = counted.groupBy("domain").agg(F.sum("n").alias("total"))
    logged = counted.join(F.broadcast(per_domain), "domain").select(
        "domain", "bucket", F.log((F.col("n") + 0.5) / (F.col("total") + 0.5 * BUCKETS)).alias("w"), F.log(0.5 / (F.col("total") + 0.5 * BUCKETS)).alias("none")
    )
    table = [[0.0] * BUCKETS for _ in domains]
    place = {d: k for k, d in enumerate(domains)}
    filled: set[str] = set()
    for row in logged.collect():  # at most domains x BUCKETS rows
        k = place[row["domain"]]
        if row["domain"] not in filled:
            filled.add(row["domain"])
            table[k] = [row["none"]] * BUCKETS
        table[k][row["bucket"]] = row["w"]
    sizes = {r["domain"]: r["m"] for r in labelled.groupBy("domain").agg(F.log(F.count(F.lit(1))).alias("m")).filter(F.col("domain").isin(domains)).collect()}
    return table, [sizes.get(d, -700.0) for d in domains]


def _sum_of(weights: Column, places: Column) -> Column:
    return F.aggregate(places, F.lit(0.0), lambda acc, i: acc + F.element_at(weights, i))


def domain_scores(table: list[list[float]], priors: list[float], buckets: Column) -> Column:
    """Array of domain scores; ``buckets`` holds the text's word buckets, from 1."""
    n = F.size(buckets)
    scale = F.least(F.lit(1.0), F.lit(float(WORDS_AT_FULL_WEIGHT)) / F.greatest(n, F.lit(1)))
    scores = []
    for weights, prior in zip(table, priors, strict=True):
        # One string literal that the optimizer folds into one array literal.
        array = F.split(F.lit(",".join(f"{w:.5f}" for w in weights)), ",").cast("array<double>")
        scores.append(F.lit(float(prior)) + scale * _sum_of(array, buckets))
    return F.array(*scores)


def _softmax(scores: Column) -> Column:
    top = F.array_max(scores)
    raised = F.transform(scores, lambda s: F.exp(s - top))
    total = F.aggregate(raised, F.lit(0.0), lambda a, x: a + x)
    return F.transform(raised, lambda x: x / total)


def with_membership(docs: DataFrame, table: list[list[float]], priors: list[float]) -> DataFrame:
    """``docs`` with mix__tokens (words of the text) and mix__p (domain posteriors)."""
    hashed = docs.withColumn("mix__buckets", F.transform(_words(F.col("text")), lambda w: _bucket(w) + 1))
    scored = hashed.withColumn("mix__scores", domain_scores(table, priors, F.col("mix__buckets")))
    return (
        scored.withColumn("mix__tokens", F.size("mix__buckets").cast("double"))
        .withColumn("mix__p", _softmax(F.col("mix__scores")))
        .drop("mix__buckets", "mix__scores")
    )


def rate_of(p: Column, history: list[list[float]], low: float, high: float) -> Column:
    """A document's rate after the gradient steps so far, from its posterior alone."""
    start = F.lit(float(min(max(1.0, low), high)))
    if not history:
        return start
    steps = F.array(*(F.array(*(F.lit(float(x)) for x in g)) for g in history))

    def step(rate, g):
        push = sum((p[k] * g[k] for k in range(len(history[0]))), F.lit(PULL) * (rate - 1))
        raised = F.greatest(F.lit(float(low)), rate - push)
        return raised if math.isinf(high) else F.least(F.lit(float(high)), raised)

    return F.aggregate(steps, start, step)


def fit_rates(members: DataFrame, targets: list[float], *, low: float, high: float) -> tuple[list[list[float]], list[float]]:
    """Gradient vectors whose fold gives the rates, and the expected totals they lead to.

    ``members`` has mix__tokens and mix__p. A domain of less than LEAST_TOKENS expected
    tokens cannot be moved and is left out.
    """
    width = len(targets)
    p, t = F.col("mix__p"), F.col("mix__tokens")

    def totals(weight: Column) -> list[float]:
        row = members.agg(*(F.sum(weight * t * p[k]).alias(f"s{k}") for k in range(width))).first()
        return [float(x or 0.0) for x in row]

    plain = totals(F.lit(1.0))
    moved = [k for k in range(width) if plain[k] >= LEAST_TOKENS]
    history: list[list[float]] = []
    missed: list[float] = []
    while True:
        now = totals(rate_of(p, history, low, high))
        if max((abs(now[k] - targets[k]) for k in moved), default=0.0) <= TOLERANCE * max(sum(targets), 1.0):
            break
        missed.append(max(abs(now[k] - targets[k]) / max(targets[k], TOLERANCE * sum(targets)) for k in moved))
        if len(history) >= ITERATIONS:
            shrinks = missed[-1] < 0.99 * missed[-4]
            if missed[-1] <= MISSED or not shrinks or len(history) >= MOST_ITERATIONS:
                break
        history.append([(now[k] - targets[k]) / plain[k] if k in moved else 0.0 for k in range(width)])
    return history, now


def copies_of(rate: Column, key: Column) -> Column:
    """Whole copies with the rate as expectation, decided by a hash of the document."""
    u = (F.pmod(F.xxhash64(key, F.lit("copies")), F.lit(1_000_003)) + 0.5) / 1_000_003
    return (F.floor(rate) + F.when(u < rate - F.floor(rate), 1).otherwise(0)).cast("int")


def _prepared(docs: DataFrame, labels: DataFrame, weights: Mapping[str, float], domain: str, low: float, high: float, budget: float | None, gaps: dict[str, float] | None):
    domains = sorted(weights)
    whole = sum(weights.values())
    share = [weights[d] / whole for d in domains]
    table, priors = fit_domains(labelled_rows(docs, labels, domain), domains)
    scratch = Scratch(docs.sparkSession)
    members = scratch.stash(
        with_membership(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), table, priors).drop("text")
    )
    p, t = F.col("mix__p"), F.col("mix__tokens")
    row = members.agg(F.sum(t).alias("all"), *(F.sum(t * p[k]).alias(f"s{k}") for k in range(len(domains)))).first()
    now = [float(row[f"s{k}"] or 0.0) for k in range(len(domains))]
    tokens = float(row["all"] or 0.0)
    if budget is None:
        budget = tokens
        if low >= 1:  # nothing may shrink: the target totals must cover what every domain has
            budget = max([tokens, *(n / s for n, s in zip(now, share, strict=True) if s > 0)])
    targets = [budget * s for s in share]
    history, reached = fit_rates(members, targets, low=low, high=high)
    for d, target, expected in zip(domains, targets, reached, strict=True):
        if gaps is not None:
            gaps[d] = expected - target
        level = logging.WARNING if abs(expected - target) > MISSED * max(target, 1.0) else logging.INFO
        LOG.log(level, "mixing %s: target %.0f tokens, expected %.0f, gap %.0f", d, target, expected, expected - target)
    return domains, table, priors, members, history


def mix(
    docs: DataFrame, labels: DataFrame, weights: Mapping[str, float], *,
    domain: str = "lang", low: float = 0.0, high: float = math.inf, budget: float | None = None, gaps: dict[str, float] | None = None,
) -> DataFrame:
    """doc_id, tokens, p_<domain> posteriors, rate and copies of every row of ``docs``.

    ``weights`` are the target shares of expected tokens, by domain; labelled rows of other
    domains do not train. ``budget`` is the total of tokens aimed at, by default the
    corpus's own. ``gaps`` is filled with expected less targeted tokens, by domain; a gap of
    more than 1 % is logged as a warning. Rates end at ``high`` only where it is given.
    Null and empty texts have no tokens, the prior as posterior, and a rate
    like any other. Repeated rows get equal rates. Without labelled rows all domains are
    equally likely. An empty table gives an empty result; other columns are not read.
    """
    domains, _, _, members, history = _prepared(docs, labels, weights, domain, low, high, budget, gaps)
    rate = rate_of(F.col("mix__p"), history, low, high)
    return (
        members.withColumn("rate", rate)
        .withColumn("copies", copies_of(F.col("rate"), F.col("doc_id")))
        .select(
            "doc_id", F.col("mix__tokens").cast("long").alias("tokens"),
            *(F.col("mix__p")[k].alias(f"p_{d}") for k, d in enumerate(domains)), "rate", "copies",
        )
    )


def mixed_documents(docs: DataFrame, labels: DataFrame, weights: Mapping[str, float], *, domain: str = "lang", low: float = 1.0, high: float = math.inf, gaps: dict[str, float] | None = None) -> DataFrame:
    """The rows of ``docs``, each as often as its rate says, with the columns of ``docs``.

    With ``low`` of 1 no document goes; scarce domains are repeated until the target shares
    hold. Rates come from the texts again, in the same narrow pass that writes the rows.
    """
    _, table, priors, _, history = _prepared(docs, labels, weights, domain, low, high, None, gaps)
    rows = with_membership(docs, table, priors).withColumn("mix__rate", rate_of(F.col("mix__p"), history, low, high))
    copies = copies_of(F.col("mix__rate"), F.col("doc_id").cast("long"))
    return rows.withColumn("mix__copy", F.explode(F.array_repeat(F.lit(1), copies))).select(*(F.col(f"`{c}`") for c in docs.columns))
