"""Applications of the matcher: rules on flows, request firewall, host classes, signatures."""

from __future__ import annotations

import re
from collections.abc import Sequence
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from multisieve.operators.scan import expand, find_all, flagged, flatten, matches_any, pattern_sets
from multisieve.plans.sieve import SievePlan

#: A rule table larger than this many rows is not broadcast.
BROADCAST_RULES = 200_000


def _small(df: DataFrame, rows: int | None) -> DataFrame:
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_RULES else df


def detect(
    docs: DataFrame, text: str, key: str, rules: Sequence[tuple[int, Sequence[int], str | None, str | None]], plan: SievePlan, group: str | None = None
) -> DataFrame:
    """(key, rule_id) alerts, one a row of ``docs`` and rule.

    A rule is (id, needed pattern ids, regex or None, group or None). Its strings are the
    prefilter: only rows with all of them, in the rule's group, meet its regex. One narrow
    pass counts the strings met by row and rule; text goes on only where a regex asks for it.
    """
    spark = docs.sparkSession
    needs = [sorted(set(n)) for _, n, _, _ in rules]
    pairs = sorted((p, k) for k, n in enumerate(needs) for p in n)
    table = {
        "pid": np.array([p for p, _ in pairs], dtype=np.int64), "rule": np.array([k for _, k in pairs], dtype=np.int64),
        "need": np.array([len(n) for n in needs], dtype=np.int64), "id": np.array([r[0] for r in rules], dtype=np.int64),
        "regex": np.array([r[2] is not None for r in rules], dtype=bool), "group": np.array([r[3] for r in rules] + [None], dtype=object)[:-1],
    }
    shared = spark.sparkContext.broadcast((plan, table))

    def run(batches):
        plan, t = shared.value
        many = max(1, len(t["id"]))
        for batch in batches:
            row, _, entry = plan.scan(*flatten(batch.column(1)))
            row, _, pid, _ = expand(plan.patterns, row, row, entry)
            row, pid = np.unique(np.column_stack([row, pid]), axis=0).T if len(row) else (row, pid)
            low, high = np.searchsorted(t["pid"], pid, side="left"), np.searchsorted(t["pid"], pid, side="right")
            n = high - low
            at = np.repeat(low, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            met, got = np.unique(np.repeat(row, n) * many + t["rule"][at], return_counts=True)
            row, rule = met // many, met % many
            full = got == t["need"][rule]
            if group:
                tags = np.array(batch.column(2).to_pylist(), dtype=object)
                full &= (t["group"][rule] == None) | (t["group"][rule] == tags[row])  # noqa: E711
            row, rule = row[full], rule[full]
            for a in range(0, len(row), 10_000):
                z = slice(a, a + 10_000)
                asked = batch.column(1).take(pa.array(row[z], mask=~t["regex"][rule[z]]))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row[z])), pa.array(t["id"][rule[z]]), asked], [key, "rule_id", "rule_text"])

    kind = {c: docs.schema[c].dataType.simpleString() for c in (key, text)}
    columns = [F.col(f"`{key}`"), F.col(f"`{text}`").alias("scanned_text"), *([F.col(f"`{group}`").cast("string").alias("scanned_group")] if group else [])]
    met = docs.select(*columns).mapInArrow(run, f"`{key}` {kind[key]}, rule_id long, rule_text {kind[text]}")
    regexes = [(r, x) for r, _, x, _ in rules if x is not None]
    if not regexes:
        return met.select(key, "rule_id")
    rest = spark.createDataFrame(regexes, "rule_id long, regex string")
    return met.join(_small(rest, len(regexes)), "rule_id", "left").filter("regex is null or rule_text rlike regex").select(key, "rule_id")


def firewall(pages: DataFrame, plan: SievePlan, request: str = "url", response: str = "html", keep: Sequence[str] = ("page_id",)) -> DataFrame:
    """keep columns, verdict, status, reason; the response of a blocked request is not scanned."""
    keep = list(keep)
    shared = pages.sparkSession.sparkContext.broadcast(plan)
    kept = "".join(f"`{c}` {pages.schema[c].dataType.simpleString()}, " for c in keep)

    def run(batches):
        for batch in batches:
            plan, n, k = shared.value, batch.num_rows, len(keep)
            bad = np.zeros(n, dtype=bool)
            bad[plan.scan(*flatten(batch.column(k)))[0]] = True
            good = np.flatnonzero(~bad)
            infected = np.zeros(n, dtype=bool)
            infected[good[plan.scan(*flatten(batch.column(k + 1).take(pa.array(good))))[0]]] = True
            verdict = np.where(bad | infected, "block", "pass")
            reason = np.where(bad, "request", np.where(infected, "response", "none"))
            status = np.where(bad, 403, np.where(infected, 502, 200)).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(j) for j in range(k)), pa.array(verdict.astype(object)), pa.array(status), pa.array(reason.astype(object))],
                [*keep, "verdict", "status", "reason"],
            )

    return pages.select(*keep, request, response).mapInArrow(run, kept + "verdict string, status int, reason string")


def classify_hosts(pages: DataFrame, hosts: DataFrame, key: str = "page_id", url: str = "url") -> DataFrame:
    """key, host, app: the longest known name that the host is, or is a subdomain of, decides; null where none.

    The names and the host field each get a dot in front, so a name begins at a label border.
    """
    raw = F.regexp_extract(F.coalesce(url, F.lit("")), "https?://([^/]+)", 1)
    plan = SievePlan.compile(hosts.select("pid", F.concat(F.lit("."), "pat").alias("pat")))
    shared = pages.sparkSession.sparkContext.broadcast(plan)

    def run(batches):
        plan = shared.value
        for batch in batches:
            buf, offs = flatten(batch.column(2))
            row, start, entry = plan.scan(buf, offs)
            at_end = start + plan.patterns.lengths[entry] == np.diff(offs)[row]
            row, start, entry = row[at_end], start[at_end], entry[at_end]
            order = np.lexsort((start, row))
            row, first = np.unique(row[order], return_index=True)
            pids = np.zeros(batch.num_rows, dtype=np.int64)
            known = np.zeros(batch.num_rows, dtype=bool)
            pids[row], known[row] = plan.patterns.pid_flat[plan.patterns.pid_starts[entry[order][first]]], True
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(pids, mask=~known)], [key, "host", "pid"])

    found = pages.select(key, raw.alias("host"), F.concat(F.lit("."), raw).alias("dotted")).mapInArrow(
        run, f"`{key}` {pages.schema[key].dataType.simpleString()}, host string, pid long"
    )
    return found.join(_small(hosts.select("pid", "app"), len(plan.patterns)), "pid", "left").select(key, "host", "app")


def scan_signatures(docs: DataFrame, text: str, key: str, signatures: Sequence[tuple[int, Sequence[bytes | str], int]], *, width: int = 3) -> DataFrame:
    """(key, sig_id): signatures of literal pieces in order, at most ``gap`` bytes apart.

    One piece is an exact string. All pieces go through one sieve (by default with the wide
    bitmap); the order and gap condition is then an interval join of the pieces' matches.
    """
    pieces = [(s, k, p, gap) for s, ps, gap in signatures for k, p in enumerate(ps)]
    plan = SievePlan.compile([(i, p) for i, (_, _, p, _) in enumerate(pieces)], SievePlan.compile([(0, "x")]).config.with_(width=width))
    spark = docs.sparkSession
    parts = {s: len(ps) for s, ps, _ in signatures}
    named = spark.createDataFrame(
        [(i, s, k, gap, parts[s]) for i, (s, k, _, gap) in enumerate(pieces)], "pid long, sig_id long, k int, gap int, pieces int"
    )
    found = find_all(docs, plan, text, [key]).join(_small(named, len(pieces)), "pid").withColumn("stop", F.col("start") + F.col("len"))
    done = found.filter("k = 0 and pieces = 1").select(key, "sig_id")
    reached = found.filter("k = 0 and pieces > 1").select(key, "sig_id", "stop", "pieces")
    for k in range(1, max((len(ps) for _, ps, _ in signatures), default=1)):
        nxt = found.filter(F.col("k") == k).select(key, "sig_id", "start", F.col("stop").alias("stop2"), "gap")
        met = reached.join(nxt, [key, "sig_id"]).filter((F.col("start") >= F.col("stop")) & (F.col("start") - F.col("stop") <= F.col("gap")))
        reached = met.select(key, "sig_id", F.col("stop2").alias("stop"), "pieces").distinct()
        done = done.union(reached.filter(F.col("pieces") == k + 1).select(key, "sig_id"))
    return done.distinct()


def required_literal(regex: str) -> str | None:
    """The longest literal that every match of the regex must hold; None where none is plain."""
    if re.search(r"(?<!\\)[|]|\(\?", regex):
        return None
    best, run, i, depth = "", "", 0, 0
    while i < len(regex):
        c = regex[i]
        nxt = regex[i + 1] if i + 1 < len(regex) else ""
        if c == "[":
            end = regex.index("]", i + 2)
            i, c = end, ""
        elif c == "\\":
            c, i = (nxt, i + 1) if not nxt.isalnum() else ("", i + 1)
        elif c in "().^$*+?{":
            depth += (c == "(") - (c == ")")
            if c == "{":
                i = regex.index("}", i)
            c = ""
        after = regex[i + 1] if i + 1 < len(regex) else ""
        if c and depth == 0 and after not in ("*", "?", "{"):
            run += c
            if after == "+":
                best, run = max(best, run, key=len), ""
        else:
            best, run = max(best, run, key=len), ""
        i += 1
    return max(best, run, key=len) or None


def regex_with_prefilter(docs: DataFrame, text: str, key: str, rules: Sequence[tuple[int, str]]) -> DataFrame:
    """(key, rule_id) of the regexes that match; each runs only on rows with its literal.

    Regexes without a literal run on every row. A row's text is held against its rules in
    place and never copied for them.
    """
    literals = {r: required_literal(x) for r, x in rules}
    table = F.create_map(*(F.lit(x) for r, regex in rules for x in (int(r), regex)))
    fast = [(int(r), x) for r, x in literals.items() if x]
    slow = F.array(*(F.lit(int(r)).cast("long") for r, x in literals.items() if not x)).cast("array<long>")
    met = lambda ids: F.filter(ids, lambda r: F.regexp_like(F.col(text), F.element_at(table, r.cast("int"))))
    parts = []
    if fast:
        found = pattern_sets(docs, SievePlan.compile(fast), text, [key, text], "rule_ids")
        parts.append(found.select(key, F.explode(met(F.col("rule_ids"))).alias("rule_id")))
    if len(fast) < len(literals):
        parts.append(docs.filter(F.col(text).isNotNull()).select(key, F.explode(met(slow)).alias("rule_id")))
    return reduce(DataFrame.union, parts) if parts else docs.select(key, F.lit(0).cast("long").alias("rule_id")).limit(0)


def regex_scan(docs: DataFrame, text: str, key: str, regexes: Sequence[str]) -> DataFrame:
    """key of the rows that any of the regexes matches, as one alternation."""
    return docs.filter(F.col(text).rlike("|".join(f"(?:{r})" for r in regexes))).select(key)


def contamination(docs: DataFrame, bench: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, items, hits: which rows hold whole benchmark passages, and how many."""
    plan = SievePlan.compile(bench)
    return find_all(docs, plan, text, [key]).groupBy(key).agg(F.count_distinct("pid").alias("items"), F.count(F.lit(1)).alias("hits"))


def keyword_filter(docs: DataFrame, plan: SievePlan, text: str, drop: bool = True) -> DataFrame:
    """Rows without any keyword (``drop``), or all rows with a boolean column blocked."""
    return flagged(docs, plan, text, "blocked").filter("not blocked").drop("blocked") if drop else flagged(docs, plan, text, "blocked")


__all__ = [
    "classify_hosts", "contamination", "detect", "firewall", "keyword_filter", "matches_any", "regex_scan", "regex_with_prefilter",
    "required_literal", "scan_signatures",
]
