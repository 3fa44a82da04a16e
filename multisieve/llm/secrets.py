"""Secret scan with corpus-wide ownership frequency.

The narrow pass finds, per document, the spans of three base kinds and further candidate
spans (prefixed service keys, web tokens, private-key blocks, mixed tokens of high
entropy). The value of a private key is its base64 body, of all else the span itself.
Every candidate's value is hashed, and the hashes are aggregated over the corpus
by distinct repositories and distinct owners. A value that many owners carry is a copied
example; one that stays with few owners looks live. Base spans always stay; a further
candidate becomes a span (kind ``live``) only where its value looks live.
"""

from __future__ import annotations

import bisect
import hashlib
import math
import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from multisieve.llm.common import Scratch, join_facts

KINDS = ("assign", "access", "hex", "live")
MAX_OWNERS = 3
MAX_REPOSITORIES = 6

# Fixed patterns of the base kinds and of known key formats.
ASSIGN = re.compile(
    r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A
)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{32,}")  # maximal runs of 32 or more
KEY_HEAD = re.compile(r"-----BEGIN [A-Z0-9 ]*PRIVATE KEY(?: BLOCK)?-----")
KEY_END = re.compile(r"-----END [A-Z0-9 ]*PRIVATE KEY(?: BLOCK)?-----")
KEY_BREAK = re.compile(r"\r?\n|\r|(?:\\r)?\\n|<br */?>")  # also escaped line breaks
KEY_FIELD = re.compile(r"[A-Za-z][A-Za-z0-9-]*:(?: .*)?")
KEY_WORD = re.compile(r"[A-Za-z0-9+/]+={0,2}|=[A-Za-z0-9+/]{4}")
_GAP = r"(?:[\s\"'`,;>#*|]|\\[nrt])"
KEY_OPEN = re.compile(  # a body without an END line: long words, and the short last line
    rf"(?:{_GAP}*[A-Za-z][A-Za-z0-9-]*:\x20[^\n\\]*)*(?P<body>(?:{_GAP}*[A-Za-z0-9+/]{{16,}}={{0,2}})++"
    rf"(?:{_GAP}{{1,6}}[A-Za-z0-9+/]+={{0,2}}(?=\x20*(?:\Z|[\n\r\\\"'])))?)"
)
KNOWN = re.compile(
    r"\bgh[pousr]_[A-Za-z0-9]{20,}|\bxox[abprs]-[A-Za-z0-9-]{10,}|\b[sr]k_(?:live|test)_[A-Za-z0-9]{10,}"
    r"|\bAIza[A-Za-z0-9_-]{30,}|\beyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{4,}"
    r"|\bBearer\x20+[A-Za-z0-9._~+/-]{16,}"
)
MIXED = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_-]{20,}={0,2}(?![A-Za-z0-9+/_=-])")
MIN_ENTROPY = 3.5

_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
_KEYWORDS = (b"password", b"passwd", b"secret", b"token", b"apikey", b"api_key")
_KNOWN_MARKS = ("gh", "xox", "k_", "AIza", "eyJ", "Bearer")
_ANY_DIGIT = re.compile(r"[A-Za-z+/_-][0-9]|[0-9][A-Za-z+/_-]")


def entropy(value: str) -> float:
    """Bits a character."""
    n = len(value)
    return -sum(c / n * math.log2(c / n) for c in (value.count(x) for x in set(value))) if n else 0.0


def base_spans(text: str) -> list[tuple[str, int, int, str]]:
    """(kind, start, end, value) of the base kinds, by start, then kind as listed."""
    found = []
    folded = text.encode("utf-8", "surrogatepass").translate(_LOWER)
    if any(k in folded for k in _KEYWORDS):
        found += [("assign", *m.span(), m[2]) for m in ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [("access", *m.span(), m[0]) for m in ACCESS.finditer(text) if len(m[0]) >= 16]
    found += [("hex", *m.span(), m[0]) for m in HEX.finditer(text)]
    return sorted(found, key=lambda x: (x[1], KINDS.index(x[0])))


def _closed_body(lines: list[str]) -> str | None:
    """The base64 text of the lines between two borders, None where they hold anything else."""
    body = []
    for line in lines:
        line = line.strip(" \t\"'`,;>#*|\\")
        words = line.split()
        if not body and KEY_FIELD.fullmatch(line):
            continue
        if not all(KEY_WORD.fullmatch(w) for w in words) or (len(words) > 1 and max(map(len, words)) < 16):
            return None
        body += words
    return "".join(body)


def key_blocks(text: str) -> list[tuple[int, int, str]]:
    """(start, end, base64 body) of private keys, through the END line or to the end of the body.

    A header without a body stands for itself.
    """
    found, at = [], 0
    while m := KEY_HEAD.search(text, at):
        border = text.find("-----", m.end())
        end = KEY_END.match(text, border) if border >= 0 else None
        body = _closed_body(KEY_BREAK.split(text[m.end() : border])) if end else None
        stop = end.end() if body else m.end()
        if not body and (rest := KEY_OPEN.match(text, m.end())):
            stop, body = rest.end(), "".join(KEY_WORD.findall(re.sub(r"\\[nrt]", "\n", rest["body"])))
        found.append((m.start(), stop, body or m[0]))
        at = stop
    return found


def _merged(spans: list[tuple[int, int]]) -> tuple[list[int], list[int]]:
    """Starts and ends of the stretches that the spans cover, in order."""
    starts, ends = [], []
    for s, e in sorted(spans):
        if ends and s <= ends[-1]:
            ends[-1] = max(ends[-1], e)
        else:
            starts.append(s)
            ends.append(e)
    return starts, ends


def further_spans(text: str, taken: list[tuple[str, int, int, str]]) -> list[tuple[str, int, int, str]]:
    """Candidates: whole private keys, then known key formats and mixed tokens outside the spans so far."""
    found, busy = [], [(s, e) for _, s, e, _ in taken]
    if "-----BEGIN" in text:
        found += [("live", *x) for x in key_blocks(text)]
        busy += [(s, e) for _, s, e, _ in found]
    searches = []
    if any(x in text for x in _KNOWN_MARKS):
        searches.append((KNOWN, False))
    if _ANY_DIGIT.search(text):
        searches.append((MIXED, True))
    for pattern, judged in searches:
        starts, ends = _merged(busy)
        fresh = []
        for m in pattern.finditer(text):
            value = m[0]
            if judged and not (
                any(c.isdigit() for c in value) and any(c.isalpha() for c in value) and entropy(value) >= MIN_ENTROPY
            ):
                continue
            at = bisect.bisect_right(starts, m.start())
            if (at == 0 or ends[at - 1] <= m.start()) and (at == len(starts) or m.end() <= starts[at]):
                fresh.append(("live", *m.span(), value))
        found += fresh
        busy += [(s, e) for _, s, e, _ in fresh]
    return sorted(found, key=lambda x: x[1])


def joined(spans) -> str:
    return ",".join(f"{k}:{s}:{e}" for k, s, e, *_ in spans)


FOUND = (
    "doc_id long, repository string, owner string, text_key long, n_assign long, n_access long, n_hex long, base_sha256 string,"
    " found array<struct<kind:string,start:int,stop:int,value:binary>>"
)
_SPAN = pa.struct([("kind", pa.string()), ("start", pa.int32()), ("stop", pa.int32()), ("value", pa.binary())])


def find_candidates(docs: DataFrame, repository: Column, owner: Column) -> DataFrame:
    """One row per document with its base and further candidate spans; values only hashed."""

    def run(batches):
        for batch in batches:
            counts, digests, spans = {k: [] for k in KINDS[:3]}, [], []
            for text in batch.column(4).to_pylist():
                text = text or ""
                base = base_spans(text)
                for kind, column in counts.items():
                    column.append(sum(x[0] == kind for x in base))
                digests.append(hashlib.sha256(joined(base).encode()).hexdigest())
                spans.append(
                    [
                        {"kind": k, "start": s, "stop": e, "value": hashlib.blake2b(v.encode("utf-8", "surrogatepass"), digest_size=16).digest()}
                        for k, s, e, v in base + further_spans(text, base)
                    ]
                )
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(k) for k in range(4)), *(pa.array(c, pa.int64()) for c in counts.values()), pa.array(digests, pa.string()), pa.array(spans, pa.list_(_SPAN))],
                ["doc_id", "repository", "owner", "text_key", "n_assign", "n_access", "n_hex", "base_sha256", "found"],
            )

    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        repository.cast("string").alias("repository"),
        owner.cast("string").alias("owner"),
        F.xxhash64("text").alias("text_key"),
        "text",
    ).mapInArrow(run, FOUND)


def ownership(candidates: DataFrame) -> DataFrame:
    """value -> distinct repositories and owners, and uses, over the whole corpus.

    Each step keeps at most one row per key and task before its shuffle, so a value that a
    third of all documents carry costs no more than any other.
    """
    seen = candidates.select("value", F.coalesce("repository", F.lit("")).alias("repository"), F.coalesce("owner", F.lit("")).alias("owner"))
    return (
        seen.groupBy("value", "owner", "repository").agg(F.count(F.lit(1)).alias("uses"))
        .groupBy("value", "owner").agg(F.count(F.lit(1)).alias("r"), F.sum("uses").alias("uses"))
        .groupBy("value").agg(F.sum("r").alias("n_repositories"), F.count("owner").alias("n_owners"), F.sum("uses").alias("n_uses"))
    )


def _text_of(spans: Column) -> Column:
    rank = {k: i for i, k in enumerate(KINDS)}
    order = F.create_map(*(F.lit(x) for kv in rank.items() for x in kv))
    keyed = F.transform(
        spans, lambda x: F.struct(x["start"].alias("start"), F.element_at(order, x["kind"]).alias("rank"), x["kind"].alias("kind"), x["stop"].alias("stop"))
    )
    return F.array_join(
        F.transform(F.array_sort(keyed), lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string"))), ","
    )


def scan_secrets(
    docs: DataFrame,
    *,
    repository: str | Column | None = None,
    owner: str | Column = "source",
    max_owners: int = MAX_OWNERS,
    max_repositories: int = MAX_REPOSITORIES,
) -> DataFrame:
    """Secrets of every row of ``docs``.

    A candidate is live-looking when at most ``max_owners`` owners and at most
    ``max_repositories`` repositories hold its value, else it is a copied example. An owner
    is a source; its texts of one language stand for a repository where no other column is
    named. Returns doc_id, n_assign, n_access, n_hex, base_sha256, spans (text), n_live and
    n_example (candidates of either sort, base ones included) and accepted (the spans as an
    array) and text_key (a hash of the text). Null and empty texts have no spans; a null owner or repository counts as one
    more owner or repository. Repeated rows are scanned each on its own. An empty table
    gives an empty result; other columns are not read.
    """
    scratch = Scratch(docs.sparkSession)
    column = lambda x: F.col(x) if isinstance(x, str) else x
    if repository is None:
        repository = F.concat_ws("/", column(owner), "lang") if "lang" in docs.columns else owner
    found = scratch.stash(
        find_candidates(docs, column(repository), column(owner)).withColumn("row", F.monotonically_increasing_id())
    )
    spans = found.filter(F.size("found") > 0).select("row", "repository", "owner", F.explode("found").alias("x")).select(
        "row", "repository", "owner", "x.*"
    )
    owned = scratch.stash(ownership(spans))
    total = owned.agg(F.sum("n_uses")).first()[0] or 0
    judged = (
        join_facts(spans, owned, ["value"], "n_uses", total)
        .withColumn("is_live", (F.col("n_owners") <= max_owners) & (F.col("n_repositories") <= max_repositories))
        .withColumn("stays", (F.col("kind") != "live") | F.col("is_live"))
    )
    span = F.struct("kind", "start", "stop")
    per_row = judged.groupBy("row").agg(
        F.collect_list(F.when(F.col("stays"), span)).alias("accepted"),
        F.count_if("is_live").alias("n_live"),
        F.count_if(~F.col("is_live")).alias("n_example"),
    )
    none = F.array().cast("array<struct<kind:string,start:int,stop:int>>")
    return (
        found.drop("found", "repository", "owner")
        .join(per_row, "row", "left")
        .withColumn("accepted", F.coalesce("accepted", none))
        .select(
            "doc_id", "n_assign", "n_access", "n_hex", "base_sha256", _text_of(F.col("accepted")).alias("spans"),
            F.coalesce("n_live", F.lit(0)).alias("n_live"), F.coalesce("n_example", F.lit(0)).alias("n_example"), "accepted", "text_key",
        )
    )


def redact(docs: DataFrame, marker: str = "[SECRET]", **options) -> DataFrame:
    """The rows and columns of ``docs`` with every accepted span of text replaced by ``marker``.

    n_chars follows where the table has it. Rows are matched by doc_id and by their own
    text, so repeated ids do no harm; documents without spans pass unchanged.
    """
    hits = (
        scan_secrets(docs, **options).filter(F.size("accepted") > 0).select(F.col("doc_id").alias("hit_id"), F.col("accepted").alias("hit_spans"), F.col("text_key").alias("hit_key"))
    )
    columns = docs.columns
    hits = hits.dropDuplicates(["hit_id", "hit_key"])
    same = F.col("doc_id").cast("long").eqNullSafe(F.col("hit_id")) & (F.xxhash64("text") == F.col("hit_key"))
    joined_rows = docs.join(hits, same, "left")
    changed = F.when(F.col("hit_spans").isNull() | F.col("text").isNull(), F.col("text")).otherwise(_cut(F.col("text"), F.col("hit_spans"), marker))
    out = joined_rows.withColumn("text", changed)
    if "n_chars" in columns:
        out = out.withColumn("n_chars", F.when(F.col("hit_spans").isNull(), F.col("n_chars")).otherwise(F.char_length("text").cast("long")))
    return out.select(*columns)


def _cut(text: Column, spans: Column, marker: str) -> Column:
    """Text without its spans; overlapping spans leave one marker."""
    start = F.struct(F.lit("").alias("done"), F.lit(0).alias("at"))

    def step(acc, x):
        gap = x["start"] > acc["at"]
        fresh = x["stop"] > acc["at"]
        kept = F.when(gap, text.substr(acc["at"] + 1, x["start"] - acc["at"])).otherwise(F.lit(""))
        mark = F.when(fresh & (gap | (acc["at"] == 0)), F.lit(marker)).otherwise(F.lit(""))
        return F.struct(F.concat(acc["done"], kept, mark).alias("done"), F.greatest(acc["at"], x["stop"]).alias("at"))

    ordered = F.array_sort(F.transform(spans, lambda x: F.struct(x["start"].alias("start"), x["stop"].alias("stop"))))
    return F.aggregate(ordered, start, step, lambda acc: F.concat(acc["done"], text.substr(acc["at"] + 1, F.char_length(text))))
