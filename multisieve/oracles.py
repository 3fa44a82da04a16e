"""SQL texts, in DuckDB's dialect, that compute what the queries return."""

from __future__ import annotations

from multisieve.sources.catalogs import LOWER, UPPER


def docs_sql(table: str = "documents", key: str = "doc_id", text: str = "text", extra: str = "") -> str:
    return f"SELECT {key} AS k, {text} AS t{extra} FROM {table} WHERE {text} IS NOT NULL"


def folded(text: str = "text") -> str:
    return f"translate({text}, '{UPPER}', '{LOWER}')"


def matches(catalog: str, docs: str, where: str = "") -> str:
    """WITH clause ending in m(k, pid, start, len): every occurrence, found by hopping."""
    return f"""WITH RECURSIVE pats AS MATERIALIZED ({catalog}), docs AS MATERIALIZED ({docs}),
hop(k, pid, pos) AS (
  SELECT d.k, p.pid, instr(d.t, p.pat) FROM docs d JOIN pats p ON contains(d.t, p.pat){where}
  UNION ALL
  SELECT k, pid, nxt FROM (
    SELECT h.k, h.pid, h.pos + instr(substr(d.t, h.pos + 1), p.pat) AS nxt, h.pos AS pos
    FROM hop h JOIN docs d USING (k) JOIN pats p USING (pid)) s WHERE nxt > pos),
m AS (SELECT h.k, h.pid, cast(strlen(substr(d.t, 1, cast(h.pos - 1 AS int))) AS bigint) AS start, cast(strlen(p.pat) AS int) AS len
  FROM hop h JOIN docs d USING (k) JOIN pats p USING (pid))
"""


def find_all(catalog: str, docs: str | None = None, key: str = "doc_id", where: str = "") -> str:
    return matches(catalog, docs or docs_sql(), where) + f"SELECT k AS {key}, pid, start, len FROM m"
