"""SQL building blocks for DuckDB: projected texts, their uncertain symbols, windows and worlds."""

from __future__ import annotations

from ..functions.alphabet import ALPHABETS, project_sql


def source(alphabet: str, table: str = "documents", key: str = "doc_id", text: str = "text") -> str:
    return f"src AS (SELECT {key}::BIGINT AS doc_id, {project_sql(f'coalesce({text}, {chr(39)}{chr(39)})', ALPHABETS[alphabet])} AS base FROM {table})"


def positions(alphabet: str, theta: int = 16, seed: int = 17) -> str:
    """zpos(doc_id, pos, ch, z) from src; z < 0 where the position is certain."""
    return f"""zpos AS (SELECT doc_id, pos, ch, CASE WHEN z % 100 < {theta} THEN z // 100 ELSE -1 END AS z FROM (
  SELECT doc_id, pos, ch, ((x * x) % 1000003) * x % 1000003 AS z FROM (
    SELECT doc_id, pos, ch, (doc_id * 7919 + pos * 104729 + {seed}) % 1000003 AS x FROM (
      SELECT doc_id, unnest(range(length(base))) AS pos, unnest(string_split(base, '')) AS ch FROM src WHERE length(base) > 0))))"""


def symbols(alphabet: str) -> str:
    """sym(doc_id, pos, ch, p) from zpos."""
    letters = ALPHABETS[alphabet].letters
    a = len(letters)
    return f"""sym AS (SELECT doc_id, pos, ch, CASE WHEN z < 0 THEN 1.0 WHEN (z // {a - 1}) % 2 = 0 THEN 0.5 ELSE 0.75 END::DOUBLE AS p FROM zpos
  UNION ALL SELECT doc_id, pos, substr('{letters}', (strpos('{letters}', ch) - 1 + 1 + z % {a - 1}) % {a} + 1, 1), CASE WHEN (z // {a - 1}) % 2 = 0 THEN 0.5 ELSE 0.25 END::DOUBLE FROM zpos WHERE z >= 0)"""


def uncertain(alphabet: str, table: str = "documents", theta: int = 16, key: str = "doc_id", text: str = "text", seed: int = 17) -> str:
    """src, zpos and sym of a whole table."""
    return ",\n".join((source(alphabet, table, key, text), positions(alphabet, theta, seed), symbols(alphabet)))


def worlds(most: str) -> str:
    """w(doc_id, start, len, world, p): the worlds of all windows up to a length, from sym; the WITH must be RECURSIVE."""
    return f"""w AS (SELECT doc_id, pos AS start, 1 AS len, ch AS world, p FROM sym
  UNION ALL SELECT w.doc_id, w.start, w.len + 1, w.world || s.ch, w.p * s.p FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.start + w.len WHERE w.len < {most})"""


def letters_at(alphabet: str, width: int) -> str:
    """r(doc_id, pos, c0 ...): the letters that each of `width` positions from pos on can take, from zpos."""
    letters = ALPHABETS[alphabet].letters
    a = len(letters)
    other = f"substr('{letters}', (strpos('{letters}', ch) - 1 + 1 + z % {a - 1}) % {a} + 1, 1)"
    cols = ", ".join(f"lead(c, {i}) OVER o AS c{i}" for i in range(1, width))
    return f"r AS (SELECT doc_id, pos, c AS c0, {cols} FROM (SELECT doc_id, pos, CASE WHEN z < 0 THEN ch ELSE ch || {other} END AS c FROM zpos) WINDOW o AS (PARTITION BY doc_id ORDER BY pos))"


def anchored(width: int, checks: tuple[int, ...] = (), most_k: int = 9) -> str:
    """hit(query_id, doc_id, start, len, prob) over texts where the worlds of all windows would be too many: windows around the
    places where a piece (its first `width` letters) can stand, and their worlds. From r, sym, pat and piece; RECURSIVE. checks:
    lengths at which worlds further than k edits from every beginning of the pattern grow no further, as no letters behind them
    bring them back; most_k is then the largest k."""
    fits = " AND ".join(f"(length(piece) < {i + 1} OR contains(c{i}, substr(piece, {i + 1}, 1)))" for i in range(width))
    near = ", ".join(f"levenshtein(substr(w.pattern, 1, greatest(0, w.len + {i})::BIGINT), w.world)" for i in range(-most_k, most_k + 1))
    more, carried = (f" AND (w.len NOT IN ({', '.join(map(str, checks))}) OR least({near}) <= w.k)", ", pattern, k") if checks else ("", "")
    return f"""anchor AS (SELECT DISTINCT piece.query_id, doc_id, pos - "offset" AS spot, k, length(p) AS m{', p AS pattern' if checks else ''} FROM r JOIN piece ON {fits}),
st AS (SELECT DISTINCT query_id, doc_id, greatest(0, spot + s)::BIGINT AS start, m + k AS most{carried} FROM anchor, range(-9, 10) t(s) WHERE abs(s) <= k),
w AS (SELECT query_id, st.doc_id, start, most, 1 AS len, ch AS world, sym.p{carried} FROM st JOIN sym ON sym.doc_id = st.doc_id AND pos = start
  UNION ALL SELECT query_id, w.doc_id, start, most, len + 1, world || s.ch, w.p * s.p{carried} FROM w JOIN sym s ON s.doc_id = w.doc_id AND s.pos = w.start + w.len WHERE w.len < most{more}),
hit AS (SELECT w.query_id, doc_id, start::INT AS start, len::INT AS len, sum(w.p) AS prob FROM w JOIN pat q ON q.query_id = w.query_id AND w.len BETWEEN length(q.p) - q.k AND length(q.p) + q.k
  WHERE levenshtein(w.world, q.p) <= q.k GROUP BY ALL HAVING sum(w.p) > max(q.tau))"""


def matched(patterns: str = "pat") -> str:
    """hit(query_id, doc_id, start, len, prob) of the substrings above the threshold; pat(query_id, p, k, tau)."""
    return f"""hit AS (SELECT query_id, doc_id, start::INT AS start, len::INT AS len, sum(w.p) AS prob FROM w JOIN {patterns} q ON w.len BETWEEN length(q.p) - q.k AND length(q.p) + q.k
  WHERE levenshtein(w.world, q.p) <= q.k GROUP BY ALL HAVING sum(w.p) > max(q.tau))"""
