"""DuckDB statements for the operators that SQL can express, written from their definitions."""

from __future__ import annotations

_WORDS = r"regexp_extract_all({}, '[^\x20\x09-\x0D]+')"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

NEAR_DEDUP = f"""
WITH RECURSIVE w AS (
  SELECT doc_id, {_WORDS.format(f"translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}')")} AS ws FROM documents
), sh AS (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + 4], ' ') AS s FROM (
    SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 2))) AS i FROM w WHERE len(ws) > 0)
), sizes AS (
  SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id
), common AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT x, y FROM common JOIN sizes p ON p.doc_id = x JOIN sizes q ON q.doc_id = y WHERE 100 * c >= 75 * (p.n + q.n - c)
), linked AS (
  SELECT x, y FROM links UNION ALL SELECT y, x FROM links
), reach AS (
  SELECT DISTINCT x AS id, x AS other FROM linked
  UNION
  SELECT reach.id, linked.y FROM reach JOIN linked ON linked.x = reach.other
), comp AS (
  SELECT id, min(other) AS c FROM reach GROUP BY id
)
SELECT d.doc_id, coalesce(sizes.n, 0) AS n_shingles, coalesce(comp.c, d.doc_id) AS component_id, coalesce(comp.c, d.doc_id) = d.doc_id AS kept
FROM documents d LEFT JOIN sizes ON sizes.doc_id = d.doc_id LEFT JOIN comp ON comp.id = d.doc_id
"""

SUBSTRING_DEDUP = f"""
WITH w AS (
  SELECT doc_id, {_WORDS.format("coalesce(text, '')")} AS ws FROM documents
), p AS (
  SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS i, len(ws) AS n FROM w
), g AS (
  SELECT doc_id, i, word, CASE WHEN i + 49 <= n THEN array_to_string(
    list(word) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN CURRENT ROW AND 49 FOLLOWING), ' ') END AS win FROM p
), f AS (
  SELECT win, min(doc_id) AS first FROM g WHERE win IS NOT NULL GROUP BY win
), h AS (
  SELECT g.doc_id, g.i, g.word, CASE WHEN f.first < g.doc_id THEN 1 ELSE 0 END AS hit FROM g LEFT JOIN f ON f.win = g.win
), c AS (
  SELECT doc_id, i, word, max(hit) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone FROM h
)
SELECT d.doc_id, count(c.i) AS n_words, cast(coalesce(sum(c.gone), 0) as bigint) AS n_removed,
  sha256(coalesce(string_agg(c.word, ' ' ORDER BY c.i) FILTER (c.gone = 0), '')) AS kept_sha256
FROM documents d LEFT JOIN c ON c.doc_id = d.doc_id GROUP BY d.doc_id
"""

CHAT_FORMAT = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
), s AS (
  SELECT *, '### ' || regexp_replace(role, '(\\|###|</turn>|:\n)', '\\\1', 'g') || ':' || chr(10)
    || regexp_replace(text, '(\\|###|</turn>)', '\\\1', 'g') || '</turn>' || chr(10) AS segment FROM t
)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  cast(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) as bigint) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  cast(sum(length(segment)) as bigint) AS formatted_chars
FROM s GROUP BY conv_id
"""


def quality_rules(coverage: dict[int, float], line_limit: float, symbol_limit: float, window: int = 8) -> str:
    """Base measures and verdict, with one window column per n-gram length."""
    lengths = sorted({*coverage, window})
    grams = ", ".join(
        f"CASE WHEN i + {k - 1} <= n THEN array_to_string(list(word) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN CURRENT ROW AND {k - 1} FOLLOWING), ' ') END AS g{k}"
        for k in lengths
    )
    twice = ", ".join(f"CASE WHEN g{k} IS NOT NULL AND count(*) OVER (PARTITION BY doc_id, g{k}) > 1 THEN 1 ELSE 0 END AS t{k}" for k in lengths)
    cover = ", ".join(f"max(t{k}) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {k - 1} PRECEDING AND CURRENT ROW) AS c{k}" for k in lengths)
    shares = ", ".join(f"coalesce(sum(c{k} * length(word)), 0) / greatest(coalesce(sum(length(word)), 0), 1)::double AS s{k}" for k in coverage)
    fits = " AND ".join(f"s{k} <= {limit!r}::double" for k, limit in coverage.items())
    most = ", ".join(f"s{k}" for k in coverage)
    return f"""
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS text FROM documents
), p AS (
  SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS i, len(ws) AS n FROM (SELECT doc_id, {_WORDS.format("text")} AS ws FROM d)
), g AS (
  SELECT doc_id, i, word, {grams} FROM p
), t AS (
  SELECT doc_id, i, word, {twice} FROM g
), c AS (
  SELECT doc_id, i, word, {cover} FROM t
), m AS (
  SELECT doc_id, count(*) AS n_words, sum(length(word)) AS word_chars, sum(c{window}) AS n_repeat_words, {shares} FROM c GROUP BY doc_id
), l AS (
  SELECT doc_id, line, row_number() OVER (PARTITION BY doc_id, line ORDER BY k) AS nth FROM (
    SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS k FROM (SELECT doc_id, string_split(text, chr(10)) AS ls FROM d))
  WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]')
), r AS (
  SELECT doc_id, count(*) AS n_dup_lines, sum(length(line)) AS dup_chars FROM l WHERE nth > 1 GROUP BY doc_id
), a AS (
  SELECT d.doc_id, coalesce(n_words, 0) AS n_words, cast(coalesce(word_chars, 0) as bigint) AS word_chars,
    cast(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) as bigint) AS n_symbols, coalesce(n_dup_lines, 0) AS n_dup_lines,
    cast(coalesce(n_repeat_words, 0) as bigint) AS n_repeat_words, coalesce(dup_chars, 0) AS dup_chars, {", ".join(f"coalesce(s{k}, 0) AS s{k}" for k in coverage)}
  FROM d LEFT JOIN m ON m.doc_id = d.doc_id LEFT JOIN r ON r.doc_id = d.doc_id
), b AS (
  SELECT *, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed FROM a
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND {fits} AND dup_chars <= {line_limit!r}::double * greatest(word_chars, 1) AND n_symbols <= {symbol_limit!r}::double * n_words AS kept,
  greatest({most}) AS repeated_share
FROM b
"""
