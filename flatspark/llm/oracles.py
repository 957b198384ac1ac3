"""DuckDB SQL for the operators' queries that SQL can express."""

from __future__ import annotations

from flatspark.llm.quality import RULES

_WORDS = r"'[^\x20\x09-\x0D]+'"
#: Lower-cases A-Z only.
_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

MIX = rf"""
WITH n AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), {_WORDS})) AS BIGINT) AS size,
    length(coalesce(text, '')) - length(translate(coalesce(text, ''), '#*$%&|<>', '')) AS symbols,
    CAST(CAST('0x' || substr(md5('20:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 13) AS BIGINT) AS DOUBLE) AS h
  FROM documents
), k AS (
  SELECT doc_id, source, size, -ln((h + 0.5) / 4503599627370496.0) / (CAST(10 + size AS DOUBLE) / CAST(10 + size + 5 * symbols AS DOUBLE)) AS key FROM n
), s AS (
  SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM k GROUP BY source
), w AS (
  SELECT *, CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS DOUBLE) AS weight, CAST(3 * source_size AS DOUBLE) AS cap FROM s
), l AS (
  SELECT *, (sum(CAST(source_size AS DOUBLE)) OVER () - coalesce(sum(cap) OVER p, 0.0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER p, 0.0)) AS level,
    row_number() OVER (ORDER BY cap / weight, source NULLS LAST) AS place
  FROM w WINDOW p AS (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), t AS (
  SELECT source, source_size, CASE WHEN cap / weight < share THEN cap ELSE weight * share END AS target
  FROM l, (SELECT arg_min(level, place) AS share FROM l WHERE cap / weight >= level)
), e AS (
  SELECT *, CASE WHEN source_size > 0 THEN CAST(floor(target / source_size) AS BIGINT) ELSE 0 END AS epochs FROM t
), r AS (
  SELECT k.doc_id, k.size, e.source_size, e.target, e.epochs, e.target - e.epochs * e.source_size AS budget,
    sum(k.size) OVER (PARTITION BY k.source ORDER BY k.key, k.doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto
  FROM k JOIN e ON k.source IS NOT DISTINCT FROM e.source
)
SELECT doc_id, size, source_size, target, CAST(size * (epochs + CASE WHEN 2 * upto - size <= 2 * budget THEN 1 ELSE 0 END) AS BIGINT) AS taken FROM r
"""

LEAKS = rf"""
WITH items AS MATERIALIZED (
  SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), windows AS MATERIALIZED (
  SELECT item, least(10, len(w)) AS size, array_to_string(list_slice(w, i, i + least(10, len(w)) - 1), ' ') AS win
  FROM items, unnest(range(1, greatest(2, len(w) - 8))) AS u(i) WHERE len(w) > 0
), docs AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), places AS MATERIALIZED (
  SELECT doc_id, size, i, array_to_string(list_slice(w, i, i + size - 1), ' ') AS win
  FROM docs, (SELECT DISTINCT size FROM windows), unnest(range(1, len(w) + 1)) AS u(i) WHERE i + size - 1 <= len(w)
), found AS MATERIALIZED (
  SELECT p.doc_id, p.i, p.size, v.item FROM places p JOIN windows v ON p.win = v.win AND p.size = v.size
), hits AS (
  SELECT doc_id, count(DISTINCT j) AS n FROM found, unnest(range(i, i + size)) AS u(j) GROUP BY doc_id
), owners AS (
  SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS list FROM (SELECT DISTINCT doc_id, item FROM found WHERE item IS NOT NULL) GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(h.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(o.n, 0) AS BIGINT) AS n_items,
  sha256(coalesce(o.list, '')) AS items_sha256, coalesce(h.n, 0) > 0 AS contaminated
FROM docs d LEFT JOIN hits h ON d.doc_id = h.doc_id LEFT JOIN owners o ON d.doc_id = o.doc_id
"""


SUBSTRINGS = """
WITH t AS MATERIALIZED (
  SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents
), b AS MATERIALIZED (
  SELECT doc_id, 500 * j AS first_byte, substr(h, 1000 * j + 1, 1098) AS h FROM t, unnest(range(0, length(h) // 1000 + 1)) AS u(j)
), w AS MATERIALIZED (
  SELECT doc_id, b.first_byte + i AS i, substr(h, 2 * i + 1, 100) AS s FROM b, unnest(range(0, greatest(0, length(h) // 2 - 49))) AS u(i)
), f AS MATERIALIZED (
  SELECT s, min(doc_id) AS least FROM w GROUP BY s HAVING count(*) > 1
), g AS (
  SELECT w.doc_id, w.i, lag(w.i) OVER o AS before FROM w JOIN f ON w.s = f.s AND w.doc_id > f.least WINDOW o AS (PARTITION BY w.doc_id ORDER BY w.i)
), n AS (
  SELECT doc_id, i, sum(CASE WHEN before IS NULL OR i > before + 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM g
), r AS MATERIALIZED (
  SELECT doc_id, run, min(i) AS a, max(i) + 50 AS b FROM n GROUP BY doc_id, run
), k AS (
  SELECT doc_id, run, b AS kept_from, coalesce(lead(a) OVER (PARTITION BY doc_id ORDER BY run), -1) AS kept_to FROM r
  UNION ALL SELECT doc_id, 0, 0, min(a) FROM r GROUP BY doc_id
), p AS (
  SELECT k.doc_id, string_agg(CASE WHEN kept_to < 0 THEN substr(h, 2 * kept_from + 1) ELSE substr(h, 2 * kept_from + 1, 2 * (kept_to - kept_from)) END, '' ORDER BY run) AS rest FROM k JOIN t ON t.doc_id = k.doc_id GROUP BY k.doc_id
), c AS (
  SELECT doc_id, sum(b - a) AS gone, count(*) AS runs FROM r GROUP BY doc_id
)
SELECT t.doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(gone, 0) AS BIGINT) AS n_removed, CAST(coalesce(runs, 0) AS BIGINT) AS n_spans,
  sha256(unhex(coalesce(rest, h))) AS kept_sha256
FROM t LEFT JOIN c ON c.doc_id = t.doc_id LEFT JOIN p ON p.doc_id = t.doc_id
"""


def _quality(risk: float = 0.05, delta: float = 0.05) -> str:
    p = risk / len(RULES)
    cells = ", ".join(f"{{'rule': '{r.name}', 'cutoff': {c}, 'over': CASE WHEN {r.measure} > {c} THEN 1 ELSE 0 END}}" for r in RULES for c in r.cutoffs)
    tests = sum(len(r.cutoffs) for r in RULES)
    term = f"exp(lgamma(n_good + 1) - lgamma(i + 1) - lgamma(n_good - i + 1) + i * ln({p}) + (n_good - i) * ln(1 - {p}))"
    broken = " OR ".join(f"coalesce({r.measure} > (SELECT min(cutoff) FROM best b WHERE b.stratum = f.stratum AND b.rule = '{r.name}'), false)" for r in RULES)
    return rf"""
WITH t AS MATERIALIZED (
  SELECT row_number() OVER () AS id, doc_id, coalesce(lang, '') AS stratum, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), {_WORDS}) AS w FROM documents
), lines AS (
  SELECT id, doc_id, stratum, t, w, list_filter(string_split(t, chr(10)), lambda x: len(regexp_extract_all(x, {_WORDS})) > 0) AS l FROM t
), wins AS (
  SELECT id, i, array_to_string(list_slice(w, i, i + 4), chr(10)) AS win FROM t, unnest(range(1, greatest(1, len(w) - 3))) AS u(i)
), twice AS (
  SELECT id, i FROM (SELECT id, i, count(*) OVER (PARTITION BY id, win) AS c FROM wins) WHERE c > 1
), covered AS (
  SELECT id, count(DISTINCT j) AS n FROM twice, unnest(range(i, i + 5)) AS u(j) GROUP BY id
), f AS MATERIALIZED (
  SELECT a.id, doc_id, stratum, CAST(len(w) AS BIGINT) AS n_words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS chars, coalesce(CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT), 0) AS word_chars,
    CAST(length(t) - length(translate(t, '#*$%&|<>', '')) AS BIGINT) AS n_symbols, CAST(len(l) AS BIGINT) AS n_lines,
    CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words
  FROM lines a LEFT JOIN covered c ON a.id = c.id
), good AS (
  SELECT doc_id FROM labels WHERE doc_id IS NOT NULL GROUP BY doc_id HAVING min(quality) = 1
), over AS (
  SELECT stratum, unnest([{cells}], recursive := true) FROM f WHERE doc_id IN (SELECT doc_id FROM good)
), counts AS MATERIALIZED (
  SELECT stratum, rule, cutoff, count(*) AS n_good, CAST(sum("over") AS BIGINT) AS k FROM over GROUP BY stratum, rule, cutoff
), best AS MATERIALIZED (
  SELECT stratum, rule, min(cutoff) AS cutoff FROM counts WHERE k < n_good * {p}
    AND list_sum(list_transform(range(0, k + 1), lambda i: {term})) <= {delta} / ((SELECT count(DISTINCT stratum) FROM counts) * {tests}) GROUP BY stratum, rule
), v AS (
  SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed, {broken} AS violated FROM f
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT violated AS kept FROM v
"""


QUALITY = _quality()
