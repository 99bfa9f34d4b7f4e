"""DuckDB SQL that says the same as the corpus queries which SQL can express."""

from __future__ import annotations

from . import near_dedup, quality_rules, substring_dedup

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"


def _quality() -> str:
    measures = {"m_symbols": "1000 * n_symbols // greatest(n_words, 1)", "m_word_length": "100 * word_chars // greatest(n_words, 1)", "m_dup_lines": "1000 * n_dup_lines // greatest(n_lines, 1)", "m_repeats": "1000 * n_repeat_words // greatest(n_words, 1)"}
    long = " UNION ALL ".join(f"SELECT lang, source, '{m}' AS measure, {m} AS v FROM m WHERE NOT base_failed" for m in measures)
    at = lambda keys: ", ".join(f"min(bucket) FILTER (WHERE 10 * cum >= {k} * total) AS d{k}" for k in quality_rules.DECILES) + f" FROM (SELECT *, sum(texts) OVER (PARTITION BY {keys}measure) AS total, sum(texts) OVER (PARTITION BY {keys}measure ORDER BY bucket) AS cum FROM (SELECT {keys}measure, bucket, sum(texts) AS texts FROM s GROUP BY ALL)) GROUP BY {keys}measure"
    drawn = lambda own, wide: ", ".join(f"({own}.total * {own}.d{k} + {quality_rules.PRIOR} * {wide}.d{k}) // ({own}.total + {quality_rules.PRIOR}) AS d{k}" for k in quality_rules.DECILES)
    slack = " ".join(f"WHEN '{m}' THEN {x}" for m, x in quality_rules.SLACK.items())
    spread = quality_rules.SPREADS
    passes = " AND ".join([f"m.{m} <= f.hi_{m}" for m in measures] + ["m.m_word_length >= f.lo_m_word_length"])
    wide = ", ".join([f"max(hi) FILTER (WHERE measure = '{m}') AS hi_{m}" for m in measures] + ["max(lo) FILTER (WHERE measure = 'm_word_length') AS lo_m_word_length"])
    return rf"""
WITH w AS (SELECT doc_id, lang, source, coalesce(text, '') AS t, {_WORDS} AS ws, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM documents),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + {quality_rules.WINDOW - 1}], ' ') AS k FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {quality_rules.WINDOW - 2})) AS i FROM w)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS c FROM win) WHERE c > 1),
cov AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM rep, (SELECT unnest(range(0, {quality_rules.WINDOW})) AS j) GROUP BY doc_id),
b AS (SELECT w.doc_id, lang, source, len(ws) AS n_words, CAST(coalesce(list_sum(list_transform(ws, lambda x: length(x))), 0) AS BIGINT) AS word_chars, length(t) - length(regexp_replace(t, '[{quality_rules.SYMBOLS}]', '', 'g')) AS n_symbols, len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(cov.n, 0) AS n_repeat_words, len(ls) AS n_lines FROM w LEFT JOIN cov ON w.doc_id = cov.doc_id),
m AS (SELECT *, n_words < {quality_rules.MIN_WORDS} OR 100 * n_repeat_words > {quality_rules.MOST_REPEATED} * n_words AS base_failed, {', '.join(f'{e} AS {k}' for k, e in measures.items())} FROM b),
v AS ({long}),
s AS (SELECT lang, source, measure, (v >> greatest(length(bin(v)) - 6, 0)) << greatest(length(bin(v)) - 6, 0) AS bucket, count(*) AS texts FROM v GROUP BY ALL),
a AS (SELECT measure, max(total) AS total, {at('')}),
l AS (SELECT lang, measure, max(total) AS total, {at('lang, ')}),
g AS (SELECT lang, source, measure, max(total) AS total, {at('lang, source, ')}),
ld AS (SELECT l.lang, l.measure, {drawn('l', 'a')} FROM l JOIN a ON l.measure = a.measure),
q AS (SELECT g.lang, g.source, g.measure, {drawn('g', 'ld')}, CASE g.measure {slack} END AS slack FROM g JOIN ld ON g.lang IS NOT DISTINCT FROM ld.lang AND g.measure = ld.measure),
f AS (SELECT lang, source, {wide} FROM (SELECT lang, source, measure, d9 + {spread} * (d9 - d5) + slack AS hi, d1 - {spread} * (d5 - d1) - slack AS lo FROM q) GROUP BY lang, source)
SELECT m.doc_id, m.n_words, m.word_chars, m.n_symbols, m.n_dup_lines, m.n_repeat_words, m.base_failed, NOT m.base_failed AND coalesce({passes}, true) AS kept
FROM m LEFT JOIN f ON m.lang IS NOT DISTINCT FROM f.lang AND m.source IS NOT DISTINCT FROM f.source"""


def _near() -> str:
    low = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    k = near_dedup.SHINGLE
    return rf"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all({low}, '[^\x20\x09-\x0D]+') AS ws FROM documents),
sh AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + {k - 1}], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - {k - 2}, 2))) AS i FROM w WHERE len(ws) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
c AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
l AS (SELECT x, y FROM c JOIN n p ON x = p.doc_id JOIN n r ON y = r.doc_id WHERE 100 * common >= {near_dedup.PER_CENT} * (p.n + r.n - common)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id, doc_id AS root FROM w UNION SELECT e.y, r.root FROM r JOIN e ON r.doc_id = e.x WHERE r.root < e.y)
SELECT w.doc_id, coalesce(n.n, 0) AS n_shingles, min(r.root) AS component_id, w.doc_id = min(r.root) AS kept FROM w JOIN r ON w.doc_id = r.doc_id LEFT JOIN n ON w.doc_id = n.doc_id GROUP BY w.doc_id, n.n"""


def _passages() -> str:
    k = substring_dedup.WINDOW
    return rf"""
WITH w AS (SELECT doc_id, {_WORDS} AS ws FROM documents),
win AS (SELECT doc_id, i, array_to_string(ws[i:i + {k - 1}], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {k - 2})) AS i FROM w)),
again AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY md5(s) ORDER BY doc_id, i) AS r FROM win) WHERE r > 1),
gone AS (SELECT DISTINCT doc_id, i + j AS pos FROM again, (SELECT unnest(range(0, {k})) AS j)),
g AS (SELECT doc_id, count(*) AS n_removed FROM gone GROUP BY doc_id),
kept AS (SELECT x.doc_id, string_agg(x.word, ' ' ORDER BY x.pos) AS t FROM (SELECT doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS pos FROM w) x LEFT JOIN gone ON x.doc_id = gone.doc_id AND x.pos = gone.pos WHERE gone.pos IS NULL GROUP BY x.doc_id)
SELECT w.doc_id, len(ws) AS n_words, coalesce(g.n_removed, 0) AS n_removed, sha256(coalesce(kept.t, '')) AS kept_sha256 FROM w LEFT JOIN g ON w.doc_id = g.doc_id LEFT JOIN kept ON w.doc_id = kept.doc_id"""


ORACLE_SQL = {"op3_quality_rules": _quality(), "op4_near_dedup": _near(), "op8_substring_dedup": _passages()}
