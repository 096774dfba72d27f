"""SQL for the queries that SQL expresses, for DuckDB."""

from __future__ import annotations

from .line_chunks import ONE_IN, WEIGHTS
from .spaced_seeds import LEAST_TOKENS, MASKS, ONE_IN_WRONG

WORDS = r"regexp_extract_all({text}, '[^\x20\x09-\x0D]+')"

NEAR = f"""WITH RECURSIVE w AS (SELECT doc_id, {WORDS.format(text="translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} AS w FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 3 THEN list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
both_ways AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r(doc_id, root) AS (SELECT doc_id, doc_id FROM documents UNION SELECT b, root FROM r JOIN both_ways ON a = doc_id)
SELECT r.doc_id, coalesce(any_value(n.n), 0) AS n_shingles, min(root) AS component_id, r.doc_id = min(root) AS kept FROM r LEFT JOIN n ON n.doc_id = r.doc_id GROUP BY r.doc_id"""

REPEATED = f"""WITH d AS (SELECT doc_id, {WORDS.format(text="coalesce(text, '')")} AS w FROM documents),
p AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS i, w FROM d),
g AS (SELECT doc_id, i, w[i] AS word, CASE WHEN i + 19 <= len(w) THEN array_to_string(w[i:i + 19], ' ') END AS win FROM p),
f AS (SELECT *, CASE WHEN win IS NOT NULL AND row_number() OVER (PARTITION BY win ORDER BY doc_id, i) > 1 THEN 1 ELSE 0 END AS later FROM g),
c AS (SELECT *, max(later) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 19 PRECEDING AND CURRENT ROW) AS gone FROM f)
SELECT d.doc_id, count(c.i) AS n_words, CAST(coalesce(sum(gone), 0) AS BIGINT) AS n_removed, sha256(coalesce(string_agg(word, ' ' ORDER BY i) FILTER (gone = 0), '')) AS kept_sha256 FROM d LEFT JOIN c ON c.doc_id = d.doc_id GROUP BY d.doc_id"""

ROLLED = " + ".join(f"{w} * coalesce(lag(v, {k}) OVER o, 0)" for k, w in enumerate(WEIGHTS))
LINES = f"""WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents WHERE text IS NOT NULL),
h AS (SELECT *, CAST('0x' || substr(md5(line), 1, 7) AS BIGINT) AS v FROM l),
r AS (SELECT *, ({ROLLED}) % 1000003 % {ONE_IN} != 0 AS cut FROM h WINDOW o AS (PARTITION BY doc_id ORDER BY i)),
c AS (SELECT doc_id, i AS first, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS last FROM r WHERE cut),
b AS (SELECT c.doc_id, first, last, string_agg(line, chr(10) ORDER BY i) AS body FROM c JOIN l ON l.doc_id = c.doc_id AND i BETWEEN first AND last WHERE last IS NOT NULL GROUP BY ALL),
k AS (SELECT *, row_number() OVER (PARTITION BY body ORDER BY doc_id, first) > 1 AS again FROM b),
g AS (SELECT DISTINCT l.doc_id, i FROM k JOIN l ON l.doc_id = k.doc_id AND i BETWEEN first AND last WHERE again),
m AS (SELECT l.doc_id, l.i, line, g.i IS NOT NULL AS gone FROM l LEFT JOIN g ON g.doc_id = l.doc_id AND g.i = l.i)
SELECT d.doc_id, count(m.i) AS n_lines, count(m.i) FILTER (gone) AS n_removed, md5(coalesce(string_agg(line, chr(10) ORDER BY m.i) FILTER (NOT gone), '')) AS kept_md5 FROM documents d LEFT JOIN m ON m.doc_id = d.doc_id GROUP BY d.doc_id"""

REPEATED_BYTES = """WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
p AS (SELECT doc_id, unnest(range(len(h) // 2)) AS i, h FROM d),
w AS (SELECT doc_id, i, substr(h, 2 * i + 1, 2) AS byte, CASE WHEN 2 * i + 400 <= len(h) THEN md5(substr(h, 2 * i + 1, 400)) END AS win FROM p),
a AS (SELECT doc_id, i, byte, CASE WHEN win IS NOT NULL AND count(*) OVER (PARTITION BY win) > 1 THEN 1 ELSE 0 END AS again FROM w),
c AS (SELECT *, max(again) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 199 PRECEDING AND CURRENT ROW) AS gone FROM a),
e AS (SELECT *, CASE WHEN gone = 1 AND coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), 0) = 0 THEN 1 ELSE 0 END AS opens FROM c)
SELECT d.doc_id, count(e.i) AS n_bytes, CAST(coalesce(sum(gone), 0) AS BIGINT) AS n_removed, CAST(coalesce(sum(opens), 0) AS BIGINT) AS n_spans, sha256(unhex(coalesce(string_agg(byte, '' ORDER BY e.i) FILTER (gone = 0), ''))) AS kept_sha256 FROM d LEFT JOIN e ON e.doc_id = d.doc_id GROUP BY d.doc_id"""

BETWEEN = r"[!-/:-@\[-`{-~\x20\x09-\x0D]+"


def _seeds(source: str, key: str) -> str:
    parts = []
    for m, mask in enumerate(MASKS):
        marked = " || ' ' || ".join(f"w[i + {k}]" for k, c in enumerate(mask) if c == "1")
        parts.append(f"SELECT {key}, i, w, {m} AS mask, {marked} AS seed FROM {source} WHERE i + {len(mask) - 1} <= len(w)")
    return " UNION ALL ".join(parts)


LEAKS = f"""WITH t AS (SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '{BETWEEN}'), lambda x: x != '') AS w FROM documents),
u AS (SELECT item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '{BETWEEN}'), lambda x: x != '') AS w FROM benchmark),
tp AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS i, w FROM t), up AS (SELECT item_id, unnest(range(1, len(w) + 1)) AS i, w FROM u),
ts AS ({_seeds("tp", "doc_id")}), us AS ({_seeds("up", "item_id")}),
hit AS (SELECT doc_id, ts.i, item_id, us.i AS j, ts.mask, len(us.w) AS n, list_transform(range({1 - LEAST_TOKENS}, {LEAST_TOKENS}), lambda k: CASE WHEN ts.i + k > 0 AND us.i + k > 0 AND ts.w[ts.i + k] = us.w[us.i + k] THEN 1 ELSE 0 END) AS same FROM ts JOIN us ON ts.mask = us.mask AND ts.seed = us.seed),
ok AS (SELECT doc_id, item_id FROM hit WHERE list_max(list_transform(range(1, {LEAST_TOKENS + 1}), lambda s: list_sum(same[s:s + {LEAST_TOKENS - 1}]))) * {ONE_IN_WRONG} >= least({LEAST_TOKENS}, n) * {ONE_IN_WRONG - 1})
SELECT d.doc_id, count(DISTINCT item_id) AS n_items, count(item_id) AS n_hits, min(item_id) AS first_item, count(item_id) > 0 AS contaminated FROM documents d LEFT JOIN ok ON ok.doc_id = d.doc_id GROUP BY d.doc_id"""

SQL = {"op2_minmax_dedup": NEAR, "op4_spaced_seeds": LEAKS, "op5_window_index": REPEATED, "op6_suffix_radix": REPEATED_BYTES, "op10_line_chunks": LINES}
