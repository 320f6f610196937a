"""DuckDB SQL for the registered queries that SQL can express: those without a
fitted model, a 64-bit hash or a tokenizer. The others are tested by brute force."""

from __future__ import annotations

from cubetrie.llm.secrets import BASE, MORE

SQL: dict[str, str] = {}

SQL["op4_suffix_dedup"] = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT doc_id, i, substr(h, CAST(2 * i + 1 AS BIGINT), 200) AS s FROM d, unnest(range(0, greatest(0, length(h) // 2 - 99))) t(i)),
dup AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY s ORDER BY doc_id, i) AS rn FROM w) WHERE rn > 1),
run AS (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i ROWS UNBOUNDED PRECEDING) AS r
  FROM (SELECT *, CASE WHEN i <= lag(i) OVER (PARTITION BY doc_id ORDER BY i) + 100 THEN 0 ELSE 1 END AS new FROM dup)),
span AS (SELECT doc_id, min(i) AS a, max(i) + 100 AS b FROM run GROUP BY doc_id, r),
piece AS (SELECT doc_id, a, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS p, b FROM span),
agg AS (SELECT doc_id, CAST(sum(b - a) AS BIGINT) AS n_removed, count(*) AS n_spans, max(b) AS tail, string_agg(substr(h, CAST(2 * p + 1 AS BIGINT), CAST(2 * (a - p) AS BIGINT)), '' ORDER BY a) AS head
  FROM piece JOIN d USING (doc_id) GROUP BY doc_id)
SELECT d.doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans,
  sha256(unhex(coalesce(head, '') || substr(h, CAST(2 * coalesce(tail, 0) + 1 AS BIGINT)))) AS kept_sha256
FROM d LEFT JOIN agg USING (doc_id)
"""

_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[0-9a-z\x{80}-\x{10FFFF}]+')"

SQL["op5_decontamination"] = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT row_number() OVER () AS k, CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
placed AS (SELECT k, item, i AS j, list_slice(w, i, i + 9) AS g FROM b, unnest(range(1, greatest(len(w) - 9, 1) + 1)) t(i) WHERE len(w) > 0),
win AS (SELECT DISTINCT item, g FROM placed),
dw AS (SELECT r, i, n, list_slice(w, i, i + n - 1) AS g FROM d, (SELECT DISTINCT len(g) AS n FROM win) m, unnest(range(1, len(w) - n + 2)) t(i) WHERE len(w) >= n),
hit AS (SELECT r, i, n, item FROM dw JOIN win USING (g)),
run AS (SELECT r, k, i - j AS diagonal, n, i - row_number() OVER (PARTITION BY r, k, i - j ORDER BY i) AS island FROM dw JOIN placed USING (g)),
long AS (SELECT r, max(m) AS longest FROM (SELECT r, count(*) + max(n) - 1 AS m FROM run GROUP BY r, k, diagonal, island) GROUP BY r),
cover AS (SELECT r, count(DISTINCT p) AS n_hit FROM hit, unnest(range(i, i + n)) t(p) GROUP BY r),
found AS (SELECT r, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT r, item FROM hit) GROUP BY r)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated, CAST(coalesce(longest, 0) AS BIGINT) AS longest
FROM d LEFT JOIN cover USING (r) LEFT JOIN found USING (r) LEFT JOIN long USING (r)
"""


def _spans_sql(nth: int, rule) -> str:
    pattern = rule.pattern.replace("'", "''")
    lengths = lambda x, n: f"coalesce(list_sum(list_transform(list_slice({x}, 1, {n}), lambda y: length(y))), 0)"
    return f"""SELECT r, {nth} AS nth, '{rule.kind}' AS kind, CAST({lengths('parts', 'i')} + {lengths('hits', 'i - 1')} AS BIGINT) AS a, CAST({lengths('parts', 'i')} + {lengths('hits', 'i')} AS BIGINT) AS b
FROM (SELECT r, regexp_split_to_array(text, '{pattern}') AS parts, regexp_extract_all(text, '{pattern}') AS hits, regexp_extract_all(text, '{pattern}', {rule.group}) AS own FROM d), unnest(range(1, len(hits) + 1)) t(i) WHERE length(own[i]) >= {rule.least}"""


_RULES = BASE + MORE
_BASE_KINDS = ", ".join(f"'{r.kind}'" for r in BASE)

SQL["op8_secret_scan"] = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
s AS ({' UNION ALL '.join(_spans_sql(n, r) for n, r in enumerate(_RULES))}),
g AS (SELECT r, {', '.join(f"count(*) FILTER (kind = '{r.kind}') AS n_{r.kind}" for r in BASE)},
  string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, nth) FILTER (kind IN ({_BASE_KINDS})) AS base, string_agg(kind || ':' || a || ':' || b, ',' ORDER BY a, nth) AS every FROM s GROUP BY r)
SELECT doc_id, {', '.join(f'coalesce(n_{r.kind}, 0) AS n_{r.kind}' for r in BASE)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(every, '') AS spans FROM d LEFT JOIN g USING (r)
"""
