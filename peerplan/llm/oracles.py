"""DuckDB SQL that says the same as a query, where SQL can; the other queries are tested against brute force."""

from __future__ import annotations

_URL = r"""
WITH parts AS (
  SELECT page_id, translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path
  FROM pages),
rules(verdict, rhost, rpath) AS (VALUES {rules}),
fits AS (
  SELECT p.page_id, p.host, p.path, r.verdict, r.rhost || r.rpath AS rule
  FROM parts p LEFT JOIN rules r ON (p.host = r.rhost OR ends_with(p.host, '.' || r.rhost)) AND starts_with(p.path, r.rpath)),
shapes AS (SELECT DISTINCT length(rhost) - length(replace(rhost, '.', '')) + 1 AS labels, length(rpath) AS chars FROM rules)
SELECT page_id, host, path, arg_max(rule, length(rule)) AS rule, coalesce(arg_max(verdict, length(rule)), 'allow') AS verdict,
       CAST((SELECT count(*) FROM shapes s WHERE host <> '' AND length(path) >= s.chars AND len(string_split(host, '.')) >= s.labels) AS INTEGER) AS n_candidates
FROM fits GROUP BY page_id, host, path
"""

_HITS = r"""
WITH cleaned AS (SELECT item_id, string_split(trim(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g'), ' '), ' ') AS w FROM benchmark),
items AS (SELECT item_id, list_filter(w, lambda x: x <> '') AS w FROM cleaned),
windows AS (
  SELECT DISTINCT item_id, array_to_string(w[i:i + least(10, len(w)) - 1], ' ') AS phrase, least(10, len(w)) AS n, w[i] AS first
  FROM items, unnest(range(1, greatest(2, len(w) - 8))) AS t(i) WHERE len(w) > 0),
raw AS (SELECT doc_id, string_split(trim(regexp_replace(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g'), ' '), ' ') AS w FROM documents),
docs AS (SELECT doc_id, list_filter(w, lambda x: x <> '') AS w FROM raw),
words AS (SELECT doc_id, w, i FROM docs, unnest(range(1, len(w) + 1)) AS t(i)),
found AS (
  SELECT d.doc_id, d.i, x.n, x.item_id FROM words d JOIN windows x ON d.w[d.i] = x.first
  WHERE array_to_string(d.w[d.i:d.i + x.n - 1], ' ') = x.phrase AND d.i + x.n - 1 <= len(d.w)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM found) GROUP BY 1),
own AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM found GROUP BY 1)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(h.n_hit, 0) AS n_hit, coalesce(o.n_items, 0) AS n_items,
       sha256(coalesce(o.ids, '')) AS items_sha256, coalesce(h.n_hit, 0) > 0 AS contaminated
FROM docs d LEFT JOIN hit h USING (doc_id) LEFT JOIN own o USING (doc_id)
"""


def _rules() -> str:
    from peerplan.llm.queries import URL_RULES
    from peerplan.llm.url_filter import parse_rules

    return ", ".join(f"('{r.verdict}', '{r.host}', '{r.path}')" for r in parse_rules(URL_RULES))


SQL = {"op1_url_filter": _URL.format(rules=_rules()), "op6_decontamination": _HITS}
