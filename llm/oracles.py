"""DuckDB SQL for the queries of this subpackage that SQL can express on whole tables.

The tokenizers (op7, op8), the network (op4) and the hash-shuffled queue (op9) are not SQL; fuzzy lines (op2) are too
slow there, as frequent five-character runs pair nearly all lines. Their tests use brute force.
"""

from __future__ import annotations

_WORDS = r"coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), CAST([] AS VARCHAR[]))"

_SUBSTRINGS = f"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
places AS (SELECT doc_id, w, unnest(range(1, len(w) - 11)) AS i FROM d WHERE len(w) >= 13),
windows AS (SELECT doc_id, i, min(doc_id) OVER (PARTITION BY array_to_string(w[i:i + 12], ' ')) AS earliest FROM places),
gone AS (SELECT DISTINCT doc_id, i + k AS i FROM windows, range(13) AS t(k) WHERE earliest < doc_id),
words AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS text, count(*) AS n FROM words ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept.text, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""

_URLS = """
WITH rests AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages),
parts AS (
  SELECT page_id, coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
    coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path
  FROM rests),
rules(verdict, rule, rule_host, rule_path) AS (VALUES ('block', 'net/', 'net', '/'), ('allow', 'example.net/en/', 'example.net', '/en/'), ('block', 'example.com/de/', 'example.com', '/de/'), ('allow', 'org/fr/', 'org', '/fr/')),
best AS (
  SELECT host, path, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict
  FROM (SELECT DISTINCT host, path FROM parts) AS u JOIN rules ON (host = rule_host OR ends_with(host, '.' || rule_host)) AND starts_with(path, rule_path)
  GROUP BY host, path)
SELECT page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM parts LEFT JOIN best USING (host, path)
"""

_NEAR = f"""
WITH RECURSIVE d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
named AS (SELECT doc_id, w, min(doc_id) OVER (PARTITION BY array_to_string(w, ' ')) AS exact_id FROM d),
entries AS (SELECT doc_id AS id, w FROM named WHERE doc_id = exact_id AND len(w) > 0),
grams AS (
  SELECT DISTINCT id, array_to_string(w[i:i + 4], ' ') AS g
  FROM (SELECT id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM entries)),
sizes AS (SELECT id, count(*) AS n FROM grams GROUP BY id),
shared AS (SELECT x.id AS a, y.id AS b, count(*) AS c FROM grams AS x JOIN grams AS y ON x.g = y.g AND x.id < y.id GROUP BY x.id, y.id),
links AS (SELECT a, b FROM shared JOIN sizes AS s ON s.id = a JOIN sizes AS t ON t.id = b WHERE 5 * c >= 4 * (s.n + t.n - c)),
both_ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach(id, seen) AS (SELECT a, b FROM both_ways UNION SELECT reach.id, both_ways.b FROM reach JOIN both_ways ON both_ways.a = reach.seen),
classes AS (SELECT id, min(seen) AS least_id FROM reach GROUP BY id)
SELECT doc_id, least(exact_id, coalesce(least_id, exact_id)) AS class_id, exact_id FROM named LEFT JOIN classes ON classes.id = named.exact_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_substring_dedup": _SUBSTRINGS, "op3_url_filter": _URLS, "op6_near_dedup": _NEAR}
