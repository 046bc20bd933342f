"""DuckDB SQL for the queries of this folder that SQL can express."""

from segdedup.llm.url_filters import PATTERN_RULES

TOP_K = """
WITH v AS (
  SELECT vec_id, [floor(256 * x::DOUBLE) for x in embedding] AS q
  FROM embeddings
  WHERE embedding IS NOT NULL
    AND len([x for x in embedding if x IS NULL OR NOT isfinite(x)]) = 0
), scored AS (
  SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id
)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score
FROM scored
QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 5
"""

REPEATS = r"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
win AS (
  SELECT doc_id, s, array_to_string(ws[s:s + 19], ' ') AS k
  FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 18)) AS s FROM w WHERE len(ws) >= 20)
),
again AS (SELECT doc_id, s FROM win QUALIFY row_number() OVER (PARTITION BY k ORDER BY doc_id, s) > 1),
gone AS (SELECT DISTINCT doc_id, unnest(range(s, s + 20)) AS i FROM again),
words AS (SELECT doc_id, unnest(ws) AS word, generate_subscripts(ws, 1) AS i FROM w),
kept AS (
  SELECT o.doc_id, count(g.i) AS n_removed, string_agg(o.word, ' ' ORDER BY o.i) FILTER (g.i IS NULL) AS kept
  FROM words o LEFT JOIN gone g ON g.doc_id = o.doc_id AND g.i = o.i GROUP BY o.doc_id
)
SELECT w.doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM w LEFT JOIN kept ON kept.doc_id = w.doc_id
"""

_PATTERNS = "\n".join(f"      WHEN regexp_matches(low, '{p}') THEN {i}" for i, (_, p) in enumerate(PATTERN_RULES))
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_VERDICTS = "\n".join(f"      WHEN {i} THEN '{v}'" for i, (v, _) in enumerate(PATTERN_RULES))
URLS = f"""
WITH rules(host, path, verdict) AS (
  VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block')
),
rest AS (SELECT page_id, url, CASE WHEN instr(url, '://') > 0 THEN regexp_extract(substr(url, instr(url, '://') + 3), '^[^?#]*', 0) ELSE '' END AS r FROM pages),
parts AS (SELECT page_id, translate(coalesce(url, ''), '{_UPPER}', '{_LOWER}') AS low, translate(regexp_extract(coalesce(r, ''), '^[^/]*', 0), '{_UPPER}', '{_LOWER}') AS host, substr(coalesce(r, ''), length(regexp_extract(coalesce(r, ''), '^[^/]*', 0)) + 1) AS path FROM rest),
fits AS (
  SELECT p.page_id, arg_max(u.host || u.path, length(u.host || u.path)) AS rule, arg_max(u.verdict, length(u.host || u.path)) AS verdict
  FROM parts p JOIN rules u ON (p.host = u.host OR ends_with(p.host, '.' || u.host)) AND starts_with(p.path, u.path) GROUP BY p.page_id
),
judged AS (
  SELECT p.page_id, p.host, p.path, f.rule, f.verdict AS placed, CASE WHEN f.rule IS NULL AND low <> '' THEN CASE
{_PATTERNS}
    END END AS pattern
  FROM parts p LEFT JOIN fits f ON f.page_id = p.page_id
)
SELECT page_id, host, path, rule, coalesce(placed, CASE pattern
{_VERDICTS}
      ELSE 'allow' END) AS verdict, CAST(pattern AS INTEGER) AS pattern
FROM judged
"""

NEAR = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
sh AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(ws[i:i + 2], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 1, 2))) AS i FROM w WHERE len(ws) > 0)
),
sizes AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
links AS MATERIALIZED (
  SELECT p.a, p.b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS n FROM sh x JOIN sh y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY ALL) p
  JOIN sizes sa ON sa.doc_id = p.a JOIN sizes sb ON sb.doc_id = p.b WHERE 100 * p.n >= 85 * (sa.n + sb.n - p.n)
),
edges AS MATERIALIZED (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT doc_id AS d, doc_id AS o FROM w UNION SELECT r.d, e.b FROM reach r JOIN edges e ON e.a = r.o),
best AS (SELECT d, min(o) AS c FROM reach GROUP BY d)
SELECT w.doc_id, coalesce(sizes.n, 0) AS n_shingles, best.c AS component_id, best.c = w.doc_id AS kept
FROM w JOIN best ON best.d = w.doc_id LEFT JOIN sizes ON sizes.doc_id = w.doc_id
"""

LINES = """
WITH cut AS (
  SELECT doc_id, coalesce(source, '') AS site, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents
),
l AS MATERIALIZED (SELECT *, trim(line, ' ' || chr(9) || chr(13)) AS bare FROM cut),
shared AS (
  SELECT bare AS k FROM l WHERE length(bare) >= 8
  GROUP BY 1 HAVING count(DISTINCT site) >= 10
),
kept AS (
  SELECT l.doc_id, count(*) AS n_lines, count(s.k) AS n_lines_removed, coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (s.k IS NULL), '') AS clean
  FROM l LEFT JOIN shared s ON s.k = l.bare GROUP BY l.doc_id
)
SELECT d.doc_id, CASE WHEN n_lines_removed > 0 THEN clean ELSE d.text END AS text, coalesce(n_lines, 0) AS n_lines, coalesce(n_lines_removed, 0) AS n_lines_removed
FROM documents d LEFT JOIN kept ON kept.doc_id = d.doc_id
"""

ORACLES = {
    "op1_top_k_search": TOP_K,
    "op6_repeats_removed": REPEATS,
    "op7_url_verdicts": URLS,
    "op8_near_duplicate_groups": NEAR,
    "op9_lines_removed": LINES,
}
