"""DuckDB statements for the registered queries that SQL can express."""

from __future__ import annotations

_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_NONSPACE = r"[^\x20\x09-\x0D]+"


def _words(text: str, pattern: str) -> str:
    return f"regexp_extract_all({_LOWER.format(f'coalesce({text}, {chr(39) * 2})')}, '{pattern}')"


def decontamination(table: str = "documents") -> str:
    return f"""
WITH item AS (SELECT item_id, {_words("text", _ALNUM)} AS w FROM benchmark),
win AS (
  SELECT DISTINCT item_id, len(v) AS n, v FROM (
    SELECT item_id, w[k:k + 12] AS v FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 12, 1) + 1)) AS k FROM item WHERE len(w) > 0))),
sizes AS (SELECT DISTINCT n FROM win),
doc AS (SELECT doc_id, {_words("text", _ALNUM)} AS w FROM {table}),
runs AS (
  SELECT doc_id, k, n, w[k:k + n - 1] AS v
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS k FROM doc, sizes WHERE len(w) >= n)),
hit AS (SELECT doc_id, k, r.n, item_id FROM runs r JOIN win USING (v)),
places AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + n)) AS p FROM hit) GROUP BY doc_id),
ids AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS joined FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(joined, '')) AS items_sha256, coalesce(n_hit > 0 AND 20 * n_hit >= len(w), false) AS contaminated
FROM doc d LEFT JOIN places USING (doc_id) LEFT JOIN ids USING (doc_id)"""


def jaccard(width: int = 3, num: int = 90, den: int = 100, table: str = "documents") -> str:
    return f"""
WITH RECURSIVE doc AS (SELECT doc_id, {_words("text", _NONSPACE)} AS w FROM {table}),
sh AS (
  SELECT DISTINCT doc_id, s FROM (
    SELECT doc_id, array_to_string(w[k:k + {width - 1}], ' ') AS s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {width - 1}, 1) + 1)) AS k FROM doc WHERE len(w) > 0))),
n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
common AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM sh a JOIN sh b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
link AS (SELECT a, b FROM common JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE {den} * c >= {num} * (x.n + y.n - c)),
both_ways AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach(doc_id, other) AS (SELECT doc_id, doc_id FROM doc UNION SELECT r.doc_id, l.b FROM reach r JOIN both_ways l ON r.other = l.a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, min(r.other) AS component_id
FROM doc d LEFT JOIN n USING (doc_id) JOIN reach r ON r.doc_id = d.doc_id GROUP BY 1, 2"""


def _coded(text: str, role: bool = False) -> str:
    codes = [("\\", "\\s"), ("###", "\\h"), ("</turn>", "\\t"), *([(": ", "\\c")] if role else [])]
    for plain, code in codes:
        text = f"replace({text}, '{plain}', '{code}')"
    return text


CHAT = f"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\\### Assistant: </turn> ok'),
sized AS (
  SELECT *, row_number() OVER w AS k, count(*) OVER (PARTITION BY conv_id) AS n,
         sum(length({_coded("role", True)}) + length({_coded("text")}) + 14) OVER (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING) AS upto
  FROM turns WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text))
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY k)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY k) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(coalesce(sum(upto) FILTER (role = 'assistant' OR k = n), 0) AS BIGINT) AS formatted_chars
FROM sized GROUP BY conv_id"""


URLS = r"""
WITH u AS (
  SELECT page_id, translate(regexp_extract(coalesce(url, ''), '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(url, ''), '^(?s:.*?)://[^/?#]*([^?#]*)', 1) AS path FROM pages),
r(rule, rule_host, rule_path, verdict) AS (VALUES ('org/', 'org', '/', 'allow'), ('example.org/es/', 'example.org', '/es/', 'block'), ('example.org/en/1', 'example.org', '/en/1', 'block'), ('com/fr/', 'com', '/fr/', 'allow'), ('com/de/', 'com', '/de/', 'block')),
best AS (
  SELECT page_id, host, path, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict
  FROM u JOIN r ON (host = rule_host OR host LIKE '%.' || rule_host) AND starts_with(path, rule_path) GROUP BY ALL)
SELECT u.page_id, u.host, u.path, best.rule,
       coalesce(best.verdict, CASE WHEN u.host = '' OR regexp_matches(u.host, 'spam|pills|casino') OR regexp_matches(u.path, '/(login|cart)/') THEN 'block' ELSE 'allow' END) AS verdict
FROM u LEFT JOIN best USING (page_id, host, path)"""


def vectors(table: str = "embeddings") -> str:
    return f"""
WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM {table}),
ok AS (SELECT * FROM v WHERE label IS NOT NULL AND e IS NOT NULL AND len(list_filter(e, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(e, lambda x: x <> 0)) > 0),
link AS (SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e) AND list_cosine_similarity(a.e, b.e) >= 0.93),
reach(vec_id, other) AS (SELECT vec_id, vec_id FROM v UNION SELECT r.vec_id, l.b FROM reach r JOIN link l ON r.other = l.a),
comp AS (SELECT vec_id, min(other) AS component_id FROM reach GROUP BY vec_id),
n AS (SELECT a AS vec_id, count(*) AS n FROM link GROUP BY a)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, component_id, vec_id = component_id AS kept FROM comp LEFT JOIN n USING (vec_id)"""


LINES = f"""
WITH doc AS (SELECT doc_id, text, string_split(text, chr(10)) AS parts FROM documents),
line AS (SELECT doc_id, k - 1 AS line, parts[k] AS s FROM (SELECT doc_id, parts, unnest(range(1, len(parts) + 1)) AS k FROM doc)),
word AS (SELECT DISTINCT doc_id, line, w FROM (SELECT doc_id, line, unnest({_words("s", _ALNUM)}) AS w FROM line)),
named AS (SELECT doc_id, line, count(*) AS n, md5(string_agg(w, ' ' ORDER BY w)) AS c FROM word GROUP BY ALL),
class AS (SELECT c, min(n) AS n, min((doc_id, line)) AS first FROM named GROUP BY c),
term AS (SELECT DISTINCT c, w FROM named JOIN word USING (doc_id, line)),
common AS (SELECT a.c AS a, b.c AS b, count(*) AS k FROM term a JOIN term b ON a.w = b.w AND a.c <> b.c GROUP BY 1, 2),
gone AS (SELECT DISTINCT y.c FROM common JOIN class x ON x.c = a JOIN class y ON y.c = b WHERE x.first < y.first AND 100 * k >= 80 * (x.n + y.n - k)),
cut AS (SELECT doc_id, line FROM named JOIN class USING (c) WHERE (doc_id, line) <> first OR c IN (SELECT c FROM gone)),
rest AS (SELECT doc_id, string_agg(s, chr(10) ORDER BY line) AS text FROM line ANTI JOIN cut USING (doc_id, line) GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(len(parts), 0) AS BIGINT) AS n_lines, (SELECT count(*) FROM cut WHERE cut.doc_id = d.doc_id) AS n_removed, sha256(coalesce(rest.text, '')) AS text_sha256
FROM doc d LEFT JOIN rest USING (doc_id)"""


def oracle_sql() -> dict[str, str]:
    return {
        "op1_decontaminate": decontamination(),
        "op2_parity_join": jaccard(),
        "op4_url_rules": URLS,
        "op8_embedding_dedup": vectors(),
        "op9_line_dedup": LINES,
        "op10_chat_format": CHAT,
    }
