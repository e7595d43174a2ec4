"""DuckDB SQL for the queries that SQL can express."""

from lpindex.llm.quality_rules import GRID

_LOWER = "translate(coalesce({}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_NORMAL = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"

OP1 = rf"""
WITH split AS (
  SELECT doc_id, lang, coalesce(text, '') AS body,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM documents),
win AS (
  SELECT doc_id, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] || ' ' || w[i+3] || ' ' || w[i+4] AS t
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - 3)) AS i FROM split WHERE len(w) >= 5)),
again AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, t) AS c FROM win) WHERE c > 1),
hit AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + 5)) AS p FROM again) GROUP BY doc_id),
counted AS (
  SELECT s.doc_id, lang, CAST(len(w) AS BIGINT) AS n_words,
         CAST(coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) AS BIGINT) AS word_chars,
         CAST(length(regexp_replace(body, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
         CAST(coalesce(h.n, 0) AS BIGINT) AS n_repeat_words
  FROM split s LEFT JOIN hit h USING (doc_id)),
judged AS (
  SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
         {{'symbols': 1000 * n_symbols // greatest(n_words, 1), 'dup_lines': 20000 * n_dup_lines // greatest(n_words, 1), 'repeats': 1000 * n_repeat_words // greatest(n_words, 1)}} AS sc
  FROM counted),
scores AS (
  SELECT doc_id, lang, 'symbols' AS rule, sc.symbols AS score, base_failed FROM judged UNION ALL
  SELECT doc_id, lang, 'dup_lines', sc.dup_lines, base_failed FROM judged UNION ALL
  SELECT doc_id, lang, 'repeats', sc.repeats, base_failed FROM judged),
held AS (SELECT * FROM scores WHERE NOT base_failed AND doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)),
strata AS (SELECT lang, CAST(count(DISTINCT doc_id) AS BIGINT) AS n, (SELECT count(*) FROM (SELECT DISTINCT lang FROM held)) AS m FROM held GROUP BY lang),
terms AS (
  SELECT lang, n, m, j, exp(lgamma(n + 1) - (CASE WHEN j = 0 THEN 0 ELSE lgamma(j + 1) END) - (CASE WHEN j = n THEN 0 ELSE lgamma(n - j + 1) END) + j * ln(0.02 / 3) + (n - j) * ln(1 - 0.02 / 3)) AS p
  FROM (SELECT lang, n, m, unnest(range(0, n + 1)) AS j FROM strata)),
tails AS (SELECT lang, m, j, sum(p) OVER (PARTITION BY lang ORDER BY j) AS cdf FROM terms),
allowed AS (SELECT lang, max(CASE WHEN cdf <= 0.05 / (3 * m) THEN j ELSE -1 END) AS k FROM tails GROUP BY lang),
tried AS (
  SELECT h.lang, h.rule, t.cut, sum(CASE WHEN score > t.cut THEN 1 ELSE 0 END) AS k
  FROM held h, (SELECT unnest([{", ".join(map(str, GRID))}]) AS cut) t GROUP BY ALL),
cutoffs AS (
  SELECT t.lang, t.rule, min(t.cut) AS cut FROM tried t JOIN allowed a ON t.lang IS NOT DISTINCT FROM a.lang WHERE t.k <= a.k GROUP BY ALL),
rejected AS (
  SELECT DISTINCT s.doc_id FROM scores s JOIN cutoffs c ON s.rule = c.rule AND s.lang IS NOT DISTINCT FROM c.lang WHERE s.score > c.cut)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND doc_id NOT IN (SELECT doc_id FROM rejected) AS kept
FROM judged
"""

OP2 = """
WITH p AS (SELECT page_id, coalesce(html, '') AS body FROM pages),
g AS (SELECT body, max(page_id) AS best FROM p GROUP BY body),
d AS (SELECT p.page_id, octet_length(encode(p.body)) AS n, sha1(p.body) AS h, g.best FROM p JOIN g ON p.body = g.body),
c AS (
  SELECT page_id, n, best, list_transform(range(0, 32), lambda i:
    (CAST(('0x' || substr(h, CAST(i // 4 * 5 + 1 AS INTEGER), 5)) AS BIGINT) >> CAST(5 * (3 - i % 4) AS INTEGER)) & 31) AS digits FROM d)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes,
       array_to_string(list_transform(digits, lambda x: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(x + 1 AS INTEGER), 1)), '') AS payload_digest,
       CASE WHEN page_id = best THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id = best THEN NULL ELSE best END AS refers_to
FROM c
"""

OP3 = f"""
WITH d AS (SELECT doc_id, regexp_extract_all({_LOWER.format("text")}, {_NORMAL}) AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({_LOWER.format("text")}, {_NORMAL}) AS w FROM benchmark),
bw AS (
  SELECT DISTINCT item, k, array_to_string(w[i:i + k - 1], ' ') AS t
  FROM (SELECT item, w, least(13, len(w)) AS k, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS i FROM b WHERE len(w) > 0)),
dw AS (
  SELECT doc_id, k, i, array_to_string(w[i:i + k - 1], ' ') AS t
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM bw) WHERE len(w) >= k)),
hits AS (SELECT doc_id, item, dw.k, i FROM dw JOIN bw USING (k, t)),
covered AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hits) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS all_items FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(c.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(i.n, 0) AS BIGINT) AS n_items,
       sha256(coalesce(all_items, '')) AS items_sha256,
       coalesce(c.n, 0) > 0 AND 20 * coalesce(c.n, 0) >= len(w) AS contaminated
FROM d LEFT JOIN covered c USING (doc_id) LEFT JOIN items i USING (doc_id)
"""

OP4 = r"""
WITH p AS (
  SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
q AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM p),
r(h, s, v) AS (VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'), ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')),
m AS (
  SELECT page_id, h || s AS rule, v, row_number() OVER (PARTITION BY page_id ORDER BY length(h || s) DESC, length(h) DESC, v DESC) AS k
  FROM q JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, s))
SELECT q.page_id, coalesce(q.host, '') AS host, coalesce(q.path, '') AS path, m.rule, coalesce(m.v, 'allow') AS verdict
FROM q LEFT JOIN m ON q.page_id = m.page_id AND m.k = 1
"""

OP8 = """
WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n FROM documents),
w AS (SELECT doc_id, i, md5(substr(h, CAST(2 * i + 1 AS INTEGER), 400)) AS s FROM (SELECT doc_id, h, unnest(range(0, n - 199)) AS i FROM d WHERE n >= 200)),
again AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY s) AS c FROM w) WHERE c > 1),
runs AS (
  SELECT doc_id, min(i) AS a, max(i) + 200 AS b
  FROM (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS g
        FROM (SELECT doc_id, i, CASE WHEN i - lag(i) OVER (PARTITION BY doc_id ORDER BY i) <= 200 THEN 0 ELSE 1 END AS new FROM again))
  GROUP BY doc_id, g),
gaps AS (
  SELECT doc_id, a, b, coalesce(lag(b) OVER (PARTITION BY doc_id ORDER BY a), 0) AS p, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS nxt FROM runs),
kept AS (
  SELECT d.doc_id, count(g.a) AS k, sum(g.b - g.a) AS r,
         string_agg(substr(h, CAST(2 * p + 1 AS INTEGER), CAST(2 * (a - p) AS INTEGER)) || CASE WHEN nxt IS NULL THEN substr(h, CAST(2 * b + 1 AS INTEGER)) ELSE '' END, '' ORDER BY a) AS t
  FROM d JOIN gaps g USING (doc_id) GROUP BY d.doc_id)
SELECT d.doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(r, 0) AS BIGINT) AS n_removed, CAST(coalesce(k, 0) AS BIGINT) AS n_spans,
       sha256(unhex(coalesce(t, h))) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)
"""

OP10 = r"""
WITH l AS (
  SELECT doc_id, i, line, regexp_extract_all(line, '[^\x20\x09-\x0D]+') AS w
  FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents)),
k AS (SELECT doc_id, i, line, w, len(w) AS n, array_to_string(w, ' ') AS t FROM l),
d AS (
  SELECT *, row_number() OVER (ORDER BY doc_id, i) AS place
  FROM (SELECT DISTINCT ON (t) t, w, n, doc_id, i FROM k WHERE n > 0 ORDER BY t, doc_id, i)),
whole AS (SELECT t, n, place FROM d WHERE n >= 5),
cut AS (SELECT t, place, i AS at, array_to_string(list_concat(w[1:i - 1], w[i + 1:]), ' ') AS v FROM (SELECT t, w, n, place, unnest(range(1, n + 1)) AS i FROM d WHERE n >= 5)),
near AS (
  SELECT DISTINCT b.t FROM cut a JOIN cut b ON a.v = b.v AND a.at = b.at AND a.place < b.place
  UNION SELECT w.t FROM whole w JOIN cut c ON w.t = c.v AND c.place < w.place
  UNION SELECT c.t FROM whole w JOIN cut c ON w.t = c.v AND w.place < c.place),
marked AS (
  SELECT k.doc_id, k.i, k.line, k.n > 0 AND (near.t IS NOT NULL OR d.doc_id <> k.doc_id OR d.i <> k.i) AS gone
  FROM k LEFT JOIN d ON k.t = d.t AND k.n > 0 LEFT JOIN near ON k.t = near.t)
SELECT t.doc_id, CAST(coalesce(count(m.i), 0) AS BIGINT) AS n_lines, CAST(coalesce(sum(CASE WHEN gone THEN 1 ELSE 0 END), 0) AS BIGINT) AS n_removed,
       CASE WHEN any_value(t.text) IS NULL THEN NULL ELSE sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT gone), '')) END AS kept_sha256
FROM documents t LEFT JOIN marked m ON t.doc_id = m.doc_id GROUP BY t.doc_id
"""

ORACLES = {
    "op10_line_dedup": OP10,
    "op8_repeated_substrings": OP8,
    "op1_quality_rules": OP1,
    "op2_warc": OP2,
    "op3_benchmark_decontamination": OP3,
    "op4_url_filters": OP4,
}
