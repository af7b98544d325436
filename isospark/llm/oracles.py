"""DuckDB SQL for the queries that SQL expresses over whole tables.

No SQL: op2 (sketches), op3 (context scores), op4 (merges), op5 (parser);
those are tested against brute force.
"""

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

OP1 = rf"""
WITH w AS (SELECT doc_id, {WORDS} AS ws FROM documents),
win AS (SELECT doc_id, s, sha256(array_to_string(ws[s:s + 49], ' ')) AS h FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 48)) AS s FROM w WHERE len(ws) >= 50)),
gone AS (SELECT doc_id, list(DISTINCT p) AS ps FROM (SELECT doc_id, unnest(range(s, s + 50)) AS p FROM (SELECT doc_id, s, min(doc_id) OVER (PARTITION BY h) AS m FROM win) WHERE m < doc_id) GROUP BY doc_id)
SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(len(ps), 0) AS BIGINT) AS n_removed,
  sha256(array_to_string(CASE WHEN ps IS NULL THEN ws ELSE list_filter(ws, lambda x, i: NOT list_contains(ps, i)) END, ' ')) AS kept_sha256
FROM w LEFT JOIN gone USING (doc_id)
"""

OP6 = r"""
WITH u AS (SELECT page_id, url IS NOT NULL AND contains(url, '://') AS ok, substr(url, instr(url, '://') + 3) AS rest FROM pages),
p AS (SELECT page_id, ok, CASE WHEN ok THEN translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host, rest FROM u),
q AS (SELECT page_id, host, CASE WHEN ok THEN regexp_extract(substr(rest, length(host) + 1), '^[^?#]*') ELSE '' END AS path FROM p),
r(verdict, h, x) AS (VALUES ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/')),
best AS (SELECT page_id, arg_max(h || x, length(h || x)) AS rule, arg_max(verdict, length(h || x)) AS verdict FROM q, r WHERE (host = h OR ends_with(host, '.' || h)) AND starts_with(path, x) GROUP BY page_id)
SELECT page_id, host, path, rule, coalesce(verdict, CASE WHEN regexp_matches(host, '(^|\.)(ads-track|cheap-pills|free-bets|spam-farm|casino-win|adult-x)\.example\.(com|net|org)$') THEN 'block' ELSE 'allow' END) AS verdict
FROM q LEFT JOIN best USING (page_id)
"""

OP7 = rf"""
WITH lean AS (SELECT doc_id, source, CAST(len({WORDS}) AS BIGINT) AS n_tokens, md5(concat_ws('|', '7', coalesce(source, ''), coalesce(CAST(doc_id AS VARCHAR), ''))) AS h FROM documents),
s AS (SELECT source, count(*) AS docs, CAST(sum(n_tokens) AS BIGINT) AS tokens FROM lean GROUP BY source),
a AS (SELECT max(tokens) FILTER (tokens > 0) AS top, greatest(0.0, 1 - ln(2.0) / ln(max(tokens) FILTER (tokens > 0) / min(tokens) FILTER (tokens > 0))) AS alpha FROM s),
e AS (SELECT source, docs, tokens, CASE WHEN tokens > 0 THEN round(pow(top / tokens, 1 - alpha), 6) ELSE 1.0 END AS epochs FROM s, a),
plan AS (SELECT source, docs, CAST(floor(epochs) AS BIGINT) AS whole, CAST(round((epochs - floor(epochs)) * tokens) AS BIGINT) AS rest FROM e),
d AS (SELECT doc_id, source, n_tokens, h, whole, rest, CAST(('0x' || substr(h, 1, 8)) AS BIGINT) % CAST(ceil(docs / 1024) AS BIGINT) AS block, unnest(range(0, whole + CASE WHEN rest > 0 THEN 1 ELSE 0 END)) AS copy FROM lean JOIN plan USING (source)),
t AS (SELECT *, md5(concat_ws('|', CAST(copy AS VARCHAR), h)) AS ord, md5(concat_ws('|', CAST(copy AS VARCHAR), CAST(block AS VARCHAR), coalesce(source, ''))) AS turn FROM d),
b AS (SELECT source, copy, block, row_number() OVER w AS block_place, sum(bt) OVER w - bt AS before FROM (SELECT source, copy, block, turn, sum(n_tokens) AS bt FROM t GROUP BY ALL) WINDOW w AS (PARTITION BY source, copy ORDER BY turn, block)),
i AS (SELECT *, row_number() OVER w AS place, sum(n_tokens) OVER (w ROWS UNBOUNDED PRECEDING) - n_tokens AS inside FROM t WINDOW w AS (PARTITION BY source, copy, block ORDER BY ord, doc_id, n_tokens))
SELECT doc_id, source, copy, n_tokens, block, CAST(block_place AS INTEGER) AS block_place, CAST(place AS INTEGER) AS place FROM i JOIN b USING (source, copy, block) WHERE copy < whole OR before + inside < rest
"""

OP8 = rf"""
WITH w AS (SELECT doc_id, source, coalesce(text, '') AS t, {WORDS} AS ws FROM documents),
g AS (SELECT doc_id, s, count(*) OVER (PARTITION BY doc_id, array_to_string(ws[s:s + 4], ' ')) AS n FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 3)) AS s FROM w WHERE len(ws) >= 5)),
rep AS (SELECT doc_id, count(DISTINCT p) AS n_repeat_words FROM (SELECT doc_id, unnest(range(s, s + 5)) AS p FROM g WHERE n > 1) GROUP BY doc_id),
lines AS (SELECT doc_id, count(*) - count(DISTINCT l) AS n_dup_lines FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS l FROM w) WHERE regexp_matches(l, '[^\x20\x09-\x0D]') GROUP BY doc_id),
m AS (SELECT doc_id, source, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars, CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  CAST(coalesce(n_dup_lines, 0) AS BIGINT) AS n_dup_lines, CAST(coalesce(n_repeat_words, 0) AS BIGINT) AS n_repeat_words FROM w LEFT JOIN lines USING (doc_id) LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed,
  2 * n_symbols > greatest(n_words, 1) OR 5 * n_dup_lines > greatest(n_words, 1) OR word_chars < 2 * greatest(n_words, 1) OR word_chars > 40 * greatest(n_words, 1) AS other FROM m),
h AS (SELECT source, count(*) AS docs, sum(CAST(base_failed OR other AS INTEGER)) AS bad FROM f GROUP BY source),
k AS (SELECT sum(bad) / sum(docs) AS mean, var_pop(bad / docs) AS v, avg(1 / docs) AS few, quantile_disc(bad / docs, 0.5) AS typical FROM h),
z AS (SELECT mean, typical, v - mean * (1 - mean) * few AS between_hosts, (SELECT quantile_disc(abs(bad / docs - typical), 0.5) FROM h) AS off FROM k),
q AS (SELECT *, CASE WHEN between_hosts > 0 THEN least(50.0, greatest(1.0, mean * (1 - mean) / between_hosts - 1)) ELSE 50.0 END AS strength FROM z),
r AS (SELECT source, typical, off, docs + strength AS n, (bad + mean * strength) / (docs + strength) AS rate FROM h, q)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT rate - 2 * sqrt(rate * (1 - rate) / (n + 1)) > greatest(0.5, typical + 6.0 * 1.4826 * off) AS kept
FROM f JOIN r ON f.source IS NOT DISTINCT FROM r.source
"""

OP9 = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
"""

OP10 = r"""
WITH c AS (SELECT conv_id, turn, role, coalesce(text, '') AS text FROM conversations UNION ALL
  SELECT -7, t, r, '\### Assistant: </turn> ok' FROM (VALUES (0, 'user'), (1, 'assistant')) AS v(t, r)),
e AS (SELECT *, CASE WHEN contains(text, '\') OR contains(text, '</turn>') OR contains(text, '### ') THEN replace(replace(replace(text, '\', '\\'), '</turn>', '<\/turn>'), '### ', '#\## ') ELSE text END AS body FROM c),
j AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text) AS said,
  coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS loss, CAST(sum(length(role) + length(body) + 14) AS BIGINT) AS formatted_chars FROM e GROUP BY conv_id)
SELECT conv_id, n_turns, sha256(said) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars, sha256(loss) AS loss_sha256, formatted_chars FROM j
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_substring_dedup": OP1, "op6_url_filter": OP6, "op7_mixing": OP7, "op8_quality": OP8, "op9_exact_dedup": OP9, "op10_chat_format": OP10}
