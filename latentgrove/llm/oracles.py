"""SQL twins of the registered queries, for DuckDB. Signatures, merges and forests have no SQL form."""

from __future__ import annotations

from . import licenses, warc
from .queries import HOSTILE, SHARD_BYTES

_LOWER = "translate(coalesce({0}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_WORDS = r"regexp_extract_all(" + _LOWER + r", '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


def _quote(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def _chars(s: str) -> str:
    """A literal with its line breaks as chr()."""
    return " || ".join(f"chr({ord(c)})" if c in "\r\n" else _quote(c) for c in s) if any(c in "\r\n" for c in s) else _quote(s)


def _uuid(h: str) -> str:
    cut = " || '-' || ".join(f"substr({h}, {a}, {n})" for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12)))
    return f"'<urn:uuid:' || {cut} || '>'"


def _op2() -> str:
    s = f"regexp_replace(payload, {_quote(warc.HIDDEN_TEXT)}, ' ', 'g')"
    s = rf"regexp_replace({s}, '[ \t\r\n\f]+', ' ', 'g')"
    s = f"regexp_replace({s}, {_quote(warc.BLOCK_TAG)}, chr(10), 'g')"
    s = f"regexp_replace({s}, '<[a-zA-Z/!?][^>]*>', '', 'g')"
    for name, char in warc.ENTITIES.items():
        s = f"replace({s}, {_quote(name)}, {_quote(char)})"
    s = rf"regexp_replace({s}, '[ \t]+', ' ', 'g')"
    s = rf"regexp_replace({s}, ' ?\n[ \n]*', chr(10), 'g')"
    s = rf"regexp_replace({s}, '^[ \n]+|[ \n]+$', '', 'g')"
    head = f"{_chars('HTTP/1.1 200 OK' + warc.EOL)} || {_chars('Content-Type: text/html; charset=utf-8' + warc.EOL)} || 'Content-Length: ' || strlen(payload)"
    return rf"""WITH p AS (SELECT page_id, coalesce(url, '') AS uri, '2024-01-01T00:00:00Z' AS date, coalesce(html, '') AS payload FROM pages),
h AS (SELECT *, {head} AS http_head, 'sha-256:' || sha256(payload) AS payload_digest FROM p),
r AS (SELECT *, md5('response' || chr(10) || uri || chr(10) || date || chr(10) || payload_digest) AS rh, 'sha-256:' || sha256(http_head || {_chars(warc.RECORD_END)} || payload) AS block_digest FROM h),
i AS (SELECT *, {_uuid('rh')} AS id, {s} AS text, trim(regexp_replace(regexp_extract(payload, '(?is)<title[^>]*>(.*?)</title', 1), '[ \t\r\n\f]+', ' ', 'g')) AS title, len(regexp_extract_all(payload, '(?i)<a\s[^>]*href=')) AS n_links FROM r),
m AS (SELECT *, json_object('source', json_object('WARC-Record-ID', id, 'WARC-Type', 'response', 'WARC-Target-URI', uri, 'WARC-Date', date, 'WARC-Block-Digest', block_digest, 'WARC-Payload-Digest', payload_digest), 'http_head', http_head, 'html', json_object('title', title, 'links', n_links, 'length', strlen(payload)))::VARCHAR AS metadata, md5('metadata' || chr(10) || id) AS mh, md5('conversion' || chr(10) || id) AS ch FROM i)
SELECT page_id, uri, id AS refers_to, payload_digest, {_uuid('mh')} AS metadata_id, 'sha-256:' || sha256(metadata) AS metadata_digest, {_uuid('ch')} AS conversion_id, 'sha-256:' || sha256(text) AS conversion_digest, title, n_links::BIGINT AS n_links, length(text) AS text_chars, length(metadata) AS metadata_chars FROM m"""


_OP3 = """WITH v AS (SELECT vec_id, [floor(1024 * x::DOUBLE) FOR x IN embedding] AS v FROM embeddings WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.v, c.v)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v))
SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INT AS rank, vec_id, score FROM s QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) <= 10"""

_OP4 = f"""WITH d AS (SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS n_bytes, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, chr(0)) || '|' || coalesce(md5(text), chr(0))), 1, 15))::BIGINT AS h FROM documents),
e AS (SELECT doc_id, n_bytes, h, level, h >> (60 - level) AS node FROM d, (SELECT unnest(range(0, 61))::INT AS level)),
big AS (SELECT level, node FROM e GROUP BY 1, 2 HAVING sum(n_bytes) > {SHARD_BYTES}),
local AS (SELECT d.doc_id, d.n_bytes, d.h, least(60, count(big.level))::INT AS depth FROM d JOIN e USING (doc_id, n_bytes, h) LEFT JOIN big ON e.level = big.level AND e.node = big.node GROUP BY 1, 2, 3),
named AS (SELECT *, CASE WHEN depth = 0 THEN '' ELSE lpad(bin(h >> (60 - depth)), depth, '0') END AS shard FROM local)
SELECT doc_id, n_bytes, shard, depth, 0::BIGINT AS page, sum(n_bytes) OVER (PARTITION BY shard, depth)::BIGINT AS shard_bytes, sum(n_bytes) OVER (PARTITION BY shard, depth) <= {SHARD_BYTES} AS fits FROM named"""


def _escaped(c: str) -> str:
    return f"replace(replace({c}, '&', '&amp;'), '<|', '&lt;|')"


_OP6 = f"""WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations UNION ALL SELECT -1, 0, 'user', {_quote(HOSTILE)} UNION ALL SELECT -1, 1, 'assistant', {_quote(HOSTILE)}),
g AS (SELECT conv_id, count(*) AS n_turns, string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS told, coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '') AS trained,
sum(12 + length(replace({_escaped('role')}, chr(10), '&#10;')) + 1 + length({_escaped('text')}) + 11)::BIGINT AS formatted_chars FROM c GROUP BY 1)
SELECT conv_id, n_turns, sha256(told) AS turns_sha256, length(trained) AS loss_chars, sha256(trained) AS loss_sha256, formatted_chars FROM g"""


def _op7() -> str:
    rules = ", ".join(f"({_quote(r.label)}, {r.priority}, {_quote(r.keyword)}, {_quote(r.regex)}, {r.confidence}::DOUBLE)" for r in licenses.rules())
    base = ", ".join(f"({_quote(tag)}, {-1 - i}, {_quote(licenses.wrapped(p))}, {_quote(licenses.wrapped(p))}, 1.0::DOUBLE)" for i, (p, tag) in enumerate(licenses.BASE.items()))
    spaces = "(length({0}) - length(replace({0}, ' ', '')))"
    return rf"""WITH one AS (SELECT doc_id, trim(regexp_replace({_LOWER.format('text')}, '[\x00-\x2F\x3A-\x60\x7B-\x7F]+', ' ', 'g')) AS t FROM documents),
n AS MATERIALIZED (SELECT doc_id, row_number() OVER () AS row, CASE WHEN t = '' THEN '' ELSE ' ' || replace(t, ' ', '  ') || ' ' END AS norm FROM one),
rules AS (SELECT * FROM (VALUES {base}, {rules}) AS r(label, priority, keyword, regex, confidence)),
met AS MATERIALIZED (SELECT row, label, priority, confidence, string_split_regex(norm, regex) AS gaps, regexp_extract_all(norm, regex) AS hits FROM n JOIN rules ON contains(norm, keyword)),
cells AS (SELECT row, label, priority, confidence, gaps[k] AS gap, hits[k] AS hit, k FROM (SELECT *, unnest(range(1, len(hits) + 1)) AS k FROM met)),
places AS MATERIALIZED (SELECT row, label, priority, confidence, ((sum({spaces.format('gap')} + {spaces.format('hit')}) OVER w - {spaces.format('hit')}) // 2)::BIGINT AS start, (sum({spaces.format('gap')} + {spaces.format('hit')}) OVER w // 2)::BIGINT AS stop FROM cells WINDOW w AS (PARTITION BY row, priority ORDER BY k)),
kept AS (SELECT row, label, confidence FROM places WHERE priority >= 0 QUALIFY stop > coalesce(max(stop) OVER (PARTITION BY row ORDER BY start, stop DESC, priority ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)),
b AS (SELECT row, count(*) AS n_base, min(start) AS first_word, max(start) AS last_word, string_agg(DISTINCT label, ',' ORDER BY label) AS base_labels FROM places WHERE priority < 0 GROUP BY 1),
l AS (SELECT row, string_agg(DISTINCT label, ',' ORDER BY label) AS labels, max(confidence) AS score FROM (SELECT row, label, confidence FROM kept UNION ALL SELECT row, label, 1.0 FROM places WHERE priority < 0) GROUP BY 1)
SELECT doc_id, (({spaces.format('norm')}) // 2)::BIGINT AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels, coalesce(labels, '') AS labels, coalesce(score, 0.0)::DOUBLE AS score FROM n LEFT JOIN b USING (row) LEFT JOIN l USING (row)"""


_OP10 = f"""WITH bw AS (SELECT item_id::VARCHAR AS item, {_WORDS.format('text')} AS w FROM benchmark),
win AS MATERIALIZED (SELECT DISTINCT item, least(len(w), 10) AS n, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS win FROM (SELECT item, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM bw WHERE len(w) > 0)),
dw AS MATERIALIZED (SELECT row_number() OVER () AS row, doc_id, {_WORDS.format('text')} AS w FROM documents),
dg AS MATERIALIZED (SELECT row, n, i, array_to_string(w[i:i + n - 1], ' ') AS win FROM (SELECT row, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM dw, (SELECT DISTINCT n FROM win))),
hit AS MATERIALIZED (SELECT row, i, n, item FROM dg JOIN win USING (n, win)),
cover AS (SELECT row, count(DISTINCT p) AS n_hit FROM (SELECT row, unnest(range(i, i + n)) AS p FROM (SELECT DISTINCT row, i, n FROM hit)) GROUP BY 1),
items AS (SELECT row, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM hit GROUP BY 1)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated FROM dw LEFT JOIN cover USING (row) LEFT JOIN items USING (row)"""


def oracle_sql() -> dict[str, str]:
    return {
        "op2_warc_derivatives": _op2(),
        "op3_exact_topk": _OP3,
        "op4_extendible_shards": _OP4,
        "op6_chat_format": _OP6,
        "op7_license_scan": _op7(),
        "op10_decontaminate": _OP10,
    }
