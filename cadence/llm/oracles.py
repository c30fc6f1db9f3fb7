"""DuckDB SQL of the operators that SQL can express: other algorithms than the operators', for small tables.

The Jaccard join meets every pair of documents with a common shingle, the suffix dedup writes out every
50-byte string, so both are for tables of some thousand documents.
"""

from __future__ import annotations

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

JACCARD_JOIN = rf"""
    WITH RECURSIVE split AS (
      SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\x20\x09-\x0D]+') AS w
      FROM documents),
    shingle AS (
      SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
        ELSE list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) END) AS s
      FROM split),
    size AS (SELECT doc_id, count(*) AS n FROM shingle GROUP BY doc_id),
    meet AS (
      SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS common
      FROM shingle x JOIN shingle y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY x.doc_id, y.doc_id),
    link AS (
      SELECT a, b FROM meet JOIN size p ON p.doc_id = a JOIN size q ON q.doc_id = b
      WHERE 100 * common >= 75 * (p.n + q.n - common)),
    reach(a, b) AS (
      SELECT a, b FROM link
      UNION SELECT r.a, l.b FROM reach r JOIN link l ON l.a = r.b)
    SELECT d.doc_id, coalesce(any_value(s.n), 0)::BIGINT AS n_shingles,
           least(d.doc_id, coalesce(min(r.b), d.doc_id))::BIGINT AS component_id
    FROM documents d LEFT JOIN size s ON s.doc_id = d.doc_id LEFT JOIN reach r ON r.a = d.doc_id
    GROUP BY d.doc_id"""


def suffix_dedup(span: int, block: int = 1000) -> str:
    """Texts are handled as hex digits, two for a byte, in blocks that overlap by span - 1 bytes."""
    return f"""
    WITH raw AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
    blocks AS (
      SELECT doc_id, unnest(range(0, len(h) // 2, {block})) AS base, h FROM raw),
    pieces AS (
      SELECT doc_id, base, substr(h, 2 * base + 1, {2 * (block + span - 1)}) AS p FROM blocks),
    starts AS (
      SELECT doc_id, base, p, unnest(range(0, least({block}, len(p) // 2 - {span - 1}))) AS k FROM pieces),
    strings AS (SELECT doc_id, base + k AS pos, substr(p, 2 * k + 1, {2 * span}) AS s FROM starts),
    origin AS (SELECT s, min(doc_id) AS owner FROM strings GROUP BY s HAVING min(doc_id) < max(doc_id)),
    later AS (SELECT doc_id, pos FROM strings JOIN origin USING (s) WHERE owner < doc_id),
    opened AS (
      SELECT doc_id, pos, CASE WHEN pos <= lag(pos) OVER (PARTITION BY doc_id ORDER BY pos) + {span} THEN 0 ELSE 1 END AS opens
      FROM later),
    numbered AS (SELECT doc_id, pos, sum(opens) OVER (PARTITION BY doc_id ORDER BY pos) AS run FROM opened),
    runs AS (SELECT doc_id, min(pos) AS a, max(pos) + {span} AS z FROM numbered GROUP BY doc_id, run),
    gaps AS (
      SELECT r.doc_id, r.a, r.z, coalesce(lag(r.z) OVER (PARTITION BY r.doc_id ORDER BY r.a), 0) AS since FROM runs r),
    kept AS (
      SELECT g.doc_id, sum(g.z - g.a) AS cut, count(*) AS n,
             string_agg(substr(t.h, 2 * g.since + 1, 2 * (g.a - g.since)), '' ORDER BY g.a) || substr(any_value(t.h), 2 * max(g.z) + 1) AS rest
      FROM gaps g JOIN raw t ON t.doc_id = g.doc_id GROUP BY g.doc_id)
    SELECT t.doc_id, (len(t.h) // 2)::BIGINT AS n_bytes, coalesce(k.cut, 0)::BIGINT AS n_removed,
           coalesce(k.n, 0)::BIGINT AS n_spans, sha256(unhex(coalesce(k.rest, t.h))) AS kept_sha256
    FROM raw t LEFT JOIN kept k ON k.doc_id = t.doc_id"""


#: Five bits at a time of the 40 hex digits of SHA-1: four letters for every five digits.
WARC = """
    WITH payload AS (SELECT page_id, coalesce(html, '') AS body, sha1(coalesce(html, '')) AS h FROM pages),
    elected AS (SELECT *, max(page_id) OVER (PARTITION BY body) AS top FROM payload)
    SELECT page_id, strlen(body)::BIGINT AS payload_bytes,
           array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
             1 + ((('0x' || substr(h, 5 * (i // 4) + 1, 5))::BIGINT >> (15 - 5 * (i % 4))::INTEGER) & 31)::INTEGER, 1)), '') AS payload_digest,
           CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type,
           CASE WHEN page_id = top THEN NULL ELSE top END::BIGINT AS refers_to
    FROM elected"""
