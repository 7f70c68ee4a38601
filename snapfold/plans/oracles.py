"""SQL twins of the paper's queries, for DuckDB. Common table expressions are shared; each query lists the ones it needs."""

from __future__ import annotations

CTE = {
    "base": """base AS (SELECT CAST(l_suppkey % 25 AS BIGINT) AS vm_id, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS INTEGER) AS m,
  l_partkey % 25 = 0 AS hot, sha1(CASE WHEN l_partkey % 25 = 0 THEN 'P' || l_partkey ELSE 'R' || (l_orderkey * 8 + l_linenumber) END) AS fp,
  CAST(1024 * p_size AS BIGINT) AS b FROM lineitem JOIN part ON l_partkey = p_partkey)""",
    "sized": "sized AS (SELECT vm_id, fp, bool_or(hot) AS hot, max(b) AS chunk_bytes FROM base GROUP BY 1, 2)",
    "recipe": """recipe AS (SELECT DISTINCT base.vm_id, CAST(v AS INTEGER) AS version, base.fp, sized.hot, sized.chunk_bytes
  FROM base JOIN range(1, 11) AS r(v) ON m BETWEEN 25 + v AND 64 + v JOIN sized ON base.vm_id = sized.vm_id AND base.fp = sized.fp)""",
    "runs": """runs AS (SELECT vm_id, fp, h1, h2, greatest(u - 38, 1) AS first, least(u + 1, 255) AS last, max(b) OVER (PARTITION BY vm_id, fp) AS chunk_bytes FROM
  (SELECT CAST(l_suppkey % 25 AS BIGINT) AS vm_id, CAST(floor(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) / 8.0) AS INTEGER) AS u, sha1('R' || (l_orderkey * 8 + l_linenumber)) AS fp, ('0x' || substr(sha1('R' || (l_orderkey * 8 + l_linenumber)), 1, 8))::BIGINT AS h1, ('0x' || substr(sha1('R' || (l_orderkey * 8 + l_linenumber)), 9, 8))::BIGINT AS h2,
  CAST(1024 * p_size AS BIGINT) AS b FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_partkey % 25 <> 0) WHERE greatest(u - 38, 1) <= least(u + 1, 255))""",
    "private": "private AS (SELECT vm_id, version, fp, chunk_bytes, ('0x' || substr(fp, 1, 8))::BIGINT AS h1, ('0x' || substr(fp, 9, 8))::BIGINT AS h2 FROM recipe WHERE NOT hot)",
    "sizes": """sizes AS (SELECT vm_id, u, u + (u * 225 + 999) // 1000 AS capacity, CAST(ceil(-(u + (u * 225 + 999) // 1000) * ln(0.01) / pow(ln(2.0), 2)) AS BIGINT) AS z FROM
  (SELECT vm_id, count(*) AS u FROM (SELECT vm_id, version, min(version) OVER (PARTITION BY vm_id) AS f FROM private) WHERE version = f GROUP BY 1))""",
    "owned": "owned AS (SELECT CASE WHEN hot THEN -1 ELSE vm_id END AS owner, version, fp, chunk_bytes FROM recipe)",
    "dead": "dead AS (SELECT owner, fp, max(chunk_bytes) AS chunk_bytes FROM owned GROUP BY 1, 2 HAVING max(version) = 1)",
    "lasts": "lasts AS (SELECT vm_id, fp, max(version) AS died, max(chunk_bytes) AS chunk_bytes, any_value(h1) AS h1, any_value(h2) AS h2 FROM private GROUP BY 1, 2)",
    "lastbits": "lastbits AS (SELECT vm_id, fp, died, chunk_bytes, (h1 + i * h2) % 13067 AS bit FROM lasts, range(0, 7) AS r(i))",
    "lives": "lives AS (SELECT vm_id, bit, max(died) AS until FROM lastbits GROUP BY 1, 2)",
    "fates": "fates AS (SELECT vm_id, fp, any_value(died) AS died, any_value(chunk_bytes) AS chunk_bytes, bool_and(until > died) AS leaked FROM lastbits JOIN lives USING (vm_id, bit) WHERE died <= 9 GROUP BY 1, 2)",
    "chunks": """chunks AS (SELECT source AS vm_id, doc_id, CAST(i - 1 AS INTEGER) AS chunk_no, sha1(piece) AS fp, CAST(strlen(piece) AS BIGINT) AS chunk_bytes FROM
  (SELECT source, doc_id, unnest(string_split(text, chr(10))) AS piece, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM documents) WHERE piece <> '')""",
    "pieces": """pieces AS (SELECT vm_id, doc_id, CAST(i - 1 AS INTEGER) AS chunk_no, sha1(piece) AS fp, CAST(strlen(piece) AS BIGINT) AS chunk_bytes FROM
  (SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS vm_id, page_id AS doc_id, unnest(string_split(html, '><')) AS piece, generate_subscripts(string_split(html, '><'), 1) AS i FROM pages) WHERE piece <> '')""",
    "counts": "counts AS (SELECT fp, CAST(sum(r) AS BIGINT) AS ref_count, count(*) AS vm_count, max(b) AS chunk_bytes FROM (SELECT fp, vm_id, count(*) AS r, max(chunk_bytes) AS b FROM chunks GROUP BY 1, 2) GROUP BY 1)",
    "ranked": "ranked AS (SELECT *, row_number() OVER (ORDER BY ref_count DESC, fp) AS rk, row_number() OVER (ORDER BY vm_count DESC, fp) AS rv, count(*) OVER () AS c FROM counts)",
    "popular": "popular AS (SELECT fp, chunk_bytes, ref_count, vm_count FROM ranked WHERE rv <= ceil(c * 0.02))",
    "undet": """undet AS (SELECT vm_id, fp, min(doc_id * 100000 + chunk_no) AS pos, max(chunk_bytes) AS chunk_bytes FROM chunks GROUP BY 1, 2)""",
    "fleet": """fleet AS (SELECT CAST(vm AS BIGINT) AS vm_id, CAST(vm % 25 AS INTEGER) AS machine_id, CAST(sum(b) AS BIGINT) AS vm_bytes FROM
  (SELECT CAST(floor(625.0 * pow(((o_orderkey * 7919) % 10007) / 10007.0, 1.87)) AS BIGINT) AS vm, 1024 * p_size AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey) GROUP BY 1, 2)""",
    "edits": """edits AS (SELECT source AS vm_id, doc_id, CAST(v AS INTEGER) AS version,
  split_part(text, chr(10), 1) || coalesce((SELECT string_agg(' r' || u, '' ORDER BY u) FROM range(1, v + 1) AS s(u) WHERE u % 40 = doc_id % 40), '') || substr(text, length(split_part(text, chr(10), 1)) + 1) AS text
  FROM documents, range(0, 4) AS r(v))""",
    "segments": "segments AS (SELECT vm_id, doc_id, version, CAST(s AS INTEGER) AS seg_no, sha1(substr(text, s * 512 + 1, 512)) AS seg_fp, CAST(strlen(substr(text, s * 512 + 1, 512)) AS BIGINT) AS seg_bytes FROM edits, range(0, 1000) AS r(s) WHERE s * 512 < length(text))",
    "dirty": """dirty AS (SELECT a.*, NOT (b.seg_fp IS NOT NULL AND a.seg_fp = b.seg_fp) AS is_dirty FROM segments a LEFT JOIN segments b ON a.vm_id = b.vm_id AND a.doc_id = b.doc_id AND a.seg_no = b.seg_no AND b.version = a.version - 1)""",
    "requests": "requests AS (SELECT event_id, ts AS asked_at, user_id AS vm_id, sha1(json_extract_string(props, '$.k')) AS fp, CASE WHEN event_type <> 'error' THEN CAST(round(value) AS BIGINT) END AS delay_s FROM events)",
}


def sql(names: str, body: str) -> str:
    parts = [CTE[n] for n in names.split()]
    return (f"WITH {', '.join(parts)} " if parts else "") + body


CHAIN = "base sized recipe"
PRIVATE = CHAIN + " private"
FATES = PRIVATE + " lasts lastbits lives fates"
TEXT = "chunks counts ranked popular"
HOME = "CAST(('0x' || substr(fp, 1, 8))::BIGINT % 25 AS INTEGER)"
SLOT = "CAST(('0x' || substr(fp, 9, 8))::BIGINT % 4 AS INTEGER)"
