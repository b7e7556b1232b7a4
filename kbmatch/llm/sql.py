"""DuckDB SQL for those queries that SQL can express."""

#: CRC-32 of the UTF-8 text in column `body`, byte by byte from a table that the query makes itself.
_CRC_TABLE = "SELECT list_transform(range(256), lambda i: list_reduce(list_prepend(i, range(8)), lambda c, k: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END)) AS t"


def _crc(body: str) -> str:
    return (
        f"xor(list_reduce(list_prepend(4294967295, list_transform(regexp_extract_all(hex(encode({body})), '..'), lambda h: CAST('0x' || h AS BIGINT))), "
        "lambda c, b: xor(c >> 8, t[(xor(c, b) & 255) + 1])), 4294967295)"
    )


SHARDING = f"""
WITH RECURSIVE crc AS ({_CRC_TABLE}),
jump(doc_id, n, k, b, j) AS (
  SELECT DISTINCT doc_id, n, (coalesce(doc_id, 0)::HUGEINT + 18446744073709551616) % 18446744073709551616, -1::BIGINT, 0::BIGINT
  FROM documents, (VALUES (16), (17)) s(n)
  UNION ALL
  SELECT doc_id, n, k2, j, CAST(floor((j + 1) * (2147483648.0::DOUBLE / ((k2 // 8589934592) + 1)::DOUBLE)) AS BIGINT)
  FROM (SELECT *, (k * 2862933555777941757 + 1) % 18446744073709551616 AS k2 FROM jump WHERE j < n)
),
home AS (SELECT doc_id, max(b) FILTER (n = 16)::INT AS shard, max(b) FILTER (n = 17)::INT AS grown_shard FROM jump GROUP BY doc_id),
placed AS (
  SELECT d.doc_id, strlen(coalesce(d.text, '')) + 1 AS size, {_crc("coalesce(d.text, '')")} AS text_crc32, 'key' AS law, shard, grown_shard
  FROM documents d JOIN home h ON d.doc_id IS NOT DISTINCT FROM h.doc_id, crc
)
SELECT doc_id, size::BIGINT AS size, text_crc32::BIGINT AS text_crc32, law, shard, grown_shard,
  row_number() OVER (PARTITION BY shard ORDER BY doc_id NULLS FIRST, text_crc32, size) - 1 AS slot
FROM placed
"""

WARC = """
WITH h AS (
  SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS hex, url,
    min(page_id) OVER (PARTITION BY coalesce(html, '')) AS first_id
  FROM pages
)
SELECT page_id, url, payload_bytes,
  list_reduce(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(((CAST('0x' || substr(hex, CAST(10 * (i // 8) + 1 AS BIGINT), 10) AS BIGINT) >> CAST(35 - 5 * (i % 8) AS INT)) & 31) + 1 AS BIGINT), 1)), lambda a, b: a || b) AS payload_digest,
  CASE WHEN first_id < page_id THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN first_id < page_id THEN first_id END AS refers_to
FROM h
"""

MIXING = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
    CAST('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 8) AS BIGINT) AS tie
  FROM documents
),
sources AS (SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source),
weighed AS (
  SELECT *, [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3) + 1]::DOUBLE AS weight, 3.0::DOUBLE * source_size AS cap FROM sources
),
levels AS (
  SELECT *, row_number() OVER full_first AS place,
    ((sum(source_size) OVER ())::DOUBLE - coalesce(sum(cap) OVER (full_first ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
      / sum(weight) OVER (full_first ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level
  FROM weighed WINDOW full_first AS (ORDER BY cap / weight, source NULLS LAST)
),
targets AS (
  SELECT source, source_size, least(cap, coalesce((SELECT arg_min(level, place) FROM levels WHERE level * weight < cap) * weight, cap)) AS target FROM levels
),
placed AS (
  SELECT s.doc_id, s.source, s.size, t.source_size, t.target,
    row_number() OVER (PARTITION BY s.source ORDER BY s.size, s.tie, s.doc_id) - 1 AS pos,
    CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0 END AS rate,
    CAST('0x' || substr(md5('mix:' || coalesce('=' || s.source, '')), 1, 8) AS BIGINT)::DOUBLE / 4294967296.0::DOUBLE AS offs
  FROM sized s JOIN targets t ON s.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, source, size, source_size, target,
  CAST(floor(offs + rate * (pos + 1)) - floor(offs + rate * pos) AS BIGINT) AS copies,
  CAST(floor(offs + rate * (pos + 1)) - floor(offs + rate * pos) AS BIGINT) * size AS taken
FROM placed
"""

NEARDUP = r"""
WITH RECURSIVE cut AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
),
shingles AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + 4], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w) - 3))) AS i FROM cut WHERE len(w) > 0)
),
sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
common AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM shingles a JOIN shingles b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY ALL
),
links AS (
  SELECT a, b FROM common JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)
),
edges AS (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach(a, b) AS (SELECT a, b FROM edges UNION SELECT r.a, e.b FROM reach r JOIN edges e ON r.b = e.a)
SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) AS component_id, coalesce(m, d.doc_id) >= d.doc_id AS kept
FROM documents d LEFT JOIN sizes s ON s.doc_id = d.doc_id LEFT JOIN (SELECT a, min(b) AS m FROM reach GROUP BY a) r ON r.a = d.doc_id
"""

ORACLES = {"op1_sharding": SHARDING, "op6_warc": WARC, "op7_mixing": MIXING, "op9_minhash_neardup": NEARDUP}
