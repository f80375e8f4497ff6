"""DuckDB SQL for the queries that SQL can express."""

OP3 = r"""
WITH d AS (SELECT doc_id, source, text, CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
n AS (SELECT *, CAST([3, 1, 2][(row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1] AS BIGINT) AS w FROM s),
o AS (SELECT *, 2 * source_size / CAST(w AS DOUBLE) AS fill FROM n),
lv AS (SELECT o.*, (SELECT 3 * sum(source_size) FROM n) AS pot FROM o),
c AS (SELECT lv.*, (pot - coalesce((SELECT sum(4 * b.source_size) FROM lv b WHERE b.fill < lv.fill), 0)) * w
        >= 4 * source_size * (SELECT sum(b.w) FROM lv b WHERE b.fill >= lv.fill) AS capped FROM lv),
t AS (SELECT c.*, CASE WHEN capped THEN CAST(2 * source_size AS DOUBLE) ELSE
        CAST(w * (50 * pot - 100 * coalesce((SELECT sum(2 * b.source_size) FROM c b WHERE b.capped), 0)) AS DOUBLE)
        / CAST(100 * (SELECT sum(b.w) FROM c b WHERE NOT b.capped) AS DOUBLE) END AS target FROM c),
r AS (SELECT d.doc_id, d.size, t.source_size, t.target,
        CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0 END AS rate,
        row_number() OVER (PARTITION BY d.source ORDER BY d.size, d.doc_id) - 1 AS k,
        CAST(CAST('0x' || substr(md5('mix:' || coalesce(d.source, '')), 1, 8) AS BIGINT) AS DOUBLE) / 4294967296.0 AS u
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, CAST(floor((k + 1) * rate + u) - floor(k * rate + u) AS BIGINT) * size AS taken FROM r
"""

OP1 = r"""
WITH l AS (SELECT doc_id, i, line, lower_ascii(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13))) AS key
           FROM (SELECT doc_id, unnest(range(1, len(ls) + 1)) AS i, unnest(ls) AS line
                 FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents))),
k AS (SELECT key, max(doc_id) AS keep FROM l WHERE length(key) >= 20 GROUP BY key HAVING count(DISTINCT doc_id) >= 3),
j AS (SELECT l.*, coalesce(l.doc_id < k.keep, FALSE) AS gone FROM l LEFT JOIN k ON l.key = k.key)
SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (WHERE gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM j GROUP BY doc_id
"""

OP2 = """
WITH d AS (SELECT doc_id, lower_ascii(coalesce(text, '')) AS t FROM documents)
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
FROM d WINDOW w AS (PARTITION BY t)
"""

OP5 = r"""
WITH u AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN regexp_replace(substr(url, strpos(url, '://') + 3), '[?#].*$', '', 's') ELSE '' END AS rest FROM pages),
h AS (SELECT page_id, lower_ascii(CASE WHEN strpos(rest, '/') > 0 THEN substr(rest, 1, strpos(rest, '/') - 1) ELSE rest END) AS host,
        CASE WHEN strpos(rest, '/') > 0 THEN substr(rest, strpos(rest, '/')) ELSE '' END AS path FROM u),
r AS (SELECT * FROM (VALUES ('allow', 'com', '/'), ('block', 'example.com', '/en/'), ('allow', 'www.example.com', '/en/'), ('block', 'net', '/es/'), ('block', 'net', '/fr/')) v(verdict, rh, rp)),
m AS (SELECT page_id, arg_max(rh || rp, length(rh || rp)) AS rule, arg_max(verdict, length(rh || rp)) AS verdict
      FROM h JOIN r ON (host = rh OR ends_with(host, '.' || rh)) AND starts_with(path, rp) GROUP BY page_id)
SELECT h.page_id, host, path, rule, coalesce(verdict, 'allow') AS verdict FROM h LEFT JOIN m USING (page_id)
"""


def _plain(text: str) -> str:
    """lower_ascii(x) written out."""
    out, at = [], 0
    while (start := text.find("lower_ascii(", at)) >= 0:
        depth, end = 1, start + len("lower_ascii(")
        while depth:
            depth += {"(": 1, ")": -1}.get(text[end], 0)
            end += 1
        inner = text[start + len("lower_ascii(") : end - 1]
        out += [text[at:start], f"translate({inner}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"]
        at = end
    return "".join(out) + text[at:]


ORACLES = {"op1_line_dedup": _plain(OP1), "op2_exact_dedup": _plain(OP2), "op5_url_filter": _plain(OP5), "op3_mixing": OP3}
