"""The registered queries of this subpackage and their DuckDB SQL."""

from __future__ import annotations

from . import decontamination, exact_dedup, near_dedup, packing, quality, secrets, substring_dedup, token_store, toxicity, warc


def table(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_exact_dedup(spark, sf_dir):
    return exact_dedup.digest(table(spark, sf_dir, "documents"))


def op2_decontamination(spark, sf_dir):
    return decontamination.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_token_store(spark, sf_dir):
    return token_store.digest(table(spark, sf_dir, "documents"))


def op4_near_dedup(spark, sf_dir):
    return near_dedup.digest(table(spark, sf_dir, "documents"))


def op5_quality(spark, sf_dir):
    return quality.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_warc_roundtrip(spark, sf_dir):
    return warc.digest(table(spark, sf_dir, "pages"))


def op7_secret_scan(spark, sf_dir):
    return secrets.digest(table(spark, sf_dir, "documents"))


def op8_substring_dedup(spark, sf_dir):
    return substring_dedup.digest(table(spark, sf_dir, "documents"))


def op9_best_fit_packing(spark, sf_dir):
    return packing.digest(table(spark, sf_dir, "documents"))


def op10_toxicity(spark, sf_dir):
    return toxicity.digest(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {f.__name__: f for f in (op1_exact_dedup, op2_decontamination, op3_token_store, op4_near_dedup, op5_quality, op6_warc_roundtrip, op7_secret_scan, op8_substring_dedup, op9_best_fit_packing, op10_toxicity)}

_LOWERED = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

ORACLE_SQL = {
    "op1_exact_dedup": f"""
        WITH d AS (SELECT doc_id, {_LOWERED} AS t FROM documents)
        SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
               doc_id = max(doc_id) OVER w AS kept, sha256(t) AS text_sha256
        FROM d WINDOW w AS (PARTITION BY t)""",
    # base32 of a SHA-1: 8 groups of 5 hex digits, each 4 letters of 5 bits
    "op6_warc_roundtrip": """
        WITH p AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS h FROM pages),
        q AS (SELECT page_id, strlen(t) AS n, h, min(page_id) OVER (PARTITION BY t) AS f FROM p)
        SELECT page_id, n AS payload_bytes,
               array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
                   1 + (((('0x' || substr(h, CAST(i // 4 AS INTEGER) * 5 + 1, 5))::BIGINT) >> CAST(15 - 5 * (i % 4) AS BIGINT)) & 31)::INTEGER, 1)), '') AS payload_digest,
               CASE WHEN page_id = f THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN page_id <> f THEN f END AS refers_to
        FROM q""",
    # all pairs that share a shingle, and everything reachable over links: the plain way, for small tables
    "op4_near_dedup": rf"""
        WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOWERED}, '[^\x20\x09-\x0D]+') AS w FROM documents),
        s AS MATERIALIZED (SELECT doc_id, list_distinct(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' '))
            WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g FROM d),
        u AS MATERIALIZED (SELECT doc_id, unnest(g) AS x, len(g) AS n FROM s),
        e AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b FROM u a JOIN u b ON a.x = b.x AND a.doc_id <> b.doc_id
            GROUP BY 1, 2, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
        r AS (SELECT doc_id, doc_id AS c FROM s UNION SELECT e.b, r.c FROM r JOIN e ON e.a = r.doc_id WHERE r.c < e.b)
        SELECT s.doc_id, len(g) AS n_shingles, m.c AS component_id, s.doc_id = m.c AS kept
        FROM s JOIN (SELECT doc_id, min(c) AS c FROM r GROUP BY doc_id) m ON s.doc_id = m.doc_id""",
    # every window of 100 bytes; all but the first of equal ones cover their bytes
    "op8_substring_dedup": """
        WITH d AS MATERIALIZED (SELECT doc_id, encode(coalesce(text, '')) AS b, hex(b) AS t, strlen(coalesce(text, '')) AS n FROM documents),
        w AS MATERIALIZED (SELECT doc_id, unnest(range(0, n - 99)) AS p, unnest(list_transform(range(0, n - 99), lambda p: md5_number(b[p + 1:p + 100]))) AS h FROM d),
        k AS (SELECT doc_id, p, row_number() OVER (PARTITION BY h ORDER BY doc_id, p) AS nth FROM w WHERE h IN (SELECT h FROM w GROUP BY h HAVING count(*) > 1)),
        c AS (SELECT doc_id, p, CASE WHEN p <= lag(p) OVER (PARTITION BY doc_id ORDER BY p) + 100 THEN 0 ELSE 1 END AS fresh FROM k WHERE nth > 1),
        g AS (SELECT doc_id, p, sum(fresh) OVER (PARTITION BY doc_id ORDER BY p) AS span FROM c),
        x AS MATERIALIZED (SELECT doc_id, min(p) AS a, max(p) + 100 AS z FROM g GROUP BY doc_id, span),
        o AS (SELECT doc_id, z AS lo, lead(a) OVER (PARTITION BY doc_id ORDER BY a) AS hi FROM x UNION ALL SELECT doc_id, 0, min(a) FROM x GROUP BY doc_id),
        r AS (SELECT o.doc_id, string_agg(substr(t, 2 * lo + 1, 2 * (coalesce(hi, n) - lo)), '' ORDER BY lo) AS t FROM o JOIN d ON o.doc_id = d.doc_id GROUP BY o.doc_id),
        m AS (SELECT doc_id, sum(z - a) AS n_removed, count(*) AS n_spans FROM x GROUP BY doc_id)
        SELECT d.doc_id, n AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(r.t, d.t))) AS kept_sha256
        FROM d LEFT JOIN m ON d.doc_id = m.doc_id LEFT JOIN r ON d.doc_id = r.doc_id""",
}
