"""The registered queries of this subpackage."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import staged, word_count
from .operators import exact_dedup, fingerprints, language_id, mixing, near_dedup, packing, secrets, suffix_dedup, url_filter, warc

RULES = [
    url_filter.Rule("allow", "org", "/"),
    url_filter.Rule("block", "example.org", "/es/"),
    url_filter.Rule("block", "example.org", "/en/1"),
    url_filter.Rule("allow", "com", "/fr/"),
    url_filter.Rule("block", "com", "/de/"),
]
MIX = mixing.weights_in_turn((5.0, 2.0, 1.0), share=1.5, cap=2.0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path() -> str:
    from roomflow import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_warc_archives(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = warc.round_trip(spark, table(spark, sf_dir, "pages"))
    return out.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url")


def op2_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(table(spark, sf_dir, "documents"))


def op3_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return secrets.scan(docs, secrets.fit(docs))


def op4_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"), window=400)


def op5_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.compare_with_next(table(spark, sf_dir, "documents"))


def op6_hyperminhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"), words=4, percent=80)


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = staged(table(spark, sf_dir, "documents").select("doc_id", "source", word_count(F.col("text")).alias("n")), "sizes")
    out = mixing.mix(docs, F.array("source"), F.col("n"), MIX)
    return out.select("doc_id", "size", "source_size", "target", (F.col("size") * F.col("copies")).cast("long").alias("taken"), "copies")


def op9_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The list: canonical URLs of all pages that were reached with a tracking parameter."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    tracked = pages.where(F.col("url").rlike(r"[?&]utm_"))
    listed = tracked.select(url_filter.canonical(url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url"))).alias("canonical_url"))
    return url_filter.filter_urls(pages, RULES, listed).select("page_id", "host", "path", "rule", "verdict", "canonical_url")


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), tokenizer_path())


QUERIES = {f.__name__: f for f in (op1_warc_archives, op2_language_id, op3_secret_scan, op4_suffix_array_dedup, op5_fingerprints, op6_hyperminhash_dedup, op7_mix_sources, op8_best_fit_packing, op9_exact_dedup, op10_url_filter)}

ORACLES = {
    "op1_warc_archives": r"""
        WITH p AS (SELECT page_id, url, coalesce(html, '') AS body, octet_length(encode(coalesce(html, ''))) AS payload_bytes FROM pages),
        h AS (SELECT page_id, url, payload_bytes, sha1(body) AS hex FROM p),
        f AS (SELECT *, first_value(page_id) OVER (PARTITION BY hex ORDER BY page_id) AS first_id FROM h)
        SELECT page_id, payload_bytes, list_aggregate([substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + ((('0x' || substr(hex, 5 * (i // 4) + 1, 5))::BIGINT >> (15 - 5 * (i % 4))) & 31)::INT, 1) FOR i IN range(32)], 'string_agg', '') AS payload_digest,
          CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first_id THEN first_id END AS refers_to, url FROM f""",
    "op4_suffix_array_dedup": r"""
        WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, ''))) AS n_bytes, row_number() OVER () AS r FROM documents),
        w AS (SELECT r, unnest(range(n_bytes - 399)) AS p, md5_number(substr(h, 2 * unnest(range(n_bytes - 399)) + 1, 800)) AS m FROM d WHERE n_bytes >= 400),
        rep AS (SELECT m FROM w GROUP BY m HAVING count(*) > 1),
        hit AS (SELECT r, p, lag(p) OVER (PARTITION BY r ORDER BY p) AS q FROM w SEMI JOIN rep USING (m)),
        runs AS (SELECT r, p, sum(CASE WHEN q IS NULL OR p > q + 400 THEN 1 ELSE 0 END) OVER (PARTITION BY r ORDER BY p) AS k FROM hit),
        span AS (SELECT r, k, min(p) AS s, max(p) + 400 AS e FROM runs GROUP BY r, k),
        cut AS (SELECT r, s, e, coalesce(lag(e) OVER (PARTITION BY r ORDER BY s), 0) AS a FROM span),
        per AS (SELECT r, sum(e - s)::BIGINT AS n_removed, count(*) AS n_spans, max(e) AS z, string_agg(substr(h, 2 * a + 1, 2 * (s - a)), '' ORDER BY s) AS head FROM cut JOIN d USING (r) GROUP BY r)
        SELECT doc_id, n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(coalesce(head, '') || substr(h, 2 * coalesce(z, 0) + 1))) AS kept_sha256 FROM d LEFT JOIN per USING (r)""",
    "op6_hyperminhash_dedup": r"""
        WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
        sets AS (SELECT doc_id, CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 4 THEN [md5_number(array_to_string(ws, ' '))] ELSE list_distinct([md5_number(array_to_string(ws[i:i + 3], ' ')) FOR i IN range(1, len(ws) - 2)]) END AS sh FROM w),
        size AS (SELECT doc_id, len(sh)::BIGINT AS n FROM sets),
        item AS MATERIALIZED (SELECT doc_id, unnest(sh) AS x FROM sets),
        pair AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS both_ FROM item a JOIN item b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
        link AS MATERIALIZED (SELECT a, b FROM pair JOIN size s ON s.doc_id = a JOIN size t ON t.doc_id = b WHERE 100 * both_ >= 80 * (s.n + t.n - both_)),
        edge AS MATERIALIZED (SELECT a, b FROM link UNION SELECT b, a FROM link),
        reach AS (SELECT DISTINCT a AS doc_id, a AS other FROM edge UNION SELECT r.doc_id, e.b FROM reach r JOIN edge e ON e.a = r.other),
        low AS (SELECT doc_id, min(other) AS component_id FROM reach GROUP BY doc_id)
        SELECT doc_id, n AS n_shingles, coalesce(component_id, doc_id) AS component_id, coalesce(component_id, doc_id) = doc_id AS kept FROM size LEFT JOIN low USING (doc_id)""",
    "op9_exact_dedup": r"""
        WITH n AS (SELECT doc_id, length(coalesce(text, '')) AS len,
                          sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS text_sha256 FROM documents),
             b AS (SELECT *, first_value(doc_id) OVER (PARTITION BY text_sha256 ORDER BY len DESC, doc_id) AS keep_id,
                          count(*) OVER (PARTITION BY text_sha256) AS group_size FROM n)
        SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM b""",
    "op10_url_filter": r"""
        WITH p AS (SELECT page_id, url,
                 translate(regexp_extract(coalesce(url, ''), '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                 regexp_extract(coalesce(url, ''), '^(?s:.*?)://[^/?#]*([^?#]*)', 1) AS path FROM pages),
             c AS (SELECT *, regexp_replace(host || path, '/+$', '') AS canonical_url FROM p),
             rules(verdict, h, s) AS (VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'),
                                             ('allow', 'com', '/fr/'), ('block', 'com', '/de/')),
             fits AS (SELECT page_id, arg_max(h || s, length(h || s)) AS rule, arg_max(verdict, length(h || s)) AS verdict
                      FROM c JOIN rules ON (host = h OR host LIKE '%.' || h) AND starts_with(path, s) GROUP BY page_id),
             listed AS (SELECT DISTINCT canonical_url FROM c WHERE regexp_matches(url, '[?&]utm_'))
        SELECT c.page_id, host, path, rule,
               coalesce(f.verdict, CASE WHEN canonical_url <> '' AND canonical_url IN (SELECT canonical_url FROM listed) THEN 'block' ELSE 'allow' END) AS verdict,
               canonical_url
        FROM c LEFT JOIN fits f USING (page_id)""",
}
