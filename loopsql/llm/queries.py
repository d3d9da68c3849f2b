"""The registered queries of the corpus operators, with SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import language, media, mixing, packing, quality, secret_scan, simhash, token_store, url_rules, vector_topk
from .common import load


def op1_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_store.stored_tokens(load(spark, sf_dir, "documents"))


def op2_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_rules.judge_urls(load(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(load(spark, sf_dir, "documents"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(load(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op5_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return media.stored_features(load(spark, sf_dir, "documents"))


def op6_vector_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vector_topk.top_k(load(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3
    scored = quality.classify(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"), fold != 1)
    return scored.select("doc_id", (fold == 1).alias("held_out"), "score", "predicted")


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages of all documents (their source is the host) and of all pages."""
    docs, pages, s = load(spark, sf_dir, "documents"), load(spark, sf_dir, "pages"), language.Settings()
    model = language.fit(docs, s)
    of_docs = language.identify(docs, model, F.col("text"), F.col("source"), keep=["doc_id"], settings=s)
    of_pages = language.identify(
        pages, model, language.page_text(F.col("html")), language.host_of(F.col("url")), language.markup_language(F.col("html")), keep=["page_id"], settings=s
    )
    return of_docs.unionByName(of_pages, allowMissingColumns=True).select("doc_id", "page_id", "detected", "confidence", "accepted")


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = F.col("secret_spans")
    base = F.filter(spans, lambda s: s["kind"] < 3)
    many = lambda k: F.size(F.filter(spans, lambda s: s["kind"] == k)).cast("long")
    return secret_scan.scan(load(spark, sf_dir, "documents").select("doc_id", "text")).select(
        "doc_id", many(0).alias("n_assign"), many(1).alias("n_access"), many(2).alias("n_hex"),
        F.sha2(secret_scan.joined(base), 256).alias("base_sha256"), secret_scan.joined(spans).alias("spans"),
    )


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(load(spark, sf_dir, "documents")).withColumn("rate", F.round("rate", 6))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    f.__name__: f
    for f in (
        op1_token_store, op2_url_rules, op3_packing, op4_simhash, op5_media, op6_vector_topk, op7_quality, op8_language, op9_secret_scan, op10_mixing, pipeline,
    )
}

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_SPAM = "|".join(r.pattern.replace("\\-", "-") for r in url_rules.SPAM_RULES)
ORACLES = {
    "op2_url_rules": rf"""
        WITH cut AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) END AS rest FROM pages),
        split AS (SELECT page_id, coalesce(translate(regexp_extract(rest, '^([^/?#]*)', 1), '{_UPPER}', '{_LOWER}'), '') AS host,
                         coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') AS path FROM cut),
        ruled AS (SELECT *, CASE
            WHEN (host = 'www.example.com' OR host LIKE '%.www.example.com') AND path LIKE '/en/%' THEN 'www.example.com/en/'
            WHEN (host = 'example.com' OR host LIKE '%.example.com') AND path LIKE '/en/%' THEN 'example.com/en/'
            WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/es/%' THEN 'net/es/'
            WHEN (host = 'net' OR host LIKE '%.net') AND path LIKE '/fr/%' THEN 'net/fr/'
            WHEN (host = 'com' OR host LIKE '%.com') AND path LIKE '/%' THEN 'com/' END AS rule FROM split)
        SELECT page_id, host, path, rule, CASE WHEN rule IN ('com/', 'www.example.com/en/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block'
            WHEN regexp_matches(host || path, '{_SPAM}') THEN 'block' ELSE 'allow' END AS verdict FROM ruled""",
    "op6_vector_topk": """
        WITH v AS (SELECT vec_id, [floor(256 * x::DOUBLE) FOR x IN embedding] AS w FROM embeddings
                   WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len([x FOR x IN embedding IF x IS NULL OR NOT isfinite(x)]) = 0),
        s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.w, c.w)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
        r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5""",
    "op10_mixing": """
        WITH n AS (SELECT source, count(*) AS n FROM documents GROUP BY source),
        t AS (SELECT sum(pow(n, 0.7)) AS w, sum(n) AS n FROM n),
        r AS (SELECT n.source, pow(n.n, 0.7) * (t.n / t.w) / n.n AS rate FROM n, t),
        u AS (SELECT d.*, r.rate, (('0x' || substr(md5(concat_ws('|', '17', d.doc_id::VARCHAR, '1')), 1, 13))::UBIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u
              FROM documents d JOIN r ON d.source IS NOT DISTINCT FROM r.source),
        c AS (SELECT *, (SELECT count(*) FROM range(0, 60) k(k) WHERE u > list_sum([exp(i * ln(rate) - rate - lgamma(i + 1)) FOR i IN range(0, k.k + 1)]))::INT AS copies FROM u)
        SELECT doc_id, text, lang, source, n_chars, round(rate, 6) AS rate, copies, copy::INT AS copy,
               md5(concat_ws('|', 'order-17', doc_id::VARCHAR, copy::VARCHAR)) AS shuffle_key
        FROM (SELECT *, unnest(range(1, copies + 1)) AS copy FROM c WHERE copies > 0)""",
}
