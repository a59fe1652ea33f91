"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import class_lm, exact_dedup, language_id, near_dedup, packing, piece_nbest, quality, secret_scan, url_filter, vector_search
from .common import table, text_or_empty


def _bucket(mod: int):
    """crc32 of an id's decimal digits, mod `mod`."""
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % mod


def op1_prefix_forest_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    # These vectors lie evenly on a sphere: a recall over 0.9 takes this share of them at every size.
    return vector_search.nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0, share=0.75)


def op2_class_ngram_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    out = class_lm.score_texts(docs, _bucket(7) != 2)
    return out.select("doc_id", (F.coalesce(_bucket(7), F.lit(2)) == 2).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"))


def op4_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"), percent=85)


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secret_scan.scan_secrets(table(spark, sf_dir, "documents")).drop("found")


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"), carry={"text_sha256": F.sha2(text_or_empty("text"), 256)})


def op7_sentencepiece_nbest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piece_nbest.segment_documents(table(spark, sf_dir, "documents"))


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge_urls(table(spark, sf_dir, "pages")).drop("class_id")


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = language_id.identify(docs, language_id.learn(docs, may_learn=_bucket(3) != 1))
    return found.select("doc_id", (F.coalesce(_bucket(3), F.lit(-1)) == 1).alias("held_out"), "lang_pred", "score")


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.learn(docs, table(spark, sf_dir, "labels"), may_learn=_bucket(5) != 0)
    score = F.col("score")
    return quality.score_quality(docs, model).select("doc_id", (F.coalesce(_bucket(5), F.lit(-1)) == 0).alias("held_out"), "score", (score >= 0.3).cast("int").alias("predicted"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_prefix_forest_ann, op2_class_ngram_lm, op3_best_fit_packing, op4_minhash_near_dedup, op5_secret_scan, op6_exact_dedup, op7_sentencepiece_nbest, op8_url_filter, op9_language_id, op10_quality_classifier, pipeline)
}

ORACLE_SQL: dict[str, str] = {
    "op6_exact_dedup": """
        SELECT doc_id, max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
               count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
               doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
               sha256(coalesce(text, '')) AS text_sha256
        FROM documents""",
    # No page of the tables names an alias, so every class is one page and the method allows what no rule fits.
    "op8_url_filter": """
        WITH place AS (
          SELECT page_id,
                 translate(coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                 coalesce(regexp_extract(url, '(?s)^.*?://([^/?#]*)([^?#]*)', 2), '') AS path
          FROM pages),
        rules(verdict, rule, rhost, rpath) AS (VALUES
          ('block', 'com/en/', 'com', '/en/'), ('allow', 'example.com/en/7', 'example.com', '/en/7'), ('allow', 'net/de/', 'net', '/de/'),
          ('block', 'example.net/de/8', 'example.net', '/de/8'), ('block', 'org/es/', 'org', '/es/'))
        SELECT page_id, host, path, arg_max(rule, length(rule)) AS rule, coalesce(arg_max(verdict, length(rule)), 'allow') AS verdict
        FROM place LEFT JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath)
        GROUP BY page_id, host, path""",
}
