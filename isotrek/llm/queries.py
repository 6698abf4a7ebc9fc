"""The queries of the training-data operators: one digest for each, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.llm import decontaminate, licenses, packing, quality, sharding, simhash, substrings, token_counts, topk, warc


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from isotrek import _tokenizer_assets

    return token_counts.token_counts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("piece_bpe_32k.model"))


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"))


def op3_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op4_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from isotrek import _tokenizer_assets

    return packing.pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_pages(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op7_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substrings.repeated_passages(table(spark, sf_dir, "documents"))


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = quality.quality_scores(docs, quality.fit_quality(docs, table(spark, sf_dir, "labels")))
    return scored.select("doc_id", quality.held_out().alias("held_out"), F.col("quality_score").alias("score"), (F.col("quality_score") >= 0.5).cast("int").alias("predicted"))


def document_paths(docs: DataFrame) -> DataFrame:
    """The corpus has no paths, so it is laid out as source/thousand/hundred/id.txt; ids divisible by 100 or 1000 lie higher up, as licence files."""
    thousand, hundred = F.floor(F.col("doc_id") / 1000).cast("string"), F.floor(F.col("doc_id") / 100).cast("string")
    source, number = F.coalesce("source", F.lit("unknown")), F.lpad(F.col("doc_id").cast("string"), 12, "0")
    above = F.concat_ws("/", source, F.when(F.col("doc_id") % 1000 != 0, thousand), F.concat(F.lit("LICENSE-"), number))
    return docs.withColumn("path", F.when(F.col("doc_id") % 100 == 0, above).otherwise(F.concat_ws("/", source, thousand, hundred, F.concat(number, F.lit(".txt")))))


def op10_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = document_paths(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    matches = licenses.license_matches(docs)
    return licenses.with_inheritance(docs.select("doc_id", "path"), matches, licenses.is_license_file(F.col("path"))).select("doc_id", "path", "license", "license_from", "license_path", "similarity")


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_token_counts, op2_sharding, op3_simhash, op4_topk, op5_packing, op6_warc, op7_substrings, op8_decontaminate, op9_quality, op10_licenses, pipeline)}

ORACLES = {
    "op4_topk": """
        WITH v AS (
          SELECT vec_id, list_transform(embedding, lambda c: CAST(floor(256 * CAST(c AS DOUBLE)) AS BIGINT)) AS x
          FROM embeddings
          WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
            AND len(list_filter(embedding, lambda c: c IS NULL OR NOT isfinite(c))) = 0
        ), s AS (
          SELECT q.vec_id AS query_id, c.vec_id AS vec_id,
                 CAST(list_sum(list_transform(list_zip(q.x, c.x), lambda p: p[1] * p[2])) AS BIGINT) AS score
          FROM v q JOIN v c ON q.vec_id <> c.vec_id AND len(q.x) = len(c.x)
          WHERE q.vec_id % 50 = 0
        ), r AS (
          SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s
        )
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
    """,
    "op6_warc": """
        WITH p AS (
          SELECT page_id, encode(coalesce(html, '')) AS body, sha1(coalesce(html, '')) AS hex FROM pages
        ), f AS (
          SELECT *, min(page_id) OVER (PARTITION BY hex) AS first FROM p
        )
        SELECT page_id, CAST(octet_length(body) AS BIGINT) AS payload_bytes,
               array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
                 CAST((CAST('0x' || substr(hex, CAST((i // 4) * 5 + 1 AS BIGINT), 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS INTEGER)) & 31 AS BIGINT) + 1, 1)), '') AS payload_digest,
               CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type,
               CASE WHEN page_id = first THEN NULL ELSE first END AS refers_to
        FROM f
    """,
    "op7_substrings": r"""
        WITH d AS (
          SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
        ), s AS (
          SELECT doc_id, unnest(range(1, len(w) - 48)) AS i, w FROM d WHERE len(w) >= 50
        ), h AS (
          SELECT doc_id, i, md5(array_to_string(w[i:i + 49], ' ')) AS k FROM s
        ), m AS (
          SELECT doc_id, i, min(doc_id) OVER (PARTITION BY k) AS first FROM h
        ), g AS (
          SELECT DISTINCT doc_id, unnest(range(i, i + 50)) AS j FROM m WHERE first < doc_id
        ), r AS (
          SELECT doc_id, list(j) AS gone FROM g GROUP BY doc_id
        ), e AS (
          SELECT doc_id, unnest(w) AS x, generate_subscripts(w, 1) AS j FROM d WHERE doc_id IN (SELECT doc_id FROM r)
        ), k AS (
          SELECT e.doc_id, coalesce(string_agg(e.x, ' ' ORDER BY e.j) FILTER (WHERE g.j IS NULL), '') AS kept, count(g.j) AS n
          FROM e LEFT JOIN g ON e.doc_id = g.doc_id AND e.j = g.j GROUP BY e.doc_id
        )
        SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(k.n, 0) AS BIGINT) AS n_removed,
               sha256(coalesce(k.kept, array_to_string(d.w, ' '))) AS kept_sha256
        FROM d LEFT JOIN k ON d.doc_id = k.doc_id
    """,
}
