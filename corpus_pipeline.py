"""From raw documents to packed sequences: each stage works on all that the one before it kept."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isotrek.llm import decontaminate, packing, quality, simhash, substrings
from isotrek.llm.tables import scratch, written

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 9: documents whose score is below a half go."""
    model = quality.fit_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.quality_scores(docs.select(COLUMNS), model).where("quality_score >= 0.5").select(COLUMNS)


def near_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: of each group of texts with similar shingles of five words (0.8 or more) one row stays.

    It is the row of the smallest id, of several texts under that id the one with the
    smallest digest, and one of equal (id, text) rows. Rows without an id come last, so
    that one of them stays only where the group has no id. An id that repeats with unlike texts
    keeps each that is first in its group; a null text is as an empty one.
    """
    with scratch():
        rows = written(simhash.similar_rows(docs, width=5, similarity=0.8), "rows", keep=True)
    first = F.col("id").eqNullSafe(F.col("first_id")) & (F.col("digest") == F.col("first_digest"))
    gone = rows.where(~first).select("id", "digest").distinct()
    again = written(rows.where(first).groupBy("id", "digest").count().where("count > 1").select("id", "digest"), "again")
    marked = docs.select(*COLUMNS, simhash.text_digest(F.col("text")).alias("digest"))

    def joined(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
        return left.join(right, left.doc_id.eqNullSafe(right.id) & (left.digest == right.digest), how)

    out = joined(marked, written(gone, "gone"), "left_anti")
    if not again.isEmpty():
        one = joined(marked, again, "left_semi").groupBy("doc_id", "digest").agg(F.min(F.struct(*COLUMNS[1:])).alias("row"))
        out = joined(out, again, "left_anti").select(COLUMNS).unionByName(one.select("doc_id", "row.*"))
    return out.select(COLUMNS)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7: passages of 50 words that an earlier document has are cut out; a document that loses every word goes.

    Texts without such a passage stay as they are; of others the kept words are joined by single spaces.
    """
    with scratch():
        found = substrings.repeated_passages(docs, with_text=True).where("n_removed > 0").select("doc_id", "words_sha256", "kept_text")
        cut = written(found.dropDuplicates(["doc_id", "words_sha256"]), "cut", keep=True)
    joined = F.trim(F.regexp_replace(F.coalesce("text", F.lit("")), r"[\x20\x09-\x0D]+", " "))
    out = docs.select(COLUMNS).withColumn("words_sha256", F.sha2(F.encode(joined, "UTF-8"), 256)).join(cut, ["doc_id", "words_sha256"], "left")
    out = out.where(F.coalesce(F.col("kept_text") != "", F.lit(True)))
    kept = F.coalesce("kept_text", "text")
    return out.withColumns({"text": kept, "n_chars": F.when(F.col("kept_text").isNull(), F.col("n_chars")).otherwise(F.length(kept).cast("long"))}).select(COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 8: documents that overlap with a benchmark item go."""
    return decontaminate.clean_documents(docs.select(COLUMNS), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: pieces of at most 1024 tokens and the sequence that each lies in."""
    from isotrek import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_classifier", quality_stage),
    ("simhash_near_dedup", near_dedup_stage),
    ("substring_dedup", substring_stage),
    ("benchmark_decontamination", decontamination_stage),
    ("packing", packing_stage),
]

#: Attention, SimHash and tokenizers have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        with scratch():
            docs = written(stage(spark, docs, sf_dir), name, keep=True)
    return docs
