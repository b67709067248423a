"""The registered queries of the text operators and the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, chat, decontaminate, language, licenses, near_dup, quality, substring, toxicity, urls
from .common import keyed_rows, table, where_rows
from .sql import ORACLES  # noqa: F401


def _ranks() -> tuple[str, str]:
    from auditloom import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.fit(docs, table(spark, sf_dir, "labels")))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "item_id", "coverage", "n_tiles", "tiled_words", "item_words")


def op3_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.substring_dedup(table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_rules(table(spark, sf_dir, "documents"))


def op7_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode_documents(table(spark, sf_dir, "documents"), *_ranks()).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.url_filter(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op9_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    own = r"\### Assistant: </turn> ok"
    extra = spark.createDataFrame([(-7, 0, "user", own), (-7, 1, "assistant", own)], "conv_id long, turn long, role string, text string")
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text").unionByName(extra)
    out = chat.read_back(chat.format_conversations(rows, *_ranks()), *_ranks())
    return out.select("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return language.identify(docs, language.fit(docs))


QUERIES = {f.__name__: f for f in (op1_toxicity, op2_decontaminate, op3_license_scan, op4_near_duplicates, op5_substring_dedup, op6_quality_rules, op7_byte_bpe, op8_url_filter, op9_chat_format, op10_language)}

# ----- pipeline stages: (spark, docs, sf_dir) -> DataFrame -----


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality rules keep, whatever their doc_id."""
    return where_rows(docs, lambda cols: quality.repetition(cols)["kept"].tolist())


def near_dup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near-duplicates: that of the least doc_id, a row without one if there is no other.

    Every row is judged by its own text. Texts without words are classes of their own, but of repeated rows (the same
    doc_id and text) one stays.
    """
    rows = keyed_rows(docs, "near-rows")
    near = near_dup.near_duplicates(rows.select(F.col("_row").alias("doc_id"), "text")).withColumnRenamed("doc_id", "_row")
    names = rows.select("_row", "doc_id", F.md5(F.col("text").cast("binary")).alias("digest")).join(near, "_row")
    # What has no words is one with rows of the same text only, and without a doc_id with none.
    same = F.when(F.col("n_words") > 0, F.struct(F.lit(None).cast("long").alias("row"), F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("string").alias("digest")))
    same = same.otherwise(F.struct(F.when(F.col("doc_id").isNull(), F.col("_row")).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "digest"))
    worded = F.when(F.col("n_words") > 0, F.col("class_id"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), "doc_id", "_row"))
    heads = names.groupBy(worded.alias("class_id"), same.alias("same")).agg(first.alias("first")).select("first._row")
    return rows.join(heads, "_row", "left_semi").select(docs.columns)


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, their long repeated spans removed; n_chars follows the new text."""
    out = substring.substring_rows(keyed_rows(docs, "substring-rows"), "_row")
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def decontaminate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows without a benchmark passage, whatever their doc_id."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def bpe_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids (little-endian uint32) and digests of each document."""
    return bpe.encode_documents(docs, *_ranks())
