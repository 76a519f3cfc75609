"""A corpus pipeline: quality rules, exact dedup, near-duplicate removal, secret redaction, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; ``run`` writes each to the shared folder as Parquet and reads
it back as the next one's documents. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from forestbalance.llm import config_packing, exact_index, near_copies, quality_forest, secret_novelty
from forestbalance.llm.common import materialise, read_table, text_bytes
from forestbalance.llm.queries import tokenizer_path


def _rows_of(docs: DataFrame, mark: Column, kept: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose doc_id and mark are in ``kept`` (doc_id, mark); null ids match null ids. Of rows that repeat both,
    one stays, of the smallest text hash. One shuffle carries the rows, at every size; what is kept comes as ids and marks."""
    id_parts = lambda c: [F.coalesce(F.col(c), F.lit(0)).alias("__id"), F.col(c).isNull().alias("__none")]
    keys = kept.select(*id_parts("doc_id"), F.col("mark").alias("__mark")).distinct().hint("merge")
    named = docs.select("*", *id_parts("doc_id"), mark.alias("__mark"))
    found = named.join(keys, ["__id", "__none", "__mark"], "left_semi")
    copy = F.row_number().over(Window.partitionBy("__id", "__none", "__mark").orderBy(F.xxhash64("text")))
    return found.withColumn("__copy", copy).filter("__copy = 1").select(*docs.columns)


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and the forest keep."""
    found = quality_forest.judge_quality(docs, read_table(spark, sf_dir, "labels"), carry=tuple(docs.columns))
    return found.filter("kept").select(*docs.columns)


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id among equal texts; of rows that repeat an id and a text, one. Rows that repeat an id
    with another text are judged by their own text."""
    index = exact_index.DigestIndex(spark)
    found = index.ingest(docs)
    index.drop()
    kept = found.filter("kept").select("doc_id", F.unhex("text_sha256").alias("mark"))
    return _rows_of(docs, F.unhex(exact_index.digest(F.col("text"))), kept)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of the smallest id of each group connected by five-word Jaccard similarities of 0.8 and more; where rows of
    a group repeat that id, the one of the smallest text hash."""
    found = near_copies.near_copies(docs)
    kept = found.filter(F.col("doc_id").eqNullSafe(F.col("component_id"))).groupBy("component").agg(F.min(F.struct("doc_id", "mark")).alias("k"))
    kept = kept.select("k.doc_id", "k.mark")
    return _rows_of(docs, F.xxhash64(text_bytes("text")), kept)


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets replaced by a mark; n_chars follows a changed text."""
    found = secret_novelty.redact_secrets(docs.withColumn("__was", F.length("text")))
    changed = F.length("text") != F.col("__was")
    return found.withColumn("n_chars", F.when(changed, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in as few sequences of 2048 tokens as found."""
    return config_packing.pack_documents(docs, tokenizer_path("word_bpe_49k.json"))


STAGES = [
    ("quality_rules", quality_rules),
    ("exact_dedup", exact_dedup),
    ("near_dedup", near_dedup),
    ("secret_scan", secret_scan),
    ("best_fit_packing", best_fit_packing),
]

#: SQL has neither the forest nor the tokenizer; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
