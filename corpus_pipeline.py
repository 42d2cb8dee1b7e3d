"""Corpus pipeline: quality rules, line dedup, n-gram Jaccard join, benchmark decontamination, packing.

STAGES lists (name, function); each function takes (spark, docs, sf_dir) and returns a DataFrame. run()
applies them to the documents table, each result written to the shared folder and read again. All but
the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from basket_miner.llm import decontaminate, jaccard_join, line_dedup, packing, quality_rules
from basket_miner.llm.common import release, small_or_not, stored, stored_paths


def with_text(docs: DataFrame, changed: DataFrame) -> DataFrame:
    """changed, with the columns of docs and n_chars (where there is one) counted anew."""
    return changed.select(*(F.char_length(F.coalesce("text", F.lit(""))).cast(docs.schema["n_chars"].dataType).alias(c) if c == "n_chars" else f"`{c}`" for c in docs.columns))


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Failing lines go from every text, and documents that the rules reject go altogether.

    A null or empty text has no words and is rejected; rows that repeat are judged alike; no rows give no rows.
    """
    judged = quality_rules.quality_rules(docs).filter("kept")
    return with_text(docs, judged.withColumn("text", F.col("cleaned_text")))


def drop_common_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that ten documents or more share go from all of them.

    A null text stays null; a text that loses every line stays as an empty text; rows with one id are one document in the count.
    """
    return with_text(docs, line_dedup.line_dedup(docs))


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near copies the document with the smallest id stays, once; a text without words stays as it is."""
    placed = stored(jaccard_join.near_components(docs.select("doc_id", "text")), "near-copies")
    gone = placed.filter("component_id < doc_id").select("doc_id").distinct()
    return docs.join(small_or_not(gone), "doc_id", "left_anti").select(*docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap an item of the benchmark go.

    Null and empty texts overlap nothing and stay; an empty benchmark takes nothing away.
    """
    found = decontaminate.marked(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return found.filter("n_items = 0").select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all sequences; a null or empty text is a piece of the end id alone, a row that repeats is packed again."""
    return packing.pack(docs, capacity=1024).drop("ids")


STAGES = [
    ("quality rules", keep_quality),
    ("line dedup", drop_common_lines),
    ("n-gram Jaccard join", keep_one_of_near_copies),
    ("benchmark decontamination", drop_contaminated),
    ("packing", pack_sequences),
]

#: Packing depends on a tokenizer, which SQL has not; tests hold run() against a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    before = set(stored_paths(spark))
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        release(spark, before | {docs.stored_path})  # what the stage wrote on its way, and the stage before
    return STAGES[-1][1](spark, docs, sf_dir)
