"""Basket records in files: <id, number of items, items>, as columns or as text lines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "basket_id long, n_items int, items array<int>"
FORMATS = ("parquet", "json", "orc", "text", "csv")


def read_baskets(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Baskets of a path; text and csv hold one record a line: id, count and items, cut by blanks or commas."""
    if fmt in ("text", "csv"):
        fields = F.split(F.trim("value"), "[ ,]+")
        return spark.read.text(path).filter(F.trim("value") != "").select(
            fields[0].cast("long").alias("basket_id"), fields[1].cast("int").alias("n_items"), F.array_sort(F.array_distinct(F.filter(F.slice(fields, 3, F.greatest(F.size(fields), F.lit(1))), lambda x: x != "").cast("array<int>"))).alias("items")
        )
    return spark.read.schema(SCHEMA).format(fmt).load(path)


def write_baskets(baskets: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Write (basket_id, items) in the record form."""
    record = baskets.select(F.col("basket_id").cast("long").alias("basket_id"), F.size("items").alias("n_items"), F.col("items").cast("array<int>").alias("items"))
    if fmt in ("text", "csv"):
        record.select(F.concat_ws(" " if fmt == "text" else ",", "basket_id", "n_items", F.array_join(F.col("items").cast("array<string>"), " " if fmt == "text" else ",")).alias("value")).write.text(path)
    else:
        record.write.format(fmt).save(path)


def write_levels(levels: DataFrame, path: str) -> None:
    """Write levels by k."""
    levels.write.partitionBy("k").parquet(path)
