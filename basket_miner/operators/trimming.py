"""Database reduction: items and baskets that can hold no larger frequent set are left out.

The array form keeps one row a basket and shuffles nothing; the relational form is for hits that are
rows already, and serves as a check of the other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bucket_of, covered_sets, k_subsets, weak_trim_expr
from .candidates import checked


def weak_trim(hits: DataFrame, k: int) -> DataFrame:
    """(basket_id, items, hits): items that occur in k hits or more; hits is one row a basket."""
    items = F.array_sort(F.array_distinct(F.flatten("hits")))
    return hits.select("basket_id", "hits", items.alias("_all")).select("basket_id", weak_trim_expr("_all", "hits", k).alias("items"), "hits")


def weak_trim_rows(found: DataFrame, k: int) -> DataFrame:
    """(basket_id, items) from (basket_id, itemset) rows, by two aggregations."""
    n = found.select("basket_id", F.explode("itemset").alias("item")).groupBy("basket_id", "item").count()
    return n.filter(F.col("count") >= k).groupBy("basket_id").agg(F.array_sort(F.collect_list("item")).alias("items"))


def drop_small(baskets: DataFrame, k: int) -> DataFrame:
    """Baskets with more than k items."""
    return baskets.filter(F.size("items") > k)


def coverage_trim(trimmed: DataFrame, k: int) -> DataFrame:
    """Candidate test on weak-trimmed baskets: (basket_id, items, grown), grown being the covered (k+1)-sets."""
    grown = drop_small(trimmed, k).select("basket_id", covered_sets("hits", "items", k).alias("grown"))
    return grown.select("basket_id", F.array_sort(F.array_distinct(F.flatten("grown"))).alias("items"), "grown")


def live_hits(trimmed: DataFrame, live: DataFrame, n_items: int, m: int, k: int, kind: str = "positional") -> DataFrame:
    """Weak-trimmed baskets whose hits are the k-subsets in live buckets, for the bucket test."""
    subsets = trimmed.select("basket_id", F.explode(k_subsets("items", k)).alias("itemset")).withColumn("bucket", bucket_of("itemset", n_items, m, kind))
    alive = subsets.join(checked(live), "bucket", "left_semi").groupBy("basket_id").agg(F.array_sort(F.collect_list("itemset")).alias("hits"))
    return trimmed.select("basket_id", "items").join(alive, "basket_id")


def reduce_baskets(hits: DataFrame, k: int, coverage: bool = True, live: tuple[DataFrame, int, int] | None = None) -> DataFrame:
    """The next database (basket_id, items, grown) from gathered hits; live (table, n_items, m) asks for the bucket test."""
    trimmed = drop_small(weak_trim(hits, k), k)
    if not coverage:
        return trimmed.select("basket_id", "items", F.array().cast("array<array<int>>").alias("grown"))
    if live is not None:
        trimmed = live_hits(trimmed, *live, k)
    return drop_small(coverage_trim(trimmed, k), k)
