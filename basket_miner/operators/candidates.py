"""Candidate generation: prefix joins, the bucket filter, the subset check."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bucket_of, k_subsets, pair_bucket

#: A side of at most this many rows is broadcast; a count checks it, a shuffle join is the other way.
BROADCAST_ROWS = 1_000_000


def checked(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if it has at most so many rows."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def frequent_items(baskets: DataFrame, s: int) -> DataFrame:
    """(itemset, support) of single items."""
    return baskets.select(F.explode("items").alias("x")).groupBy("x").agg(F.count("*").alias("support")).filter(F.col("support") >= s).select(F.array("x").alias("itemset"), "support")


def join_candidates(previous: DataFrame, k: int) -> DataFrame:
    """(itemset) of all unions of two frequent (k-1)-sets with k-2 first items in common; for k = 2 all pairs."""
    a = previous.select((F.slice("itemset", 1, k - 2) if k > 2 else F.lit(0)).alias("prefix"), F.element_at("itemset", -1).alias("x"), F.col("itemset").alias("left"))
    b = a.select("prefix", F.col("x").alias("y"))
    if k == 2:  # every pair is wanted: a theta join, over one checked side
        return a.join(checked(b.drop("prefix")), F.col("x") < F.col("y")).select(F.array("x", "y").alias("itemset"))
    return a.join(b, "prefix").filter("x < y").select(F.concat("left", F.array("y")).alias("itemset"))


def bucket_filter(candidates: DataFrame, live: DataFrame, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """Candidates whose bucket is live."""
    size = candidates.withColumn("bucket", bucket_of("itemset", n_items, m, kind))
    return size.join(checked(live), "bucket", "left_semi").select("itemset")


def bucket_candidates(previous: DataFrame, live: DataFrame, k: int, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """The join with the filter folded in; rows outside live buckets are never stored."""
    return bucket_filter(join_candidates(previous, k), live, n_items, m, kind)


def subset_prune(candidates: DataFrame, previous: DataFrame, k: int) -> DataFrame:
    """Candidates all of whose (k-1)-subsets are frequent; the two that were joined need no check."""
    if k <= 2:
        return candidates
    others = F.transform(F.sequence(F.lit(1), F.lit(k - 2)), lambda i: F.filter("itemset", lambda y, j: j != i - 1))
    long = candidates.select("itemset", F.explode(others).alias("sub"))
    known = long.join(checked(previous.select(F.col("itemset").alias("sub"))), "sub", "left_semi")
    return known.groupBy("itemset").count().filter(F.col("count") == k - 2).select("itemset")


def generate(previous: DataFrame, k: int, live: DataFrame | None = None, n_items: int = 0, m: int = 0, prune: bool = True, kind: str = "positional") -> DataFrame:
    """Candidates with any mix of the bucket filter (live given) and the subset check."""
    c = join_candidates(previous, k) if live is None else bucket_candidates(previous, live, k, n_items, m, kind)
    return subset_prune(c, previous, k) if prune else c


def observed_pairs(baskets: DataFrame, frequent: DataFrame, live: DataFrame, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """Pair candidates without a theta join: pairs that occur, in live buckets, of frequent items."""
    f = checked(frequent.select(F.col("itemset")[0].alias("item")))
    kept = baskets.select("basket_id", F.explode("items").alias("item")).join(f, "item", "left_semi").groupBy("basket_id").agg(F.array_sort(F.collect_list("item")).alias("items"))
    seen = kept.select(F.explode(k_subsets("items", 2)).alias("itemset")).distinct()
    return seen.withColumn("bucket", pair_bucket(F.col("itemset")[0], F.col("itemset")[1], n_items, m, kind)).join(checked(live), "bucket", "left_semi").select("itemset")
