"""Functions for SQL: subset streams, buckets, containment, supports."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..shipping import ship


class SubsetStream:
    """Table function: the k-subsets of a sorted array, a row each; for wide baskets and k above 4."""

    def eval(self, items, k: int):
        for c in combinations(sorted(set(items or [])), k):
            yield (list(c),)


def bucket_value(itemset, n_items: int, m: int):
    """The positional bucket of an itemset."""
    if itemset is None or n_items is None or m is None:
        return None
    b = 0
    for x in itemset:
        b = (b * n_items + x) % m
    return b


def register(spark: SparkSession) -> None:
    """subset_stream(items, k), bucket_of(itemset, n_items, m), contains_all(items, itemset), drop_one(itemset), support_of(held)."""
    ship(spark)
    spark.udtf.register("subset_stream", F.udtf(SubsetStream, returnType="itemset array<int>"))
    spark.udf.register("bucket_value", bucket_value, "long")
    # the others are SQL functions: expressions that the optimizer sees
    spark.sql("create or replace temporary function bucket_of(itemset array<int>, n_items bigint, m bigint) returns bigint return aggregate(itemset, 0L, (acc, x) -> pmod(acc * n_items + x, m))")
    spark.sql("create or replace temporary function contains_all(items array<int>, itemset array<int>) returns boolean return size(array_except(itemset, items)) = 0")
    spark.sql("create or replace temporary function drop_one(itemset array<int>) returns array<array<int>> return transform(itemset, (x, i) -> filter(itemset, (y, j) -> i != j))")

    def support_of(held: pd.Series) -> int:
        return int(held.sum())

    spark.udf.register("support_of", F.pandas_udf(support_of, "long"))
