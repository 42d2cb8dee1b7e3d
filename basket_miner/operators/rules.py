"""Association rules and summaries of frequent sets. Input: levels (k, itemset array<int>, support)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.columns import drop_one, k_subsets
from .candidates import checked


def association_rules(levels: DataFrame, n_baskets: int, min_confidence: str = "0", consequent_size: int | None = None) -> DataFrame:
    """(antecedent, consequent, n_both, n_ante, n_cons, confidence, lift, leverage) with confidence at least min_confidence.

    Both sides are disjoint, not empty, and together frequent. Every side of a frequent set is frequent
    itself, so supports are found by equi joins on levels. Consequents have any size, or that given.
    """
    largest = levels.agg(F.max("k").alias("k")).first()["k"] or 0
    sizes = range(1, max(2, largest)) if consequent_size is None else [consequent_size]
    subsets = F.flatten(F.array(*(F.when(F.col("k") > j, k_subsets("itemset", j)).otherwise(F.array().cast("array<array<int>>")) for j in sizes)))
    parts = levels.filter("k > 1").select(F.col("support").alias("n_both"), "itemset", F.explode(subsets).alias("consequent")).withColumn("antecedent", F.array_except("itemset", "consequent"))
    side = lambda name, n: levels.select(F.col("itemset").alias(name), F.col("support").alias(n))
    both = parts.join(checked(side("antecedent", "n_ante")), "antecedent").join(checked(side("consequent", "n_cons")), "consequent")
    n = F.lit(n_baskets).cast("double")
    return both.filter(F.col("n_both") >= F.lit(min_confidence).cast("decimal(20,9)") * F.col("n_ante")).select(
        "antecedent", "consequent", "n_both", "n_ante", "n_cons", (F.col("n_both") / F.col("n_ante")).cast("decimal(9,6)").alias("confidence"),
        (F.col("n_both") * n / (F.col("n_ante").cast("double") * F.col("n_cons"))).alias("lift"), (F.col("n_both") / n - F.col("n_ante") / n * F.col("n_cons") / n).alias("leverage"),
    )


def top_rules(rules: DataFrame, n: int = 1) -> DataFrame:
    """The n rules of each antecedent with the highest confidence; ties by consequent."""
    order = Window.partitionBy("antecedent").orderBy(F.desc(F.col("n_both") / F.col("n_ante")), "consequent")
    return rules.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= n)


def maximal(levels: DataFrame) -> DataFrame:
    """Sets without a frequent superset: those that are no drop-one of a set one larger."""
    below = levels.filter("k > 1").select(F.explode(drop_one("itemset")).alias("itemset")).distinct()
    return levels.join(below, "itemset", "left_anti").select("k", "itemset", "support")


def closed(levels: DataFrame) -> DataFrame:
    """Sets without a superset of equal support."""
    below = levels.filter("k > 1").select(F.explode(drop_one("itemset")).alias("itemset"), "support").distinct()
    return levels.join(below, ["itemset", "support"], "left_anti").select("k", "itemset", "support")


def recommend(baskets: DataFrame, rules: DataFrame) -> DataFrame:
    """(basket_id, item, confidence): consequents of single items of rules whose antecedent a basket holds and whose item it lacks; the best rule an item."""
    used = rules.filter(F.size("consequent") == 1).select(F.col("antecedent"), F.col("consequent")[0].alias("item"), "confidence", F.element_at("antecedent", 1).alias("first"))
    met = baskets.select("basket_id", "items", F.explode("items").alias("first")).join(checked(used), "first")
    new = met.filter((F.size(F.array_except("antecedent", "items")) == 0) & ~F.array_contains("items", F.col("item")))
    return new.groupBy("basket_id", "item").agg(F.max("confidence").alias("confidence"))


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Sets that only one of two results has, or with other supports; empty if they agree."""
    left, right = a.select("k", "itemset", F.col("support").alias("support_a")), b.select("k", "itemset", F.col("support").alias("support_b"))
    return left.join(right, ["k", "itemset"], "full").filter(~F.col("support_a").eqNullSafe(F.col("support_b")))
