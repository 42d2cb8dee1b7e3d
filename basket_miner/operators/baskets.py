"""Basket construction: grouping, record form, item ranks, decoding, horizons, text as baskets."""

from __future__ import annotations

from decimal import ROUND_CEILING, Decimal

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import materialize

#: Beyond so many distinct items the dictionary is joined by shuffle, not broadcast.
BROADCAST_ITEMS = 1_000_000


def pairs(df: DataFrame, key: Column | str, item: Column | str) -> DataFrame:
    """Long form: distinct (basket_id, item); rows without key or item are left out."""
    key, item = (F.col(c) if isinstance(c, str) else c for c in (key, item))
    return df.select(key.alias("basket_id"), item.alias("item")).filter("basket_id is not null and item is not null").distinct()


def make_baskets(df: DataFrame, key: Column | str, item: Column | str) -> DataFrame:
    """(basket_id, items): the sorted set of each key's items."""
    key, item = (F.col(c) if isinstance(c, str) else c for c in (key, item))
    return df.select(key.alias("basket_id"), item.alias("item")).filter("basket_id is not null and item is not null").groupBy("basket_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def with_item_count(baskets: DataFrame) -> DataFrame:
    return baskets.withColumn("n_items", F.size("items"))


def to_pairs(baskets: DataFrame) -> DataFrame:
    return baskets.select("basket_id", F.explode("items").alias("item"))


def absolute_support(fraction: Decimal | str, n: int) -> int:
    """ceil(fraction * n) in exact decimals, 1 at least."""
    return max(1, int((Decimal(str(fraction)) * n).to_integral_value(ROUND_CEILING)))


def item_dictionary(long: DataFrame) -> DataFrame:
    """(item_rank, item, support) of long form; ranks from 0 in the order of items.

    The distinct items are sorted by range, and a partition's first rank is the sum of the counts of
    the partitions before it, so no task sees them all.
    """
    counted = long.groupBy("item").agg(F.count("*").alias("support")).repartitionByRange("item").sortWithinPartitions("item")
    at = F.monotonically_increasing_id()
    placed = materialize(counted.withColumn("part", F.shiftright(at, 33)).withColumn("place", at.bitwiseAND(F.lit((1 << 33) - 1))))
    sizes = placed.groupBy("part").agg(F.count("*").alias("n"))  # one row a partition
    before = sizes.select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    return placed.join(F.broadcast(before), "part").select((F.col("before") + F.col("place")).cast("int").alias("item_rank"), "item", "support")


def encode(long: DataFrame, dictionary: DataFrame, n_items: int) -> DataFrame:
    """(basket_id, items array<int>) of long form by rank."""
    ranks = dictionary.select("item", "item_rank")
    return long.join(F.broadcast(ranks) if n_items <= BROADCAST_ITEMS else ranks, "item").groupBy("basket_id").agg(F.array_sort(F.collect_list("item_rank")).alias("items"))


def encode_items(baskets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Encoded baskets and the dictionary of baskets in array form; repeated items count once."""
    long = baskets.select("basket_id", F.explode(F.array_distinct(F.filter("items", lambda x: x.isNotNull()))).alias("item"))
    dictionary = materialize(item_dictionary(long))
    return encode(long, dictionary, dictionary.count()), dictionary


def decode(levels: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Levels with the itemset as a string of items in rank order, joined by a bar; other columns stay."""
    own = [c for c in levels.columns if c != "itemset"]
    long = levels.withColumn("_set", F.col("itemset")).select(*own, "_set", F.posexplode("itemset").alias("_p", "item_rank"))
    named = long.join(dictionary.select("item_rank", F.col("item").cast("string").alias("_item")), "item_rank")
    return named.groupBy(*own, "_set").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("_p", "_item"))), lambda x: x["_item"]), "|").alias("itemset")).select(*own, "itemset")


def recent(df: DataFrame, ts_col: str, days: int, as_of: Column | str) -> DataFrame:
    """Rows of the last days before as_of (included)."""
    as_of = F.lit(as_of).cast(df.schema[ts_col].dataType) if isinstance(as_of, str) else as_of
    return df.filter((F.col(ts_col) > as_of - F.make_dt_interval(F.lit(days))) & (F.col(ts_col) <= as_of))


def composite_item(*cols: str) -> Column:
    return F.concat_ws("|", *(F.col(c).cast("string") for c in cols))


def words(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit("([a-z]+)"), 1))


def sentence_pairs(docs: DataFrame, lang: str | None = "en") -> DataFrame:
    """Long form of sentences (cut at stops and line ends) and their words; the id is document and sentence number."""
    docs = docs.filter(F.col("lang") == lang) if lang else docs
    cut = docs.select("doc_id", F.posexplode(F.split("text", "[.\n]", -1)).alias("place", "sentence"))
    return cut.select(F.concat_ws("-", "doc_id", "place").alias("basket_id"), F.explode(words(F.col("sentence"))).alias("item"))


def document_pairs(docs: DataFrame, lang: str | None = None) -> DataFrame:
    docs = docs.filter(F.col("lang") == lang) if lang else docs
    return docs.select(F.col("doc_id").alias("basket_id"), F.explode(words(F.col("text"))).alias("item"))


def size_guard(baskets: DataFrame, max_basket_items: int) -> DataFrame:
    """Raise on a basket above the limit when it is read: pairs grow with the square of a basket."""
    ok = F.size("items") <= max_basket_items
    return baskets.withColumn("items", F.when(ok, F.col("items")).otherwise(F.raise_error(F.concat(F.lit("basket above max_basket_items: "), F.col("basket_id").cast("string")))))
