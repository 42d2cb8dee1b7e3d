"""Sharding: proportional stratified interleaving.

Rows are shuffled by a seeded hash within their source, their rank divided by the source's size is a
fraction, and the order of all fractions, cut into equal runs, gives every shard the mixture of the
whole. Counts of shards differ by one at most. No source is gathered in one task: ranks come from a
range-partitioned sort and the counts of its partitions.

The hash is md5 of the seed and the id as text, so that any engine can repeat the order.

Defined cases: a null source is a source of its own; a null text has no byte and counts one; rows that
repeat are told apart by their place after the sort; no rows give no rows; extra columns pass through
unless they bear the name of an added one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored, tick, without


def ranked(df: DataFrame, by: list[str], name: str, group: str | None = None) -> DataFrame:
    """df with rank (from 0) in the order of by, within group if given (by begins with it).

    The sort is range-partitioned (into as many parts as their size asks for) and stored, so its partitions are fixed; what stands before a
    partition is a running sum over one row a partition (and group).
    """
    at = F.monotonically_increasing_id()
    put = stored(df.repartitionByRange(*by).sortWithinPartitions(*by).withColumn("_part", F.shiftright(at, 33).cast("int")).withColumn("_in", at.bitwiseAND(F.lit((1 << 33) - 1))), name)
    keys = ["_part"] + ([group] if group else [])
    sums = put.groupBy(*keys).agg(F.count("*").alias("_n"), F.min("_in").alias("_first"))
    # one row a partition (and source): the table that is windowed stays small
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    if group:
        before = Window.partitionBy(group).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("_before", F.coalesce(F.sum("_n").over(before), F.lit(0)))
    if group:
        sums = sums.withColumn("_size", F.sum("_n").over(Window.partitionBy(group)))
    sums = sums.withColumnRenamed("_part", "_p")
    on = F.col("_p") == F.col("_part")
    if group:
        sums = sums.withColumnRenamed(group, "_g")
        on = on & F.col("_g").eqNullSafe(F.col(group))
    out = put.join(sums, on).withColumn("rank", F.col("_before") + F.col("_in") - F.col("_first"))
    return out.drop("_p", "_g", "_part", "_in", "_n", "_first", "_before")


def stratified_shards(docs: DataFrame, shards: int = 8, seed: int = 7, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text") -> DataFrame:
    """The light columns of docs (not the text) with size, text_crc32, shard and slot."""
    text = tick(text_col)
    own = [c for c in without(docs.columns, "size", "text_crc32", "shard", "slot") if c != text_col]
    light = stored(docs.select(
        *map(tick, own), (F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1).alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        tick(source_col).alias("_source"), F.md5(F.concat_ws(":", F.lit(str(seed)), tick(id_col).cast("string")).cast("binary")).alias("_mix"), tick(id_col).alias("_tie"),
    ), "light")
    within = ranked(light, ["_source", "_mix", "_tie", "text_crc32"], "by-source", "_source")
    spread = within.withColumn("_at", (F.col("rank") + F.lit(0.5)) / F.col("_size")).drop("rank", "_size")
    total = F.lit(spread.count())
    place = ranked(spread, ["_at", "_mix", "_tie", "text_crc32"], "by-fraction").withColumn("_total", total)
    shard = F.expr(f"rank * {shards} div _total")
    first = F.expr(f"(shard * _total + {shards - 1}) div {shards}")
    return place.withColumn("shard", shard.cast("int")).withColumn("slot", (F.col("rank") - first).cast("long")).select(*map(tick, own), "size", "text_crc32", "shard", "slot")
