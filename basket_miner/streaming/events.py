"""Streams of baskets from events: windows, sessions, running pair counts, alerts, re-mining."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..plans.miners import Baskets, mine

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a file stream; the watermark needs an instant, so ts is cast."""
    raw = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 1).parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling_baskets(events: DataFrame, width: str = "1 day", delay: str = "1 day") -> DataFrame:
    """(user_id, start, items) of each user and window."""
    return _baskets(events.withWatermark("ts", delay), F.window("ts", width))


def sliding_baskets(events: DataFrame, width: str = "7 days", slide: str = "1 day", delay: str = "1 day") -> DataFrame:
    return _baskets(events.withWatermark("ts", delay), F.window("ts", width, slide))


def session_baskets(events: DataFrame, gap: str = "30 minutes", delay: str = "1 day") -> DataFrame:
    return _baskets(events.withWatermark("ts", delay), F.session_window("ts", gap))


def _baskets(events: DataFrame, window) -> DataFrame:
    return events.groupBy("user_id", window.alias("w")).agg(F.array_sort(F.collect_set("event_type")).alias("items")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "items")


def distinct_events(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Events once, as far as the watermark reaches."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, users: DataFrame) -> DataFrame:
    """Events with the user's row of a static table."""
    return events.join(users, "user_id", "left")


def pair_rows(baskets: DataFrame) -> DataFrame:
    """(a, b) of each basket's pairs."""
    rest = F.slice("items", F.col("i") + 2, F.greatest(F.size("items"), F.lit(1)))
    return baskets.select("items", F.posexplode("items").alias("i", "a")).select("a", F.explode(rest).alias("b"))


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run over all that is there now, into a table in memory, and return it."""
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)


def run_to_files(stream: DataFrame, folder: str, checkpoint: str) -> DataFrame:
    """Run over all that is there now, into Parquet files of a shared folder, and return them."""
    stream.writeStream.format("parquet").option("path", folder).outputMode("append").option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(folder)


def late_rows(query: StreamingQuery) -> int:
    """Rows that came behind the watermark, over the batches whose progress the query still has."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def crossings(baskets: DataFrame, s: int) -> DataFrame:
    """(a, b, n): a pair's running count in the batch in which it reaches s, once a pair; its state is a count and a mark."""
    def step(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, told = state.get if state.exists else (0, False)
        n += sum(map(len, parts))
        if n >= s and not told:
            told = True
            yield pd.DataFrame({"a": [key[0]], "b": [key[1]], "n": [n]})
        state.update((n, told))

    return pair_rows(baskets).groupBy("a", "b").applyInPandasWithState(step, "a string, b string, n long", "n long, told boolean", "update", GroupStateTimeout.NoTimeout)


class Remine:
    """Baskets of all batches in a folder, mined anew after each; a batch that runs again replaces itself."""

    def __init__(self, folder: str, min_support: int | str, method: str = "bucket", **opts) -> None:
        self.folder, self.min_support, self.method, self.opts, self.result = folder, min_support, method, opts, None

    def __call__(self, baskets: DataFrame, batch: int) -> None:
        spark = baskets.sparkSession
        baskets.select(F.concat_ws("-", F.col("user_id").cast("string"), F.col("start").cast("string")).alias("basket_id"), F.explode("items").alias("item")).write.mode("overwrite").parquet(f"{self.folder}/batch={batch}")
        held = spark.read.schema("basket_id string, item string, batch int").parquet(self.folder).select("basket_id", "item").distinct()
        self.result = mine(Baskets.of(held), self.min_support, self.method, **self.opts)


def each_batch(stream: DataFrame, f: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Run f on each micro-batch of what is there now: re-mining, merged counters, alerts."""
    stream.writeStream.foreachBatch(f).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


class PairCounters:
    """Running pair counts as a table of Parquet files in a folder: a batch is written under its number, so
    a batch that runs again replaces itself, and counts are sums over batches. Crossing pairs are alerts."""

    def __init__(self, folder: str, s: int) -> None:
        self.folder, self.s = folder, s

    def __call__(self, baskets: DataFrame, batch: int) -> None:
        pair_rows(baskets).groupBy("a", "b").agg(F.count("*").alias("n")).write.mode("overwrite").parquet(f"{self.folder}/batch={batch}")

    def counts(self, spark: SparkSession) -> DataFrame:
        return spark.read.schema("a string, b string, n long, batch int").parquet(self.folder).groupBy("a", "b").agg(F.sum("n").alias("n"))

    def alerts(self, spark: SparkSession) -> DataFrame:
        return self.counts(spark).filter(F.col("n") >= self.s)
