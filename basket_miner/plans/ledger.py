"""Cost and accuracy measures of a run: one row a pass."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import asdict, dataclass
from math import comb

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SCHEMA = "run string, method string, k int, n_freq long, n_cand long, n_live long, alpha double, n_baskets long, n_bytes long, avg_items double, state long, seconds double"


@dataclass
class Pass:
    run: str
    method: str
    k: int
    n_freq: int = 0
    n_cand: int = 0
    n_live: int | None = None
    alpha: float | None = None
    n_baskets: int = 0
    n_bytes: int = 0
    avg_items: float | None = None
    state: int | None = None
    seconds: float = 0.0


def frame(spark: SparkSession, passes: list[Pass]) -> DataFrame:
    return spark.createDataFrame([tuple(asdict(p).values()) for p in passes], SCHEMA)


def size_columns() -> list:
    """Baskets, record bytes (four an item, id and count included) and items of a database."""
    return [F.count("*").alias("n_baskets"), F.coalesce(F.sum(4 * (2 + F.size("items"))), F.lit(0)).cast("long").alias("n_bytes"), F.avg(F.size("items")).alias("avg_items")]


def sizes(baskets: DataFrame):
    return baskets.agg(*size_columns()).first()


def bucket_stats(table: DataFrame, s: int) -> DataFrame:
    """n_live, live_hits and all_hits of a bucket table; their ratio is the share of emissions in live buckets."""
    live = F.col("hits") >= s
    return table.agg(F.count_if(live).alias("n_live"), F.coalesce(F.sum(F.when(live, F.col("hits"))), F.lit(0)).alias("live_hits"), F.coalesce(F.sum("hits"), F.lit(0)).alias("all_hits"))


def pair_emissions(baskets: DataFrame) -> DataFrame:
    n = F.size("items").cast("long")
    return baskets.agg(F.sum(n * (n - 1) / 2).cast("long").alias("n_pairs"))


def levelwise_pairs(n_freq: int) -> int:
    """Pair candidates of the level-wise baseline."""
    return comb(n_freq, 2)


def ratios(ledger: DataFrame) -> DataFrame:
    """Per run: over-generation and false positives of pairs, reduction against the level-wise count, share of the first two passes."""
    at = lambda c, k: F.max(F.when(F.col("k") == k, F.col(c)))
    f1 = at("n_freq", 1)
    return ledger.groupBy("run", "method").agg(
        (at("n_cand", 2) / at("n_freq", 2)).alias("over_generation"), (at("n_cand", 2) - at("n_freq", 2)).alias("false_pairs"), ((f1 * (f1 - 1) / 2) / at("n_cand", 2)).alias("c2_reduction"),
        (at("n_bytes", 3) / at("n_bytes", 1)).alias("d3_bytes_ratio"), (at("n_baskets", 3) / at("n_baskets", 1)).alias("d3_count_ratio"),
        F.sum("n_bytes").alias("scan_bytes"), (F.sum(F.when(F.col("k") <= 2, F.col("seconds"))) / F.sum("seconds")).alias("first_two_share"), F.sum("seconds").alias("seconds"),
    )


def shrinkage(ledger: DataFrame) -> DataFrame:
    """Pass over pass: baskets left and their logarithm."""
    order = Window.partitionBy("run", "method").orderBy("k")
    return ledger.select("run", "method", "k", "n_baskets", F.log10("n_baskets").alias("log_baskets"), F.lag("n_baskets").over(order).alias("before"), F.sum("seconds").over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("seconds_so_far"))


def time_ratios(passes: list[Pass], base: str = "level_wise") -> list[tuple[str, str, float]]:
    """(run, method, seconds of the method by seconds of the base method in the same run)."""
    total: dict[tuple[str, str], float] = {}
    for p in passes:
        total[p.run, p.method] = total.get((p.run, p.method), 0.0) + p.seconds
    return [(run, method, seconds / total[run, base]) for (run, method), seconds in sorted(total.items()) if total.get((run, base))]


def spark_costs(spark: SparkSession, job: Callable[[], object]) -> dict[str, int]:
    """What Spark spent on job: stages, tasks, bytes read, shuffled and spilled, CPU nanoseconds; from the session's own store."""
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = lambda: {s.stageId(): s for s in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None))}
    before = set(stages())
    job()
    new = [s for i, s in stages().items() if i not in before and s.status().toString() == "COMPLETE"]
    take = {"tasks": "numCompleteTasks", "input_bytes": "inputBytes", "shuffle_write_bytes": "shuffleWriteBytes", "shuffle_read_bytes": "shuffleReadBytes", "spilled_bytes": "diskBytesSpilled", "cpu_ns": "executorCpuTime"}
    return {"stages": len(new)} | {name: sum(getattr(s, call)() for s in new) for name, call in take.items()}


def slope(points: list[tuple[float, float]]) -> tuple[float, float]:
    """Least-squares line through (size, seconds): slope and intercept."""
    n = len(points)
    mx, my = sum(x for x, _ in points) / n, sum(y for _, y in points) / n
    var = sum((x - mx) ** 2 for x, _ in points)
    b = sum((x - mx) * (y - my) for x, y in points) / var if var else 0.0
    return b, my - b * mx
