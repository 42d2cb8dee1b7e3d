"""Headline queries, timed: one JSON line. BENCH_SF_DIR and BENCH_CPUS choose input and threads.

Each query is run to completion on its own encoded baskets; mining times are those of the passes.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


def label(method: str, opts: dict) -> str:
    """The method with its number of buckets, or with the structure that holds pair candidates."""
    return f"{method}_m{opts['m']}" if "m" in opts else method if opts.get("square") is False else f"{method}_square"


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from basket_miner.plans import workloads as W
    from basket_miner.plans.miners import METHODS, Options

    took: dict[str, float] = {}
    detail: dict[str, list] = {}

    def timed(name, f):
        start = time.time()
        out = f()
        took[name] = round(time.time() - start, 3)
        return out

    W.baskets(spark, sf_dir, "b6")  # starts workers and compiles
    for view in ("b1", "b2", "b7"):
        timed(f"encode_{view}", lambda view=view: W.baskets(spark, sf_dir, view))
    runs = [
        (view, support, method, opts)
        for view, support, m, more in (("b7", "0.0075", 1 << 22, {}), ("b7", "0.0125", 1 << 22, {}), ("b2", "0.003", 512, {}), ("b1", "0.0002", 1 << 22, {"max_k": 2}))
        for method, opts in (("bucket", {"m": m} | more), ("level_wise", {"square": False} | more), ("level_wise", more))
    ]
    for view, support, method, opts in runs:
        b, name = W.baskets(spark, sf_dir, view), f"{label(method, opts)}_{view}_{support}"
        r = timed(name, lambda: METHODS[method](b, b.support(support), Options(**opts)))  # noqa: B023
        detail[name] = [[p.k, p.n_cand, p.n_freq, p.n_baskets, round(p.seconds, 2)] for p in r.passes]
    # the synthetic set of the published head-to-head: 100,000 baskets of 15 items
    from basket_miner.plans.miners import Baskets
    from basket_miner.sources.synth import SynthSpec, generate
    from pyspark.sql import functions as F

    b = timed("encode_T15.I4.D100", lambda: Baskets.of(generate(spark, SynthSpec(n_baskets=100_000, avg_basket=15, avg_pattern=4)).select("basket_id", F.explode("items").alias("item"))))
    for method, opts in (("bucket", {"m": 1 << 19}), ("level_wise", {"square": False}), ("level_wise", {})):
        r = timed(f"{label(method, opts)}_T15.I4.D100_0.0075", lambda: METHODS[method](b, b.support("0.0075"), Options(**opts)))  # noqa: B023
        detail[f"{label(method, opts)}_T15.I4.D100"] = [[p.k, p.n_cand, p.n_freq, p.n_baskets, round(p.seconds, 2)] for p in r.passes]
    try:  # the training-data operators, where they are installed
        from basket_miner.llm.queries import QUERIES
    except ImportError:
        QUERIES = {}
    for name in sorted(QUERIES):
        timed(name, lambda: QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save())  # noqa: B023
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rpartition("sf")[2], "passes": detail}))
    spark.stop()


if __name__ == "__main__":
    main()
