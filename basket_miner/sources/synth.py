"""Synthetic baskets from weighted, correlated patterns that pass through a rotating pool.

Where the described method leaves a choice open: a pattern's corruption level is normal around 0.5 with
variance 0.1, cut to [0, 1]; a pool counter is rounded, 1 at least; a pool entry is picked evenly; each
partition has a pool of its own, so that generation runs in parallel; a pattern that overflows a basket
is cut off.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import map_arrow


@dataclass(frozen=True)
class SynthSpec:
    n_baskets: int = 100_000
    avg_basket: float = 10
    avg_pattern: float = 4
    n_patterns: int = 2000
    n_items: int = 1000
    group_size: tuple[int, int] = (4, 6)
    correlation_mean: float = 0.5
    pool: tuple[int, int] = (30, 80)
    weight_factor: tuple[float, float] = (1250, 2500)
    corruption_mean: float = 0.5
    corruption_sd: float = 0.1**0.5
    seed: int = 1

    @property
    def name(self) -> str:
        return f"T{self.avg_basket:g}.I{self.avg_pattern:g}.D{self.n_baskets / 1000:g}"


def patterns(s: SynthSpec) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Pattern item sets, weights (sum 1) and corruption levels. Groups: a leader and followers that share a part of it."""
    rng = np.random.default_rng(s.seed)
    sets: list[np.ndarray] = []
    while len(sets) < s.n_patterns:
        size = min(s.n_items, max(1, rng.poisson(s.avg_pattern)))
        leader = rng.choice(s.n_items, size, replace=False)
        sets.append(np.sort(leader))
        for _ in range(int(rng.integers(s.group_size[0], s.group_size[1] + 1))):
            size = min(s.n_items, max(1, rng.poisson(s.avg_pattern)))
            shared = min(size, len(leader), int(round(min(1.0, rng.exponential(s.correlation_mean)) * size)))
            own = rng.choice(leader, shared, replace=False)
            rest = np.setdiff1d(rng.choice(s.n_items, min(s.n_items, 2 * size + shared), replace=False), own)
            sets.append(np.sort(np.concatenate([own, rng.permutation(rest)[: size - shared]])))
    sets = sets[: s.n_patterns]
    weights = rng.exponential(1, len(sets))
    return sets, weights / weights.sum(), np.clip(rng.normal(s.corruption_mean, s.corruption_sd, len(sets)), 0, 1)


class Pool:
    """A rotating pool: an entry is replaced when its counter is used up."""

    def __init__(self, s: SynthSpec, weights: np.ndarray, rng: np.random.Generator) -> None:
        self.s, self.weights, self.rng = s, weights, rng
        self.reach = np.cumsum(weights) / np.sum(weights)  # summed once, not at each choice
        self.reach[-1] = 1.0
        n = int(rng.integers(s.pool[0], s.pool[1] + 1))
        self.entries = [self.enter() for _ in range(n)]

    def enter(self) -> list[int]:
        p = int(np.searchsorted(self.reach, self.rng.random(), "right"))
        return [p, max(1, int(round(self.weights[p] * self.rng.uniform(*self.s.weight_factor))))]

    def draw(self) -> int:
        i = int(self.rng.integers(len(self.entries)))
        p, _ = self.entries[i]
        self.entries[i][1] -= 1
        if self.entries[i][1] <= 0:
            self.entries[i] = self.enter()
        return p


def drawn(s: SynthSpec, sets: list[np.ndarray], corruption: np.ndarray, pool: Pool, rng: np.random.Generator, n: int) -> list[list[int]]:
    """The next n baskets."""
    baskets = []
    for size in np.maximum(1, rng.poisson(s.avg_basket, n)).tolist():
        size = min(size, s.n_items)
        basket: set[int] = set()
        for _ in range(20 * size):
            p = pool.draw()
            kept = sets[p][rng.random(len(sets[p])) >= corruption[p]]
            basket.update(kept.tolist()[: size - len(basket)])
            if len(basket) >= size:
                break
        baskets.append(sorted(basket))
    return baskets


def generate(spark: SparkSession, s: SynthSpec, partitions: int = 8) -> DataFrame:
    """(basket_id, n_items, items) in a fixed number of partitions, each with a seed of its own."""
    sent = spark.sparkContext.broadcast(patterns(s))  # n_patterns small arrays

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, weights, corruption = sent.value
        rng = np.random.default_rng([s.seed, TaskContext.get().partitionId()])
        pool = Pool(s, weights, rng)
        for batch in batches:
            baskets = drawn(s, sets, corruption, pool, rng, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(b) for b in baskets], pa.int32()), pa.array(baskets, pa.list_(pa.int32()))], names=["basket_id", "n_items", "items"])

    return map_arrow(spark.range(0, s.n_baskets, numPartitions=partitions).withColumnRenamed("id", "basket_id"), run, "basket_id long, n_items int, items array<int>")


#: Neighbouring ids that share a pool and a seed.
BLOCK = 4096


def generate_for(keys: DataFrame, s: SynthSpec) -> DataFrame:
    """(basket_id, n_items, items): a basket for each row of keys (a whole number), by the ids alone, however the rows lie."""
    sent = keys.sparkSession.sparkContext.broadcast(patterns(s))  # n_patterns small arrays
    ids = keys.toDF("basket_id").select(F.col("basket_id").cast("long").alias("basket_id")).withColumn("block", F.floor(F.col("basket_id") / BLOCK))
    dealt = ids.repartition(2 * keys.sparkSession.sparkContext.defaultParallelism, "block").sortWithinPartitions("block", "basket_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sets, weights, corruption = sent.value
        at = rng = pool = None
        for batch in batches:
            blocks, baskets = np.asarray(batch.column(1)), []
            cuts = [0, *(np.flatnonzero(blocks[1:] != blocks[:-1]) + 1).tolist(), len(blocks)]
            for low, high in zip(cuts, cuts[1:], strict=False):
                if high == low:
                    continue
                if blocks[low] != at:
                    at = blocks[low]
                    rng = np.random.default_rng([s.seed, int(at) & (1 << 63) - 1, int(at < 0)])
                    pool = Pool(s, weights, rng)
                for _ in range(low, high):  # one by one, as batches may be cut anywhere
                    baskets += drawn(s, sets, corruption, pool, rng, 1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(b) for b in baskets], pa.int32()), pa.array(baskets, pa.list_(pa.int32()))], names=["basket_id", "n_items", "items"])

    return map_arrow(dealt, run, "basket_id long, n_items int, items array<int>")
