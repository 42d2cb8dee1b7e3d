"""Bucket tables: counters fed with hashed k-sets one pass early, their live buckets and bitmaps."""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bucket_of, k_subsets, pair_bucket, tail_after
from ..shipping import map_arrow
from .candidates import checked

MAX_BUCKETS = 1 << 26
#: Counters a slice; pairs hashed at once; most counters that a task keeps as an array.
SLICE, PAIRS_AT_ONCE, DENSE_BUCKETS = 1 << 16, 1 << 22, 1 << 24
#: Bytes that a sent count may have.
WIDTHS = (1, 2, 4, 8)


def next_power(n: int) -> int:
    """The least power of two above n."""
    return 1 << int(n).bit_length()


def choose_buckets(n_items: int, k: int = 2, divide: int = 1, m: int | None = None, max_buckets: int = MAX_BUCKETS) -> int:
    """Number of buckets: given, or the power of two above C(n_items, k), divided, capped."""
    return max(1, min(max_buckets, m if m else next_power(comb(n_items, k)) // divide))


def first_items(baskets: DataFrame) -> DataFrame:
    """A row for each item and what stands behind it, so that a wide basket's pairs are spread over rows."""
    return baskets.select(F.posexplode("items").alias("i", "x"), "items").select("x", tail_after(F.col("items"), F.col("i")).alias("rest"))


def bucket_table(baskets: DataFrame, n_items: int, m: int, k: int = 2, kind: str = "positional", only_items: DataFrame | None = None, dense: bool = False) -> DataFrame:
    """(bucket, hits) over all k-subsets of baskets; absent buckets are empty.

    only_items (item_rank) leaves other items out first. dense counts pairs in arrays of m counters a
    task, for m beyond what a task's hash map holds; else counts are combined before the exchange.
    """
    if only_items is not None:
        known = checked(only_items.select(F.col("item_rank").alias("item")).distinct())
        baskets = baskets.select("basket_id", F.explode("items").alias("item")).join(known, "item", "left_semi").groupBy("basket_id").agg(F.array_sort(F.collect_list("item")).alias("items"))
    if dense and k == 2 and kind == "positional":
        return dense_pairs(baskets, n_items, m)
    if k == 2:
        spread = first_items(baskets)
        return spread.select(F.explode(F.transform("rest", lambda y: pair_bucket(F.col("x"), y, n_items, m, kind))).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("hits"))
    return sets_table(baskets.select(F.explode(k_subsets("items", k)).alias("itemset")), n_items, m, kind)


def sets_table(sets: DataFrame, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """(bucket, hits) over given itemsets."""
    return sets.select(bucket_of("itemset", n_items, m, kind).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("hits"))


def dense_pairs(baskets: DataFrame, n_items: int, m: int) -> DataFrame:
    """(bucket, hits) of pairs by arrays of counters."""
    return dense_first_pass(baskets, n_items, m, 1).filter("kind = 1").select(F.col("key").alias("bucket"), "hits")


def pair_ids(values: np.ndarray, sizes: np.ndarray, n_items: int, m: int) -> Iterator[np.ndarray]:
    """Buckets of all pairs of baskets given as one run of ranks; baskets of one size are done together."""
    starts = np.cumsum(sizes) - sizes
    for n in np.unique(sizes[sizes > 1]).tolist():
        i, j = np.triu_indices(n, 1)
        at = starts[sizes == n]
        for part in np.array_split(at, max(1, len(at) * len(i) // PAIRS_AT_ONCE)):
            yield ((values[(part[:, None] + i).ravel()] % m * n_items + values[(part[:, None] + j).ravel()]) % m)


def dense_first_pass(baskets: DataFrame, n_items: int, m: int, s: int) -> DataFrame:
    """(kind, key, hits) of one scan: kind 0 items and kind 1 buckets with s hits or more; kind 2 sums (key 0: hits of
    live buckets, 1: all hits, 2: baskets, 3: items in baskets).

    A task keeps m counters and sends the ones that are set, by slices, in two bytes a place and as few a count
    as its largest needs. A slice's parts are added up one after another as they arrive, so the memory of the
    task that adds is one slice, however many tasks send; there are 256 slices or more for many counters.
    """
    step = slice_of(m)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        items, pairs, sums = np.zeros(n_items, np.int64), np.zeros(m, np.int64), np.zeros(4, np.int64)
        held, n = [], 0
        for batch in batches:
            lists = batch.column(0)
            values, sizes = np.asarray(lists.flatten()).astype(np.int64), np.asarray(lists.value_lengths()).astype(np.int64)
            items += np.bincount(values, minlength=n_items)
            sums[2:] += len(sizes), len(values)
            for ids in pair_ids(values, sizes, n_items, m):
                held.append(ids)
                n += len(ids)
                if n > PAIRS_AT_ONCE:
                    pairs += np.bincount(np.concatenate(held), minlength=m)
                    held, n = [], 0
        if held:
            pairs += np.bincount(np.concatenate(held), minlength=m)
        for kind, counts in ((0, items), (1, pairs), (2, sums)):
            for part in range(0, len(counts), step):
                c = counts[part : part + step]
                on = np.flatnonzero(c)
                if len(on):
                    wide = next(w for w in WIDTHS if c.max() < 1 << 8 * w)
                    yield pa.RecordBatch.from_arrays([pa.array([kind], pa.int32()), pa.array([part], pa.int64()), pa.array([wide], pa.int32()), pa.array([on.astype("<u2").tobytes()], pa.binary()), pa.array([c[on].astype(f"<u{wide}").tobytes()], pa.binary())], names=["kind", "part", "wide", "at", "n"])

    def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(step, np.int64)
        for batch in batches:
            kind, part = batch.column("kind")[0].as_py(), batch.column("part")[0].as_py()
            for wide, at, n in zip(batch.column("wide").to_pylist(), batch.column("at"), batch.column("n"), strict=True):
                total[np.frombuffer(at.as_buffer(), "<u2")] += np.frombuffer(n.as_buffer(), f"<u{wide}")
        keep = np.flatnonzero(total >= (s if kind < 2 else 1))
        kinds, keys, hits = np.full(len(keep), kind), keep + part, total[keep]
        if kind == 1:
            kinds, keys, hits = np.append(kinds, [2, 2]), np.append(keys, [0, 1]), np.append(hits, [hits.sum(), total.sum()])
        yield pa.RecordBatch.from_arrays([pa.array(kinds, pa.int32()), pa.array(keys, pa.int64()), pa.array(hits, pa.int64())], names=["kind", "key", "hits"])

    sent = map_arrow(baskets.select("items"), count, "kind int, part long, wide int, at binary, n binary")
    found = sent.groupBy("kind", "part").applyInArrow(add_up, "kind int, key long, hits long")
    return found.groupBy("kind", "key").agg(F.sum("hits").alias("hits"))


def slice_of(m: int) -> int:
    """Counters a slice."""
    return max(1 << 12, min(SLICE, m >> 8))


def fused_first_pass(baskets: DataFrame, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """(kind, key, hits) of one scan: item counts (kind 0) and pair buckets (kind 1) in one aggregation."""
    spread = first_items(baskets)
    both = F.concat(F.array(F.struct(F.lit(0).alias("kind"), F.col("x").cast("long").alias("key"))), F.transform("rest", lambda y: F.struct(F.lit(1).alias("kind"), pair_bucket(F.col("x"), y, n_items, m, kind).alias("key"))))
    return spread.select(F.explode(both).alias("e")).groupBy("e.kind", "e.key").agg(F.count("*").alias("hits"))


def live_buckets(table: DataFrame, s: int) -> DataFrame:
    return table.filter(F.col("hits") >= s).select("bucket")


def live_bitmap(table: DataFrame, s: int) -> DataFrame:
    """(bucket_no, bits): a bit for each live bucket, 32,768 a row; bucket ids count from 1 there."""
    live = live_buckets(table, s).withColumn("id", F.col("bucket") + 1)
    return live.groupBy(F.bitmap_bucket_number("id").alias("bucket_no")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("id")).alias("bits"))


def bucket_load(sets: DataFrame, n_items: int, m: int, kind: str = "positional") -> DataFrame:
    """(bucket, hits, collisions) of observed itemsets: hits and how many distinct itemsets share the bucket."""
    return sets.groupBy("itemset").agg(F.count("*").alias("n")).groupBy(bucket_of("itemset", n_items, m, kind).alias("bucket")).agg(F.sum("n").alias("hits"), F.count("*").alias("collisions"))
