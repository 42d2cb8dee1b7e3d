"""Support counting: which candidates each basket holds, by five strategies with one result.

Each strategy returns (basket_id, itemset) rows; gather() makes them one row a basket. probe_and_trim
is the narrow form for wide baskets and deep levels: one Arrow pass finds hits in a prefix trie, trims
the basket and hashes the next level's sets.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import contains_all, k_subsets
from ..shipping import map_arrow
from .candidates import checked

#: A trie of at most this many candidates is broadcast; beyond, candidates stay distributed.
BROADCAST_CANDIDATES = 2_000_000
#: Candidates that each basket is held against one by one.
TINY_CANDIDATES = 20_000
#: Items of pair candidates that a square table numbers (four bytes a pair); items of a basket in one square.
SQUARE_ITEMS, SQUARE_BASKET, SQUARES_AT_ONCE = 4096, 1024, 1 << 22


def restricted(baskets: DataFrame, candidates: DataFrame) -> DataFrame:
    """Baskets cut down to items that some candidate has."""
    used = checked(candidates.select(F.explode("itemset").alias("item")).distinct())
    return baskets.select("basket_id", F.explode("items").alias("item")).join(used, "item", "left_semi").groupBy("basket_id").agg(F.array_sort(F.collect_list("item")).alias("items"))


def subset_probe(baskets: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Every k-subset of a restricted basket against the candidates' hash table."""
    subsets = restricted(baskets, candidates).select("basket_id", F.explode(k_subsets("items", k)).alias("itemset"))
    return subsets.join(checked(candidates.select("itemset")), "itemset", "left_semi").select("basket_id", "itemset")


def prefix_extend(baskets: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Prefixes of candidates grown item by item."""
    rows = restricted(baskets, candidates).withColumn("itemset", F.array().cast("array<int>"))
    for j in range(1, k + 1):
        known = checked(candidates.select(F.slice("itemset", 1, j).alias("itemset")).distinct())
        last = F.element_at("itemset", -1) if j > 1 else F.lit(-1)
        grown = rows.select("basket_id", "items", F.explode(F.transform(F.filter("items", lambda x: x > last), lambda x: F.concat("itemset", F.array(x)))).alias("itemset"))
        rows = grown.join(known, "itemset", "left_semi")
    return rows.select("basket_id", "itemset")


def relational_division(baskets: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Items joined with candidates' items; a candidate met k times is held. Nothing is broadcast."""
    need = candidates.select("itemset", F.explode("itemset").alias("item")).hint("merge")
    met = baskets.select("basket_id", F.explode("items").alias("item")).join(need, "item")
    return met.groupBy("basket_id", "itemset").agg(F.count("*").alias("n")).filter(F.col("n") == k).select("basket_id", "itemset")


def containment_join(baskets: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    """Each basket against each candidate: for tiny candidate sets (counted first), and as a check of the others."""
    if candidates.limit(TINY_CANDIDATES + 1).count() > TINY_CANDIDATES:
        raise ValueError(f"more than {TINY_CANDIDATES} candidates: use another strategy")
    return baskets.join(F.broadcast(candidates.select("itemset")), contains_all("items", "itemset")).select("basket_id", "itemset")


def trie_probe(baskets: DataFrame, candidates: DataFrame, k: int) -> DataFrame:
    found = probe_and_trim(baskets, collected(candidates), k, trim=False)
    return found.select("basket_id", F.explode("hits").alias("itemset"))


STRATEGIES = {"subset_probe": subset_probe, "prefix_extend": prefix_extend, "relational_division": relational_division, "containment_join": containment_join, "trie_probe": trie_probe}


def matches(baskets: DataFrame, candidates: DataFrame, k: int, strategy: str = "auto") -> DataFrame:
    """(basket_id, itemset) for candidates that baskets hold."""
    if strategy == "auto":
        strategy = "subset_probe" if k == 2 else "trie_probe" if candidates.limit(BROADCAST_CANDIDATES + 1).count() <= BROADCAST_CANDIDATES else "relational_division"
    return STRATEGIES[strategy](baskets, candidates, k)


def gather(found: DataFrame) -> DataFrame:
    """(basket_id, hits): a basket's hits in lexical order."""
    return found.groupBy("basket_id").agg(F.array_sort(F.collect_list("itemset")).alias("hits"))


def supports(hits: DataFrame, s: int) -> DataFrame:
    """Frequent sets (itemset, support) of gathered hits."""
    return hits.select(F.explode("hits").alias("itemset")).groupBy("itemset").agg(F.count("*").alias("support")).filter(F.col("support") >= s)


def count_support(baskets: DataFrame, candidates: DataFrame, k: int, s: int, strategy: str = "auto") -> tuple[DataFrame, DataFrame]:
    """Frequent sets and the gathered hits they come from."""
    hits = gather(matches(baskets, candidates, k, strategy)).persist()
    return supports(hits, s), hits


def collected(candidates: DataFrame) -> list[tuple[int, ...]]:
    """The candidates on the driver, if a count shows they are few enough for a broadcast trie."""
    n = candidates.limit(BROADCAST_CANDIDATES + 1).count()
    if n > BROADCAST_CANDIDATES:
        raise ValueError("too many candidates for a broadcast trie: use relational_division")
    return [tuple(r[0]) for r in candidates.select("itemset").collect()]


# --- the narrow probe ------------------------------------------------------------------------

class Trie:
    """Candidates as nested dictionaries; a leaf is the candidate itself, or its place in the list."""

    def __init__(self, candidates: list[tuple[int, ...]], k: int, places: bool = False) -> None:
        self.k, self.root, self.items = k, {}, set()
        for i, c in enumerate(candidates):
            node = self.root
            for x in c[:-1]:
                node = node.setdefault(x, {})
            node[c[-1]] = i if places else c
            self.items.update(c)

    def hits(self, basket: list[int]) -> list[tuple[int, ...]]:
        t = [x for x in basket if x in self.items]
        out: list[tuple[int, ...]] = []
        if len(t) >= self.k:
            self._walk(self.root, t, 0, self.k, out)
        return out

    def _walk(self, node: dict, t: list[int], start: int, left: int, out: list) -> None:
        for i in range(start, len(t) - left + 1):
            child = node.get(t[i])
            if child is not None:
                if left == 1:
                    out.append(child)
                else:
                    self._walk(child, t, i + 1, left - 1, out)


def occurrence_trim(hits: list[tuple[int, ...]], k: int) -> list[int]:
    """Items found in k hits or more."""
    return sorted(x for x, n in Counter(x for h in hits for x in h).items() if n >= k)


def covered(hits: list[tuple[int, ...]], items: list[int], k: int) -> list[tuple[int, ...]]:
    """The (k+1)-sets over items all of whose k-subsets are hits."""
    known, inside = set(hits), set(items)
    out = []
    for prefix, group in groupby((h for h in hits if inside.issuperset(h)), key=lambda h: h[:-1]):
        last = [h[-1] for h in group]
        for i, a in enumerate(last):
            for b in last[i + 1 :]:
                x = (*prefix, a, b)
                if all(x[:j] + x[j + 1 :] in known for j in range(k - 1)):
                    out.append(x)
    return out


def probe_and_trim(baskets: DataFrame, candidates: list[tuple[int, ...]], k: int, trim: bool = True, coverage: bool = False, next_buckets: tuple[int, int] | None = None) -> DataFrame:
    """(basket_id, hits, items, grown) for baskets with a hit.

    items is the basket after the occurrence trim and, with coverage, the coverage trim; grown has the
    buckets of the covered sets if next_buckets (n_items, m) is given.
    """
    sent = baskets.sparkSession.sparkContext.broadcast(sorted(candidates))  # counted by collected()
    kind = baskets.schema["basket_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = Trie(sent.value, k)
        for batch in batches:
            at, hits, kept, grown = [], [], [], []
            for row, basket in enumerate(batch.column(1).to_pylist()):
                h = trie.hits(basket)
                if not h:
                    continue
                items, buckets = occurrence_trim(h, k) if trim else [], []
                if coverage and len(items) > k:
                    sets = covered(h, items, k)
                    items = sorted({x for c in sets for x in c})
                    if next_buckets:
                        n, m = next_buckets
                        for c in sets:
                            b = 0
                            for x in c:
                                b = (b * n + x) % m
                            buckets.append(b)
                elif coverage:
                    items = []
                at.append(row)
                hits.append(h)
                kept.append(items)
                grown.append(buckets)
            int_list = pa.list_(pa.int32())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(at, pa.int64())), pa.array(hits, pa.list_(int_list)), pa.array(kept, int_list), pa.array(grown, pa.list_(pa.int64()))], names=["basket_id", "hits", "items", "grown"]
            )

    return map_arrow(baskets.select("basket_id", "items"), run, f"basket_id {kind}, hits array<array<int>>, items array<int>, grown array<bigint>")


# --- the summed probe: supports and the next database in one pass ----------------------------

#: Keys of a task's sums beside those of candidates: baskets and items of the next database.
LEFT_BASKETS, LEFT_ITEMS = -1, -2


class Pairs:
    """Pair candidates as a square table of numbers; baskets of one size are probed and trimmed together."""

    def __init__(self, candidates: list[tuple[int, ...]], n_items: int) -> None:
        items = np.unique(np.array(candidates, np.int64))
        self.index = np.full(n_items, -1, np.int32)
        self.index[items] = np.arange(len(items))
        self.number = np.full((len(items), len(items)), -1, np.int32)
        c = self.index[np.array(candidates, np.int64)]
        self.number[c[:, 0], c[:, 1]] = np.arange(len(c))

    def pass_over(self, values: np.ndarray, sizes: np.ndarray, counts: np.ndarray, trim: bool, coverage: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Adds to counts; yields (rows, items, which stay) of baskets of one size: two hits an item, with coverage inside a triangle of hits."""
        known = self.index[values]
        row = np.repeat(np.arange(len(sizes)), sizes)[known >= 0]
        values, known = values[known >= 0], known[known >= 0]
        sizes = np.bincount(row, minlength=len(sizes))
        starts = np.cumsum(sizes) - sizes
        for n in np.unique(sizes[sizes > 1]).tolist():
            i, j = np.triu_indices(n, 1)
            rows = np.flatnonzero(sizes == n)
            for part in np.array_split(rows, max(1, len(rows) * n * n // SQUARES_AT_ONCE)):
                at = starts[part][:, None] + np.arange(n)
                own = known[at]
                found = self.number[own[:, i], own[:, j]]
                hit = found >= 0
                counts += np.bincount(found[hit], minlength=len(counts))
                if not trim or n < 3:
                    continue
                some = hit.sum(1) > 2  # three items in two hits each need three hits
                square = np.zeros((int(some.sum()), n, n), bool)
                square[:, i, j] = hit[some]
                square |= square.transpose(0, 2, 1)
                stay = square.sum(2) > 1
                if coverage:
                    square &= stay[:, :, None] & stay[:, None, :]
                    wide = square.astype(np.float32)
                    stay = (square & (wide @ wide > 0)).any(2)
                enough = stay.sum(1) > 2
                yield part[some][enough], values[at[some][enough]], stay[enough]


def summed_probe(baskets: DataFrame, candidates: list[tuple[int, ...]], k: int, n_items: int, trim: bool = True, coverage: bool = False, next_buckets: tuple[int, int] | None = None, keep_small: bool = False, square: bool = True) -> DataFrame:
    """(basket_id, items, grown, key, n): baskets of the next database, and, without basket_id, each task's sums:
    hits of candidates by their place in the sorted list, and under negative keys what is left.

    Only baskets with more than k items are left, unless keep_small. Pairs of few items go through a square
    table, where no sets are to be grown; everything else through the trie.
    """
    candidates = sorted(candidates)
    few = square and k == 2 and next_buckets is None and not keep_small and len({x for c in candidates for x in c}) <= SQUARE_ITEMS
    sent = baskets.sparkSession.sparkContext.broadcast(candidates)  # counted by the caller
    kind = baskets.schema["basket_id"].dataType.simpleString()
    int_list, long_list = pa.list_(pa.int32()), pa.list_(pa.int64())

    def packed(ids, items, grown) -> pa.RecordBatch:
        none = pa.nulls(len(ids), long_list)
        return pa.RecordBatch.from_arrays([ids, items, grown, none, none], names=["basket_id", "items", "grown", "key", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, left = np.zeros(len(candidates), np.int64), np.zeros(2, np.int64)
        pairs = Pairs(sent.value, n_items) if few else None
        trie = None
        id_type = None
        for batch in batches:
            id_type, lists = batch.schema.field(0).type, batch.column(1)
            sizes = np.asarray(lists.value_lengths()).astype(np.int64)
            rest = np.arange(len(sizes))
            if few and len(sizes):
                values, small = np.asarray(lists.flatten()).astype(np.int64), sizes <= SQUARE_BASKET
                rest = np.flatnonzero(~small)
                for rows, items, stay in pairs.pass_over(values[np.repeat(small, sizes)], np.where(small, sizes, 0), counts, trim, coverage):
                    if len(rows):
                        n = stay.sum(1)
                        left += len(rows), n.sum()
                        ends = pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32())
                        yield packed(batch.column(0).take(pa.array(rows)), pa.ListArray.from_arrays(ends, pa.array(items[stay], pa.int32())), pa.nulls(len(rows), long_list))
            if not len(rest):
                continue
            if trie is None:
                trie = Trie(sent.value, k, places=True)
            at, kept, grown, met = [], [], [], []
            for row, basket in zip(rest.tolist(), lists.take(pa.array(rest)).to_pylist(), strict=True):
                h = trie.hits(basket)
                met += h
                if not trim or not (len(h) > k or (keep_small and h)):
                    continue
                h = [sent.value[i] for i in h]
                items, buckets = occurrence_trim(h, k), []
                if coverage and len(items) > k:
                    sets = covered(h, items, k)
                    items = sorted({x for c in sets for x in c})
                    if next_buckets:
                        base, m = next_buckets
                        for c in sets:
                            b = 0
                            for x in c:
                                b = (b * base + x) % m
                            buckets.append(b)
                elif coverage:
                    items = []
                if keep_small or len(items) > k:
                    at.append(row)
                    kept.append(items)
                    grown.append(buckets)
            counts += np.bincount(met, minlength=len(counts)) if met else 0
            left += len(at), sum(map(len, kept))
            if at:
                yield packed(batch.column(0).take(pa.array(at, pa.int64())), pa.array(kept, int_list), pa.array(grown, long_list))
        if id_type is not None:
            on = np.flatnonzero(counts)
            key, n = [*on.tolist(), LEFT_BASKETS, LEFT_ITEMS], [*counts[on].tolist(), *left.tolist()]
            yield pa.RecordBatch.from_arrays([pa.nulls(1, id_type), pa.nulls(1, int_list), pa.nulls(1, long_list), pa.array([key], long_list), pa.array([n], long_list)], names=["basket_id", "items", "grown", "key", "n"])

    return map_arrow(baskets.select("basket_id", "items"), run, f"basket_id {kind}, items array<int>, grown array<bigint>, key array<bigint>, n array<bigint>")


def sums_of(found: DataFrame, candidates: list[tuple[int, ...]], s: int) -> tuple[list[tuple[tuple[int, ...], int]], int, int]:
    """Frequent candidates with their supports, and the baskets and items that are left; at most a row a candidate arrives."""
    sums = found.filter("key is not null").select(F.explode(F.arrays_zip("key", "n")).alias("x")).groupBy("x.key").agg(F.sum("x.n").alias("n")).filter((F.col("n") >= s) | (F.col("key") < 0))
    by = {r["key"]: r["n"] for r in sums.collect()}
    order = sorted(candidates)
    return [(order[i], n) for i, n in sorted(by.items()) if i >= 0], by.get(LEFT_BASKETS, 0), by.get(LEFT_ITEMS, 0)


# --- carried hits: a level's hits from the hits of the level before ----------------------------

#: Generators that a square table of candidates numbers (four bytes a pair).
SQUARE_STEP = 2048
#: A step from one level's hits to the next: number of a place, prefix of a number, keys, and candidates by square.
Step = tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray | None]


def step(candidates: list[tuple[int, ...]], previous: list[tuple[int, ...]] | None, n_items: int) -> Step:
    """Finds sorted candidates by their two generators: the set without its last and without its last but one item.

    Generators are places in the sorted sets `previous`, or, for pairs (None), the items themselves.
    """
    if previous is None:
        c = np.array(candidates, np.int64).reshape(-1, 2)
        first, second, size = c[:, 0], c[:, 1], n_items
    else:
        place, size = {x: i for i, x in enumerate(previous)}, len(previous)
        first = np.array([place[c[:-1]] for c in candidates], np.int64)
        second = np.array([place[c[:-2] + c[-1:]] for c in candidates], np.int64)
    used = np.unique(np.concatenate([first, second]))
    index = np.full(size, -1, np.int32)
    index[used] = np.arange(len(used))
    prefixes: dict[tuple[int, ...], int] = {}
    prefix = np.zeros(len(used), np.int64) if previous is None else np.array([prefixes.setdefault(previous[i][:-1], len(prefixes)) for i in used.tolist()], np.int64)
    keys, square = index[first].astype(np.int64) * len(used) + index[second], None  # ascending, as both lists are sorted
    if len(used) <= SQUARE_STEP:
        square = np.full(len(used) ** 2, -1, np.int32)
        square[keys] = np.arange(len(keys))
    return index, prefix, keys, square


def grown_hits(by: Step, values: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hits, hits of each basket): places of the candidates both of whose generators a basket has among its values."""
    index, prefix, keys, square = by
    known = index[values]
    row = np.repeat(np.arange(len(sizes)), sizes)[known >= 0]
    known = known[known >= 0].astype(np.int64)
    n, n_used = len(known), len(prefix)
    if not n:
        return np.empty(0, np.int64), np.zeros(len(sizes), np.int64)
    group = prefix[known]
    starts = np.flatnonzero(np.append(True, (row[1:] != row[:-1]) | (group[1:] != group[:-1])))
    ends = np.append(starts[1:], n)
    after = np.repeat(ends, ends - starts) - np.arange(n) - 1  # partners of an entry: those after it with its prefix
    total = np.cumsum(after)
    hits, rows, low = [], [], 0
    while low < n:
        high = max(low + 1, int(np.searchsorted(total, (total[low - 1] if low else 0) + SQUARES_AT_ONCE, "right")))
        own = after[low:high]
        a = np.repeat(np.arange(low, high), own)
        b = a + 1 + np.arange(len(a)) - np.repeat(np.cumsum(own) - own, own)
        key = known[a] * n_used + known[b]
        if square is not None:
            found = square[key]
            hit = found >= 0
        else:
            found = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            hit = keys[found] == key
        hits.append(found[hit])
        rows.append(row[a[hit]])
        low = high
    return np.concatenate(hits), np.bincount(np.concatenate(rows), minlength=len(sizes))


def carried_probe(held: DataFrame, steps: list[Step], n_candidates: int, keep: bool = True) -> DataFrame:
    """(basket_id, items, key, n): places of the last step's candidates in each basket that holds one (keep), and, without
    basket_id, each task's sums as summed_probe gives them. held: (basket_id, items), ascending places or items.

    A basket is met by one task alone and nothing is shuffled.
    """
    sent = held.sparkSession.sparkContext.broadcast(steps)  # of at most BROADCAST_CANDIDATES each
    kind = held.schema["basket_id"].dataType.simpleString()
    int_list, long_list = pa.list_(pa.int32()), pa.list_(pa.int64())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, left, id_type = np.zeros(n_candidates, np.int64), np.zeros(2, np.int64), None
        for batch in batches:
            id_type, lists = batch.schema.field(0).type, batch.column(1)
            values, sizes = np.asarray(lists.flatten()).astype(np.int64), np.asarray(lists.value_lengths()).astype(np.int64)
            for by in sent.value:
                values, sizes = grown_hits(by, values, sizes)
            if not len(values):
                continue
            counts += np.bincount(values, minlength=n_candidates)
            at = np.flatnonzero(sizes)
            left += len(at), len(values)
            if not keep:
                continue
            ends = pa.array(np.concatenate([[0], np.cumsum(sizes[at])]), pa.int32())
            none = pa.nulls(len(at), long_list)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at)), pa.ListArray.from_arrays(ends, pa.array(values, pa.int32())), none, none], names=["basket_id", "items", "key", "n"])
        if id_type is not None:
            on = np.flatnonzero(counts)
            key, n = [*on.tolist(), LEFT_BASKETS, LEFT_ITEMS], [*counts[on].tolist(), *left.tolist()]
            yield pa.RecordBatch.from_arrays([pa.nulls(1, id_type), pa.nulls(1, int_list), pa.array([key], long_list), pa.array([n], long_list)], names=["basket_id", "items", "key", "n"])

    return map_arrow(held.select("basket_id", "items"), run, f"basket_id {kind}, items array<int>, key array<bigint>, n array<bigint>")


def placed(hits: DataFrame, sets: list[tuple[int, ...]]) -> DataFrame:
    """(basket_id, items): gathered hits (basket_id, hits) by their places in the sorted sets; others are left out."""
    sent = hits.sparkSession.sparkContext.broadcast(sets)
    kind = hits.schema["basket_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = {x: i for i, x in enumerate(sent.value)}
        for batch in batches:
            rows = [sorted(place[x] for x in map(tuple, h) if x in place) for h in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.int32()))], names=["basket_id", "items"])

    return map_arrow(hits.select("basket_id", "hits"), run, f"basket_id {kind}, items array<int>")


def unplaced(held: DataFrame, sets: list[tuple[int, ...]]) -> DataFrame:
    """(basket_id, hits): the sets again, of places in the sorted sets."""
    sent = held.sparkSession.sparkContext.broadcast(sets)
    kind = held.schema["basket_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [[sent.value[i] for i in places] for places in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(rows, pa.list_(pa.list_(pa.int32())))], names=["basket_id", "hits"])

    return map_arrow(held.select("basket_id", "items"), run, f"basket_id {kind}, hits array<array<int>>")
