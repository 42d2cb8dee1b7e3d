"""Miners: the bucket-pruned miner with its phases and variants, and the baselines, on one interface."""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import k_subsets
from ..operators import buckets as B
from ..operators import candidates as C
from ..operators import counting as S
from ..operators import trimming as T
from ..operators.baskets import absolute_support, decode, encode, item_dictionary
from ..operators.storage import materialize
from . import ledger as L

INFINITE = float("inf")


@dataclass(frozen=True)
class Options:
    """Choices of a run. phase_threshold: the main phase lasts while so many buckets are live; inf goes
    straight to the tail, 1 stays as long as any bucket is live. max_bucket_level: the last level with a
    bucket table (None: no limit; 2: the pairs' table only). coverage_test: candidate or bucket.
    reduction: full, weak, keep_small (trim, but discard no basket), discard_only (drop baskets, but trim no item)
    or none. tail: scan or tid. square: pairs of few items are counted by a square table, not the trie."""

    m: int | None = None
    divide: int = 1
    bucket_kind: str = "positional"
    phase_threshold: float = 1
    max_bucket_level: int | None = 2
    coverage_test: str = "candidate"
    subset_prune: bool = True
    square: bool = True
    counting: str = "trie"  # trie, or a strategy of counting.STRATEGIES with trimming by expressions
    max_k: int | None = None
    reduction: str = "full"
    tail: str = "scan"
    switch: int | str = "size"
    budget: int = 50_000_000
    mode: str = "parquet"
    first_pass: str = "dense"  # counters as arrays up to DENSE_BUCKETS; or native: one aggregation by expressions
    run: str = ""
    databases: int = 0  # the last database that is made even if it is too small for a larger frequent set


@dataclass
class Baskets:
    """Encoded baskets (basket_id, items array<int>) with their dictionary."""

    data: DataFrame
    dictionary: DataFrame
    n_items: int
    n_baskets: int

    @classmethod
    def of(cls, long: DataFrame, mode: str = "parquet") -> Baskets:
        """From long form (basket_id, item), distinct."""
        long = materialize(long, mode)
        dictionary = materialize(item_dictionary(long), mode)
        n = dictionary.count()
        data = materialize(encode(long, dictionary, n), mode)
        return cls(data, dictionary, n, data.count())

    def support(self, fraction: str) -> int:
        return absolute_support(fraction, self.n_baskets)


@dataclass
class MiningResult:
    levels: DataFrame  # k, itemset array<int>, support
    passes: list[L.Pass]
    reduced: dict[int, DataFrame] = field(default_factory=dict)
    baskets: Baskets | None = None

    def decoded(self) -> DataFrame:
        """k, itemset (items joined by a bar), support."""
        return decode(self.levels, self.baskets.dictionary).select("k", "itemset", "support")

    def ledger(self) -> DataFrame:
        return L.frame(self.levels.sparkSession, self.passes)

    def database(self, k: int, keep_small: bool = False) -> DataFrame:
        """(basket_id, items) of D[k]. Without candidates for the pass before it no basket has a hit: then no basket
        is left, or, where small ones are kept, every basket is left without items."""
        if k in self.reduced:
            return self.reduced[k].select("basket_id", "items")
        none = self.baskets.data.select("basket_id", F.array().cast("array<int>").alias("items"))
        return none if keep_small else none.limit(0)


#: Sets of a level, joined pairs of them, and live buckets that the driver handles itself; sets and buckets are
#: counted first, joins are reckoned from the sizes of prefixes, and what is larger stays distributed.
DRIVER_SETS, DRIVER_JOINS, DRIVER_BUCKETS = 200_000, 2_000_000, 1_000_000
#: Items in all baskets of a reduced database that the driver finishes by itself: fewer than a pass costs to start.
DRIVER_ITEMS = 300_000


def few_rows(df: DataFrame, n: int) -> list | None:
    """The rows, if there are at most n; else None."""
    rows = df.limit(n + 1).coalesce(1).collect()
    return rows if len(rows) <= n else None


class Level:
    """A level's sets: (itemset, support) or (itemset) as a DataFrame, and as sorted tuples if they are few."""

    def __init__(self, df: DataFrame) -> None:
        rows = few_rows(df, DRIVER_SETS)
        self.rows = self.sets = None
        if rows is not None:
            self.rows, self.n, self._spark, self._schema = [tuple(r) for r in rows], len(rows), df.sparkSession, df.schema
            self.sets, self._df = sorted(tuple(r["itemset"]) for r in rows), None
        else:
            self._df = materialize(df)
            self.n = self._df.count()

    @classmethod
    def of(cls, sets: list[tuple[int, ...]], spark, supports: list[int] | None = None) -> Level:
        """Candidates, or frequent sets with supports, made on the driver."""
        level = cls.__new__(cls)
        level.sets, level.n, level._spark, level._df = sets, len(sets), spark, None
        level.rows = [(list(x),) for x in sets] if supports is None else [(list(x), n) for x, n in zip(sets, supports, strict=True)]
        level._schema = "itemset array<int>" + ("" if supports is None else ", support long")
        return level

    def joins(self) -> int:
        """Pairs of sets with all but the last item in common: candidates before any filter."""
        return sum(n * (n - 1) // 2 for n in Counter(x[:-1] for x in self.sets).values())

    @property
    def spark(self):
        return self._spark if self._df is None else self._df.sparkSession

    @property
    def df(self) -> DataFrame:
        if self._df is None:
            self._df = self._spark.createDataFrame(self.rows, self._schema)
        return self._df


def _candidates(previous: Level, k: int, live: DataFrame | None, live_ids: np.ndarray | None, n_items: int, m: int, prune: bool, kind: str) -> Level:
    """The next candidates: on the driver if the level is small there, else by joins."""
    near = previous.sets is not None and previous.joins() <= DRIVER_JOINS and (live is None or (live_ids is not None and kind == "positional"))
    if not near:
        return Level(C.generate(previous.df.select("itemset"), k, live, n_items, m, prune, kind))
    if k == 2:
        items = np.array([x for (x,) in previous.sets], np.int64)
        i, j = np.triu_indices(len(items), 1)
        x, y = items[i], items[j]
        if live is not None:
            on = np.zeros(m, bool)
            on[live_ids] = True
            keep = on[(x % m * n_items + y) % m]
            x, y = x[keep], y[keep]
        return Level.of(list(zip(x.tolist(), y.tolist(), strict=True)), previous.spark)
    known, alive, out = set(previous.sets), None if live is None else set(live_ids.tolist()), []
    for prefix, group in groupby(previous.sets, key=lambda c: c[:-1]):
        last = [c[-1] for c in group]
        for at, a in enumerate(last):
            for b in last[at + 1 :]:
                c = (*prefix, a, b)
                if prune and not all(c[:g] + c[g + 1 :] in known for g in range(k - 2)):
                    continue
                if alive is not None:
                    h = 0
                    for r in c:
                        h = (h * n_items + r) % m
                    if h not in alive:
                        continue
                out.append(c)
    return Level.of(out, previous.spark)


def _ids(live: DataFrame, n_live: int) -> np.ndarray | None:
    """Live buckets as an array, if they are few."""
    rows = few_rows(live, DRIVER_BUCKETS) if n_live <= DRIVER_BUCKETS else None
    return None if rows is None else np.array([r["bucket"] for r in rows], np.int64)


def _summed(data: DataFrame, cand: Level, k: int, s: int, o: Options, coverage: bool, next_m: int | None, n_items: int, keep: bool = True) -> tuple[Level, DataFrame | None, dict]:
    """(frequent sets, next database, its sizes) by the summed probe; keep False: nothing but supports is made."""
    full, trim = coverage and o.reduction == "full", keep and o.reduction not in ("none", "discard_only")
    sets = cand.sets if cand.sets is not None else S.collected(cand.df)
    found = S.summed_probe(data, sets, k, n_items, trim, full and trim, (n_items, next_m) if next_m and full and trim else None, o.reduction == "keep_small", o.square)
    found = materialize(found, o.mode) if trim else found
    rows, n_baskets, n_left = S.sums_of(found, sets, s)
    size = {"n_baskets": n_baskets, "n_bytes": 8 * n_baskets + 4 * n_left, "avg_items": n_left / n_baskets if n_baskets else None}
    return Level.of([x for x, _ in rows], data.sparkSession, [n for _, n in rows]), found.filter("key is null").select("basket_id", "items", "grown") if trim else None, size


def _union(frequent: list[Level], like: DataFrame) -> DataFrame:
    """k, itemset, support of all levels."""
    schema = "k int, itemset array<int>, support long"
    rows = [(k, list(x), n) for k, f in enumerate(frequent, 1) if f.rows is not None for x, n in f.rows]
    out = like.sparkSession.createDataFrame(rows, schema)
    for k, f in enumerate(frequent, 1):
        if f.rows is None:
            out = out.unionByName(f.df.select(F.lit(k).alias("k"), "itemset", F.col("support").cast("long").alias("support")))
    return out


def _hits(data: DataFrame, cand: Level, k: int, o: Options, coverage: bool, live, next_m: int | None, n_items: int) -> tuple[DataFrame, DataFrame]:
    """(gathered hits, next database with grown): by the narrow probe, or by expressions."""
    full, trim = coverage and o.reduction == "full", o.reduction != "none"
    if o.counting == "trie" and not (full and o.coverage_test == "bucket" and live is not None) and not (next_m and o.bucket_kind != "positional") and cand.n <= S.BROADCAST_CANDIDATES:
        found = materialize(S.probe_and_trim(data, cand.sets if cand.sets is not None else S.collected(cand.df), k, trim=trim, coverage=full, next_buckets=(n_items, next_m) if next_m and full else None), o.mode)
        return found.select("basket_id", "hits"), found.select("basket_id", "items", "grown")
    strategy = o.counting if o.counting != "trie" else "auto"
    hits = materialize(S.gather(S.matches(data, cand.df, k, strategy)), o.mode)
    nxt = T.reduce_baskets(hits, k, full, (live, n_items, o.m) if full and o.coverage_test == "bucket" and live is not None else None)
    if next_m and full:
        nxt = nxt.withColumn("grown", F.transform("grown", lambda x: B.bucket_of(x, n_items, next_m, o.bucket_kind)))
    else:
        nxt = nxt.withColumn("grown", F.array().cast("array<bigint>"))
    return hits, nxt


def bucket_miner(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """The main miner. Pass 1 counts items and pair buckets in one scan; main-phase passes filter candidates
    by live buckets, trim with coverage and feed the next table; tail passes join, prune and trim weakly."""
    started, name = time.time(), "bucket"
    m = B.choose_buckets(b.n_items, 2, o.divide, o.m)
    o = Options(**{**o.__dict__, "m": m})
    dense = o.first_pass == "dense" and o.bucket_kind == "positional" and max(m, b.n_items) <= B.DENSE_BUCKETS
    first = B.dense_first_pass(b.data, b.n_items, m, s) if dense else B.fused_first_pass(b.data, b.n_items, m, o.bucket_kind)
    small = few_rows(first, DRIVER_BUCKETS) if dense else None  # frequent items, live buckets and sums only
    if small is None:
        first = materialize(first, o.mode)
        table = first.filter("kind = 1").select(F.col("key").alias("bucket"), "hits")
        live = B.live_buckets(table, s)
    if small is not None:
        sums = {r["key"]: r["hits"] for r in small if r["kind"] == 2}
        items = sorted((r["key"], r["hits"]) for r in small if r["kind"] == 0)
        f1 = Level.of([(x,) for x, _ in items], b.data.sparkSession, [n for _, n in items])
        ids = np.array([r["key"] for r in small if r["kind"] == 1], np.int64)
        live = b.data.sparkSession.createDataFrame(pa.table({"bucket": ids}))
        n_live, n_left = len(ids), sums.get(3, 0)
        d1 = {"n_baskets": sums.get(2, 0), "n_bytes": 8 * sums.get(2, 0) + 4 * n_left, "avg_items": n_left / sums[2] if sums.get(2) else None}
    else:
        f1 = Level(first.filter((F.col("kind") == 0) & (F.col("hits") >= s)).select(F.array(F.col("key").cast("int")).alias("itemset"), F.col("hits").alias("support")))
        stat, d1 = L.bucket_stats(table, s).first(), L.sizes(b.data)
        sums = {r["key"]: r["hits"] for r in first.filter("kind = 2").collect()} if dense else {0: stat["live_hits"], 1: stat["all_hits"]}
        n_live, ids = stat["n_live"], _ids(live, stat["n_live"])
    n_freq = f1.n
    passes = [L.Pass(o.run, name, 1, n_freq, b.n_items, n_baskets=d1["n_baskets"], n_bytes=d1["n_bytes"], avg_items=d1["avg_items"], seconds=time.time() - started)]
    n_first, frequent, reduced, data, k, tail = n_freq, [f1], {1: b.data, 2: b.data}, b.data, 2, False
    alpha = sums.get(0, 0) / sums[1] if sums.get(1) else 0.0
    table_m, now = m, d1
    while n_freq and (o.max_k is None or k <= o.max_k):
        started = time.time()
        tail = tail or live is None or n_live < o.phase_threshold or bool(o.max_bucket_level and k > o.max_bucket_level)
        cand = _candidates(frequent[-1], k, live, ids, b.n_items, table_m, o.subset_prune or live is None, o.bucket_kind)
        n_cand = cand.n
        if not n_cand:
            break
        if tail and k > 2 and o.counting == "trie" and o.tail == "scan" and o.reduction in ("full", "weak") and cand.sets is not None and 0 < now["n_baskets"] * (now["avg_items"] or 0) <= DRIVER_ITEMS:
            return _rest_at_driver(b, s, o, frequent, passes, data, cand, k, name, reduced, started)
        more = not tail and not (o.max_bucket_level and k + 1 > o.max_bucket_level)
        next_m = B.choose_buckets(max(n_first, k + 1), k + 1, o.divide) if more else None
        here = now
        if _summable(o, cand, not tail, live, next_m):
            hits = None
            fk, nxt, now = _summed(data, cand, k, s, o, not tail, next_m, b.n_items)
        else:
            hits, nxt = _hits(data, cand, k, Options(**{**o.__dict__, "m": table_m}), not tail, live, next_m, b.n_items)
            fk, now = Level(S.supports(hits, s)), None
        n_freq = fk.n
        frequent.append(fk)
        passes.append(L.Pass(o.run, name, k, n_freq, n_cand, n_live if live is not None else None, alpha if k == 2 else None, here["n_baskets"], here["n_bytes"], here["avg_items"]))
        if o.reduction == "none":
            after, now = data, here
        elif o.reduction == "discard_only":
            after, now = materialize(data.join(_worth_keeping(data, cand, k), "basket_id", "left_semi"), o.mode), None
        elif o.reduction == "keep_small":
            trimmed = nxt.select("basket_id", F.col("items").alias("_t"))
            after, now = materialize(data.join(trimmed, "basket_id", "left").select("basket_id", F.coalesce("_t", F.array().cast("array<int>")).alias("items")), o.mode), None
        else:
            after = nxt if hits is None else T.drop_small(nxt, k).select("basket_id", "items", "grown")
            after = after if o.counting == "trie" else materialize(after, o.mode)  # the narrow probe is stored already
        now = now or L.sizes(after)
        passes[-1].seconds = time.time() - started
        if more and o.reduction == "full":
            counted = materialize(after.select(F.explode("grown").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("hits")), o.mode)
            live, table_m = B.live_buckets(counted, s), next_m
            n_live = live.count()
            ids = _ids(live, n_live)
            passes[-1].seconds = time.time() - started
        else:
            live = ids = None
        data = after.select("basket_id", "items")
        reduced[k + 1] = data
        k += 1
        if now["n_baskets"] < s and k >= o.databases:  # nothing larger can be frequent
            break
        if o.tail == "tid" and live is None:
            return _tid_rest(b, s, o, frequent, passes, Held(hits, named=True), k, name, reduced)
    return MiningResult(_union(frequent, b.data), passes, reduced, b)


def _rest_at_driver(b: Baskets, s: int, o: Options, frequent: list[Level], passes: list[L.Pass], data: DataFrame, cand: Level, k: int, name: str, reduced: dict, started: float) -> MiningResult:
    """The tail on a database that a count has shown to be small: the same passes without starting a job for each."""
    spark, schema = data.sparkSession, data.schema
    rows = [(r["basket_id"], r["items"]) for r in data.collect()]  # at most DRIVER_ITEMS items
    while True:
        trie, met, left = S.Trie(cand.sets, k), Counter(), []
        for basket, items in rows:
            hits = trie.hits(items)
            met.update(hits)
            if len(hits) > k and len(stay := S.occurrence_trim(hits, k)) > k:
                left.append((basket, stay))
        found = sorted((x, n) for x, n in met.items() if n >= s)
        frequent.append(Level.of([x for x, _ in found], spark, [n for _, n in found]))
        n_items = sum(len(items) for _, items in rows)
        passes.append(L.Pass(o.run, name, k, len(found), cand.n, n_baskets=len(rows), n_bytes=8 * len(rows) + 4 * n_items, avg_items=n_items / len(rows) if rows else None, seconds=time.time() - started))
        rows, k, started = left, k + 1, time.time()
        reduced[k] = spark.createDataFrame(rows, schema)
        if not found or (len(rows) < s and k >= o.databases) or (o.max_k is not None and k > o.max_k):
            break
        cand = _candidates(frequent[-1], k, None, None, b.n_items, 1, True, "positional")
        if not cand.n:  # candidates of so few items stay on the driver
            break
    return MiningResult(_union(frequent, b.data), passes, reduced, b)


def _summable(o: Options, cand: Level, coverage: bool, live, next_m: int | None) -> bool:
    """Whether a pass can go through the summed probe: hits by basket are not asked for, and the tests are its own."""
    by_bucket = coverage and o.reduction == "full" and o.coverage_test == "bucket" and live is not None
    return o.counting == "trie" and o.tail == "scan" and not by_bucket and not (next_m and o.bucket_kind != "positional") and cand.n <= S.BROADCAST_CANDIDATES


def _worth_keeping(data: DataFrame, cand: Level, k: int) -> DataFrame:
    """(basket_id) of baskets with k + 1 hits or more, without which they hold no larger set; items stay as they are."""
    sets = cand.sets if cand.sets is not None else S.collected(cand.df)
    return S.probe_and_trim(data, sets, k, trim=False).filter(F.size("hits") > k).select("basket_id")


@dataclass
class Held:
    """Hits that are carried from level to level: (basket_id, items) with their places in the sorted sets, single items
    by rank (sets None); or, named, (basket_id, hits) with the sets themselves."""

    data: DataFrame
    sets: list[tuple[int, ...]] | None = None
    named: bool = False


def _sorted_sets(cand: Level) -> list[tuple[int, ...]]:
    return sorted(cand.sets if cand.sets is not None else S.collected(cand.df))


def _carried(data: DataFrame, steps: list, sets: list[tuple[int, ...]], s: int, o: Options) -> tuple[Level, Held, int, int]:
    """(frequent sets, hits on the candidates `sets`, entries and baskets of them)."""
    found = materialize(S.carried_probe(data, steps, len(sets)), o.mode)
    rows, n_baskets, entries = S.sums_of(found, sets, s)
    level = Level.of([x for x, _ in rows], data.sparkSession, [n for _, n in rows])
    return level, Held(found.filter("key is null").select("basket_id", "items"), sets), entries, n_baskets


def _level_wise(b: Baskets, s: int, o: Options, name: str, stop: Callable[[int, int], bool] | None = None) -> tuple[MiningResult, Held | None, int]:
    """Level-wise passes until nothing is left, or until stop(k, entries) with the entries a carried state
    would have; then the hits of the last pass are that state. With stop, and for triples and above where square is
    allowed, a pass grows the hits from the items, level by level, in the scan that counts them."""
    started = time.time()
    f1, d1 = Level(C.frequent_items(b.data, s)), L.sizes(b.data)
    n_freq = f1.n
    size = {"n_baskets": d1["n_baskets"], "n_bytes": d1["n_bytes"], "avg_items": d1["avg_items"]}
    passes = [L.Pass(o.run, name, 1, n_freq, b.n_items, **size, seconds=time.time() - started)]
    frequent, k, held, steps, before = [f1], 2, None, [], None
    while n_freq >= k and (o.max_k is None or k <= o.max_k):
        started = time.time()
        cand = _candidates(frequent[-1], k, None, None, b.n_items, 1, True, "positional")
        n_cand = cand.n
        if not n_cand:
            break
        summable, sets = _summable(o, cand, False, None, None), None
        if summable and (stop or o.square) and len(steps) == k - 2:
            sets = _sorted_sets(cand)
            steps, before = [*steps, S.step(sets, before, b.n_items)], sets
        if sets and stop:
            fk, hits, entries = _carried(b.data, steps, sets, s, o)[:3]
        elif sets and k > 2:
            rows, hits = S.sums_of(S.carried_probe(b.data, steps, len(sets), keep=False), sets, s)[0], None
            fk = Level.of([x for x, _ in rows], b.data.sparkSession, [n for _, n in rows])
        elif stop is None and summable:
            hits = None
            fk = _summed(b.data, cand, k, s, o, False, None, b.n_items, keep=False)[0]
        else:
            hits, _ = _hits(b.data, cand, k, Options(counting=o.counting, reduction="none", mode=o.mode), False, None, None, b.n_items)
            fk, entries = Level(S.supports(hits, s)), hits.agg(F.coalesce(F.sum(F.size("hits")), F.lit(0)).alias("n")).first()["n"] if stop else 0
            hits = Held(hits, named=True)
        n_freq = fk.n
        frequent.append(fk)
        passes.append(L.Pass(o.run, name, k, n_freq, n_cand, **size, seconds=time.time() - started))
        k += 1
        if stop and stop(k - 1, entries + b.n_baskets):
            held = hits
            break
    return MiningResult(_union(frequent, b.data), passes, {1: b.data}, b), held, k


def level_wise(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """Baseline: join, prune and count over the whole database in every pass; candidates in a trie, unless square is
    asked for, which also grows larger sets from pairs (Options(square=True) is the default of all methods: set it
    False for the structure as published)."""
    return _level_wise(b, s, o, "level_wise")[0]


def _grown(held: DataFrame, k: int) -> DataFrame:
    """(basket_id, itemset): k-sets both of whose generating (k-1)-sets are held."""
    pairs = held.select("basket_id", "hits", F.posexplode("hits").alias("i", "h"))
    same = (lambda g, h: F.lit(True)) if k == 2 else (lambda g, h: F.slice(g, 1, k - 2) == F.slice(h, 1, k - 2))
    rest = F.filter(F.slice("hits", F.col("i") + 2, F.size("hits")), lambda g: same(g, F.col("h")))
    return pairs.select("basket_id", F.explode(F.transform(rest, lambda g: F.concat("h", F.slice(g, k - 1, 1)))).alias("itemset"))


def _tid_rest(b: Baskets, s: int, o: Options, frequent: list[Level], passes: list[L.Pass], held: Held, k: int, name: str, reduced=None) -> MiningResult:
    """From level k on, carry (basket, candidates held) and read no items. A basket's next hits come from its own
    hits alone, so a pass is one scan; candidates beyond BROADCAST_CANDIDATES are joined."""
    while o.max_k is None or k <= o.max_k:
        started = time.time()
        cand = _candidates(frequent[-1], k, None, None, b.n_items, 1, True, "positional")
        n_cand = cand.n
        if not n_cand:
            break
        if n_cand <= S.BROADCAST_CANDIDATES:
            sets = _sorted_sets(cand)
            if held.named:
                generators = sorted({g for c in sets for g in (c[:-1], c[:-2] + c[-1:])})
                held = Held(S.placed(held.data, generators), generators)
            fk, held, entries, n_baskets = _carried(held.data, [S.step(sets, held.sets, b.n_items)], sets, s, o)
        else:
            hits = held.data if held.named else S.unplaced(held.data, held.sets)
            held = Held(materialize(S.gather(_grown(hits, k).join(C.checked(cand.df), "itemset", "left_semi")), o.mode), named=True)
            fk = Level(S.supports(held.data, s))
            n_baskets, entries = held.data.agg(F.count("*"), F.coalesce(F.sum(F.size("hits")), F.lit(0))).first()
        n_freq = fk.n
        frequent.append(fk)
        passes.append(L.Pass(o.run, name, k, n_freq, n_cand, n_baskets=n_baskets, state=entries, seconds=time.time() - started))
        if not n_freq:
            break
        k += 1
    return MiningResult(_union(frequent, b.data), passes, reduced or {1: b.data}, b)


def tid_carrying(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """Baseline: after pass 1 a basket is its hits, items at first."""
    started, name = time.time(), "tid"
    f1, d1 = Level(C.frequent_items(b.data, s)), L.sizes(b.data)
    n_freq = f1.n
    passes = [L.Pass(o.run, name, 1, n_freq, b.n_items, n_baskets=d1["n_baskets"], n_bytes=d1["n_bytes"], avg_items=d1["avg_items"], seconds=time.time() - started)]
    if L.levelwise_pairs(n_freq) <= S.BROADCAST_CANDIDATES:
        return _tid_rest(b, s, o, [f1], passes, Held(b.data), 2, name)
    items = C.checked(f1.df.select(F.col("itemset")[0].alias("item")))
    held = b.data.select("basket_id", F.explode("items").alias("item")).join(items, "item", "left_semi").groupBy("basket_id").agg(F.array_sort(F.collect_list(F.array("item"))).alias("hits"))
    return _tid_rest(b, s, o, [f1], passes, Held(materialize(held, o.mode), named=True), 2, name)


def switch_over(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """Baseline: level-wise first; tid-carrying after the given level, or once the carried state fits the budget and shrank."""
    seen: list[int] = []

    def stop(k: int, entries: int) -> bool:
        seen.append(entries)
        return k >= o.switch if isinstance(o.switch, int) else entries <= o.budget and len(seen) > 1 and entries < seen[-2]

    start, held, k = _level_wise(b, s, o, "switch_over", stop)
    if held is None or not start.passes[-1].n_freq:
        return start
    frequent = [Level(start.levels.filter(F.col("k") == i).select("itemset", "support")) for i in range(1, k)]
    return _tid_rest(b, s, o, frequent, start.passes, held, k, "switch_over")


def naive(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """All observed k-subsets are counted, level by level; a check of the others on small data."""
    frequent, passes, k = [], [], 1
    while o.max_k is None or k <= o.max_k:
        started = time.time()
        fk = Level(b.data.select(F.explode(k_subsets("items", k)).alias("itemset")).groupBy("itemset").agg(F.count("*").alias("support")).filter(F.col("support") >= s))
        n = fk.n
        if not n:
            break
        frequent.append(fk)
        passes.append(L.Pass(o.run, "naive", k, n, n, n_baskets=b.n_baskets, seconds=time.time() - started))
        k += 1
    return MiningResult(_union(frequent, b.data), passes, {1: b.data}, b)


def pattern_growth(b: Baskets, s: int, o: Options = Options()) -> MiningResult:  # noqa: B008
    """Spark's own pattern growth on the same baskets, as an independent check."""
    from pyspark.ml.fpm import FPGrowth

    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (s - 0.5) / max(1, b.n_baskets))).fit(b.data)
    levels = model.freqItemsets.select(F.size("items").alias("k"), F.array_sort("items").alias("itemset"), F.col("freq").alias("support"))
    return MiningResult(levels.filter(F.col("k") <= o.max_k) if o.max_k else levels, [], {1: b.data}, b)


METHODS = {"bucket": bucket_miner, "level_wise": level_wise, "tid": tid_carrying, "switch_over": switch_over, "naive": naive, "pattern_growth": pattern_growth}


def mine(baskets: Baskets, min_support: int | str, method: str = "bucket", **opts) -> MiningResult:
    """Frequent sets with min_support baskets (a number) or that share of them (a decimal string)."""
    s = baskets.support(min_support) if isinstance(min_support, str) else max(1, min_support)
    return METHODS[method](baskets, s, Options(**opts))
