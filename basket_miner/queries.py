"""The registered queries over the given tables, and their SQL twins where SQL can express them."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as Q
from .functions.columns import k_subsets
from .operators import baskets as A
from .operators import buckets as B
from .operators import candidates as C
from .operators import counting as S
from .operators import rules as R
from .operators import trimming as T
from .operators.storage import shared_folder
from .plans import ledger as L
from .plans import workloads as W
from .plans.miners import INFINITE, Baskets
from .sources import synth
from .streaming import events as E

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        ORACLES[name] = oracle


def rows(spark: SparkSession, data: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)


# --- thresholds that discriminate on each view ------------------------------------------------
SUPPORT = {"b1": "0.002", "b2": "0.025", "b3": "0.0002", "b4": "0.55", "b5": "0.12", "b6": "0.02", "b7": "0.0075", "b8": "0.6", "b9": "0.9", "b10": "0.5", "b11": "0.0015", "b12": "0.0075", "b13": "0.0075", "b14": "0.3"}
BUCKETS = {"b1": 8192, "b2": 512, "b3": 1 << 21, "b4": 512, "b6": 16, "b7": 1 << 22}
SWEEP = [8192, 4096, 2048, 1024, 512]


def text_sets(b: Baskets, sets: DataFrame) -> DataFrame:
    return A.decode(sets, b.dictionary)


# --- baskets ---------------------------------------------------------------------------------

def basket_sizes(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    return A.with_item_count(b.data).select(F.col("basket_id").cast("string").alias("basket_id"), F.col("n_items").cast("long").alias("n_items"))


for view in ("b1", "b2", "b4", "b6", "b7"):
    add(f"basket_sizes_{view}", partial(basket_sizes, view), f"with v as ({Q.VIEWS[view]}) select cast(b as varchar) as basket_id, count(*) as n_items from v group by b")


def size_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.baskets(spark, sf_dir, "b1").data.groupBy(F.size("items").cast("long").alias("n_items")).agg(F.count("*").alias("n_baskets"))


add("basket_size_histogram", size_histogram, f"with v as ({Q.VIEWS['b1']}) select n_items, count(*) as n_baskets from (select b, count(*) as n_items from v group by b) group by n_items")


def dictionary(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counted from the given tables, not taken from the session's view."""
    return A.item_dictionary(W.VIEWS[view](spark, sf_dir)).select(F.col("item_rank").cast("long").alias("item_rank"), F.col("item").cast("string").alias("item"), "support")


for view in ("b2", "b7", "b11"):
    add(f"item_dictionary_{view}", partial(dictionary, view), Q.base(view) + "\nselect r as item_rank, cast(i as varchar) as item, c as support from rk")

EMITTING = ("b1", "b2", "b3", "b4", "b5", "b6", "b7")


def emissions(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = [L.pair_emissions(W.baskets(spark, sf_dir, v).data).select(F.lit(v).alias("view"), "n_pairs") for v in EMITTING]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


add("pair_emissions_total", emissions, "\nunion all ".join(f"select '{v}' as view, cast(sum(n * (n - 1) / 2) as bigint) as n_pairs from (select count(*) as n from ({Q.VIEWS[v]}) group by b)" for v in EMITTING))


# --- pass 1 and bucket tables ----------------------------------------------------------------

def freq_items(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    return text_sets(b, C.frequent_items(b.data, b.support(SUPPORT[view]))).select("itemset", "support")


for view in ("b1", "b2", "b3", "b6", "b7", "b9", "b10"):
    add(f"freq_items_{view}", partial(freq_items, view), Q.frequent(view, SUPPORT[view], 1))


def pair_buckets(view: str, dense: bool, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    return B.bucket_table(b.data, b.n_items, BUCKETS[view], dense=dense).select(F.col("bucket").cast("long").alias("bucket"), F.col("hits").cast("long").alias("hits"))


def fused_buckets(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    return B.fused_first_pass(b.data, b.n_items, BUCKETS[view]).select("kind", "key", "hits")


def live_ids(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Live buckets in words of the bitmap: rows and set bits of each."""
    b = W.baskets(spark, sf_dir, view)
    table = B.bucket_table(b.data, b.n_items, BUCKETS[view])
    return B.live_bitmap(table, b.support(SUPPORT[view])).select(F.col("bucket_no").cast("long").alias("bucket_no"), F.bitmap_count("bits").cast("long").alias("n_live"))


def live_list(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    return B.live_buckets(B.bucket_table(b.data, b.n_items, BUCKETS[view]), b.support(SUPPORT[view])).select(F.col("bucket").cast("long").alias("bucket"))


for view in ("b1", "b2"):
    m = BUCKETS[view]
    add(f"pair_buckets_{view}", partial(pair_buckets, view, False), f"{Q.base(view)},\n{Q.buckets(m)}\nselect cast(bucket as bigint) as bucket, hits from h")
    add(f"pair_buckets_dense_{view}", partial(pair_buckets, view, True), ORACLES[f"pair_buckets_{view}"])
    add(f"fused_first_pass_{view}", partial(fused_buckets, view), f"{Q.base(view)},\n{Q.buckets(m)}\nselect 0 as kind, r as key, c as hits from rk union all select 1, cast(bucket as bigint), hits from h")
    add(f"live_buckets_{view}", partial(live_list, view), f"{Q.base(view, SUPPORT[view])},\n{Q.buckets(m)}\nselect cast(bucket as bigint) as bucket from h where hits >= (select s from t)")
    add(f"live_bitmap_{view}", partial(live_ids, view), f"{Q.base(view, SUPPORT[view])},\n{Q.buckets(m)}\nselect cast(bucket // 32768 + 1 as bigint) as bucket_no, count(*) as n_live from h where hits >= (select s from t) group by 1")


def alpha_by_m(view: str, sizes: list[int], spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    s, out = b.support(SUPPORT[view]), None
    for m in sizes:
        one = L.bucket_stats(B.bucket_table(b.data, b.n_items, m), s).select(F.lit(m).cast("long").alias("m"), "n_live", "live_hits", "all_hits")
        out = one if out is None else out.unionByName(one)
    return out


ALPHA = {"b1": SWEEP, "b7": [1 << 22, 1 << 18, 1 << 14, 1 << 12]}
for view, sizes in ALPHA.items():
    add(f"alpha_by_m_{view}", partial(alpha_by_m, view, sizes), "\nunion all ".join(
        f"select * from ({Q.base(view, SUPPORT[view])},\n{Q.buckets(m)}\nselect cast({m} as bigint) as m, count_if(hits >= (select s from t)) as n_live, cast(coalesce(sum(hits) filter (hits >= (select s from t)), 0) as bigint) as live_hits, cast(sum(hits) as bigint) as all_hits from h)" for m in sizes))


def collisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, "b1")
    out = B.bucket_load(b.data.select(F.explode(k_subsets("items", 2)).alias("itemset")), b.n_items, 1024)
    return out.select(F.col("bucket").cast("long").alias("bucket"), F.col("hits").cast("long").alias("hits"), F.col("collisions").cast("long").alias("collisions"))


add("bucket_collisions_b1", collisions, f"{Q.base('b1')}\nselect cast(bucket as bigint) as bucket, cast(sum(n) as bigint) as hits, count(*) as collisions from (select (x.r * (select items from t) + y.r) % 1024 as bucket, count(*) as n from e x join e y on x.b = y.b and x.r < y.r group by x.r, y.r, 1) group by bucket")


# --- candidates ------------------------------------------------------------------------------

def pair_candidates(view: str, bucketed: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    s = b.support(SUPPORT[view])
    f1 = C.frequent_items(b.data, s)
    if bucketed == "no":
        return text_sets(b, C.join_candidates(f1, 2)).select("itemset")
    m = BUCKETS[view]
    live = B.live_buckets(B.bucket_table(b.data, b.n_items, m), s)
    c = C.observed_pairs(b.data, f1, live, b.n_items, m) if bucketed == "observed" else C.bucket_candidates(f1, live, 2, b.n_items, m)
    return text_sets(b, c).select("itemset")


for view in ("b1", "b2"):
    add(f"pairs_levelwise_{view}", partial(pair_candidates, view, "no"), Q.levels(view, SUPPORT[view], 1) + f",\n{Q.candidate_ctes(2)}\n" + Q.named("ck2", 2, ""))
for view in ("b1", "b2", "b7"):
    add(f"pairs_bucketed_{view}", partial(pair_candidates, view, "yes"), Q.pairs(view, SUPPORT[view], BUCKETS[view]) + "\n" + Q.named("c2", 2, ""))
add("pairs_observed_b2", partial(pair_candidates, "b2", "observed"), Q.pairs("b2", SUPPORT["b2"], BUCKETS["b2"]) + ",\no2 as (select r1, r2 from c2 where (r1, r2) in (select x.r, y.r from e x join e y on x.b = y.b and x.r < y.r))\n" + Q.named("o2", 2, ""))


def c2_reduction(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, "b1")
    return rows(spark, W.reduction(b, b.support(SUPPORT["b1"]), SWEEP), "m long, n_levelwise long, n_c2 long")


add("c2_reduction_b1", c2_reduction, "\nunion all ".join(f"select * from ({Q.pairs('b1', SUPPORT['b1'], m)}\nselect cast({m} as bigint) as m, (select count(*) * (count(*) - 1) // 2 from f1) as n_levelwise, (select count(*) from c2) as n_c2)" for m in SWEEP))


def triple_candidates(view: str, support: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, view, support)
    f2 = r.levels.filter("k = 2").select("itemset")
    return text_sets(r.baskets, C.generate(f2, 3)).select("itemset")


for view, support in (("b2", "0.003"), ("b7", SUPPORT["b7"])):
    add(f"triples_candidates_{view}", partial(triple_candidates, view, support), Q.levels(view, support, 2) + f",\n{Q.candidate_ctes(3)}\n" + Q.named("ck3", 3, ""))


# --- counting and mining ---------------------------------------------------------------------

def level(view: str, support: str, k: int, method: str, opts: dict, spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, view, support, method, **opts)
    return text_sets(r.baskets, r.levels.filter(F.col("k") == k)).select("itemset", "support")


def every_level(view: str, support: str, method: str, opts: dict, spark: SparkSession, sf_dir: str) -> DataFrame:
    return W.mined(spark, sf_dir, view, support, method, **opts).decoded()


METHODS = ("bucket", "level_wise", "tid", "switch_over")
for view in ("b1", "b2", "b6"):
    for method in METHODS:
        add(f"freq_pairs_{method}_{view}", partial(level, view, SUPPORT[view], 2, method, {}), Q.frequent(view, SUPPORT[view], 2))
for view in ("b3", "b4", "b5", "b11", "b14"):
    add(f"freq_pairs_bucket_{view}", partial(level, view, SUPPORT[view], 2, "bucket", {"max_k": 2}), Q.frequent(view, SUPPORT[view], 2))
add("freq_pairs_bucket_b8", partial(level, "b8", SUPPORT["b8"], 2, "bucket", {"max_k": 2, "m": 1 << 16}), Q.frequent("b8", SUPPORT["b8"], 2))
add("freq_pairs_bucket_b9", partial(level, "b9", SUPPORT["b9"], 2, "bucket", {"max_k": 2, "m": 1 << 16}), Q.frequent("b9", SUPPORT["b9"], 2))
add("freq_pairs_bucket_b10", partial(level, "b10", SUPPORT["b10"], 2, "bucket", {"max_k": 2, "m": 1 << 16}), Q.frequent("b10", SUPPORT["b10"], 2))
for method in METHODS:
    add(f"freq_triples_{method}_b2", partial(level, "b2", "0.003", 3, method, {}), Q.frequent("b2", "0.003", 3))
add("freq_triples_bucket_b7", partial(level, "b7", SUPPORT["b7"], 3, "bucket", {}), Q.frequent("b7", SUPPORT["b7"], 3))
for view, support, k in (("b6", SUPPORT["b6"], 4), ("b2", "0.003", 3), ("b7", SUPPORT["b7"], 6)):
    add(f"freq_all_levels_{view}", partial(every_level, view, support, "bucket", {}), Q.all_levels(view, support, k))

VARIANTS = {
    "no_main_phase": {"phase_threshold": INFINITE}, "always_bucket": {"phase_threshold": 1, "max_bucket_level": None}, "bucket_coverage": {"coverage_test": "bucket", "max_bucket_level": None},
    "tid_tail": {"tail": "tid"}, "weak_only": {"reduction": "weak"}, "no_reduction": {"reduction": "none"}, "trim_only": {"reduction": "keep_small"}, "no_prune": {"subset_prune": False},
    "few_buckets": {"m": 64}, "mixed_hash": {"bucket_kind": "mixed"}, "native": {"counting": "subset_probe", "first_pass": "native"}, "discard_only": {"reduction": "discard_only"},
    "trie_only": {"square": False},
}
for name, opts in VARIANTS.items():
    add(f"miner_{name}_b6", partial(every_level, "b6", SUPPORT["b6"], "bucket", opts), Q.all_levels("b6", SUPPORT["b6"], 4))
    if name not in ("native", "mixed_hash", "bucket_coverage"):  # these go by expressions, which takes minutes on 9,454 candidates
        add(f"miner_{name}_b2", partial(every_level, "b2", "0.003", "bucket", {"m": BUCKETS["b2"]} | opts), Q.all_levels("b2", "0.003", 3))
#: The main miner with tables for triples and above, and all baselines, on the widest view that is mined to the end.
add("miner_always_bucket_b7", partial(every_level, "b7", SUPPORT["b7"], "bucket", {"m": BUCKETS["b7"], "max_bucket_level": None}), Q.all_levels("b7", SUPPORT["b7"], 6))
for method in ("level_wise", "tid", "switch_over"):
    add(f"miner_{method}_b7", partial(every_level, "b7", SUPPORT["b7"], method, {}), Q.all_levels("b7", SUPPORT["b7"], 6))
for method in ("level_wise", "tid", "switch_over", "naive", "pattern_growth"):
    add(f"miner_{method}_b6", partial(every_level, "b6", SUPPORT["b6"], method, {}), Q.all_levels("b6", SUPPORT["b6"], 4))


def counted(strategy: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, "b2")
    s = b.support(SUPPORT["b2"])
    cand = C.join_candidates(C.frequent_items(b.data, s), 2)
    found, _ = S.count_support(b.data, cand, 2, s, strategy)
    return text_sets(b, found).select("itemset", "support")


for strategy in S.STRATEGIES:
    add(f"count_{strategy}_b2", partial(counted, strategy), Q.frequent("b2", SUPPORT["b2"], 2))


# --- reduction -------------------------------------------------------------------------------

def next_database(view: str, coverage: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, view)
    s, m = b.support(SUPPORT[view]), BUCKETS[view]
    live = B.live_buckets(B.bucket_table(b.data, b.n_items, m), s)
    cand = C.bucket_candidates(C.frequent_items(b.data, s), live, 2, b.n_items, m)
    hits = S.gather(S.matches(b.data, cand, 2))
    d3 = T.reduce_baskets(hits, 2, coverage != "weak", (live, b.n_items, m) if coverage == "bucket" else None)
    out = d3.select(F.col("basket_id").cast("string").alias("basket_id"), F.col("items").alias("itemset"))
    return A.decode(out, b.dictionary).withColumnRenamed("itemset", "items")


for view in ("b1", "b2"):
    add(f"weak_trim_d3_{view}", partial(next_database, view, "weak"), Q.d3_rows(view, SUPPORT[view], BUCKETS[view], False))
    add(f"coverage_trim_d3_candidate_{view}", partial(next_database, view, "candidate"), Q.d3_rows(view, SUPPORT[view], BUCKETS[view]))
    add(f"coverage_trim_d3_bucket_{view}", partial(next_database, view, "bucket"), Q.d3_rows(view, SUPPORT[view], BUCKETS[view]))


def d3_ledger(view: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    d3 = W.mined(spark, sf_dir, view, SUPPORT[view], "bucket", m=BUCKETS[view]).database(3)
    return d3.agg(F.count("*").alias("n_baskets"), F.coalesce(F.sum(F.size("items")), F.lit(0)).cast("long").alias("n_items"), F.coalesce(F.sum(4 * (2 + F.size("items"))), F.lit(0)).cast("long").alias("n_bytes"))


for view in ("b1", "b2", "b7"):
    add(f"d3_ledger_{view}", partial(d3_ledger, view), Q.reduced(view, SUPPORT[view], BUCKETS[view]) + "\nselect count(distinct b) as n_baskets, count(*) as n_items, cast(8 * count(distinct b) + 4 * count(*) as bigint) as n_bytes from d3")


def case_b(spark: SparkSession, sf_dir: str) -> DataFrame:
    d3 = W.mined(spark, sf_dir, "b2", SUPPORT["b2"], "bucket", m=BUCKETS["b2"], reduction="keep_small").database(3, True)
    return d3.agg(F.count("*").alias("n_baskets"), F.sum(F.size("items")).cast("long").alias("n_items"))


add("case_b_d3_b2", case_b, Q.pairs("b2", SUPPORT["b2"], BUCKETS["b2"]) + """,
hits as materialized (select x.b, x.r as r1, y.r as r2 from e x join e y on x.b = y.b and x.r < y.r where (x.r, y.r) in (select r1, r2 from c2)),
occ as (select b, r from (select b, r1 as r from hits union all select b, r2 from hits) group by b, r having count(*) >= 2)
select (select n from t) as n_baskets, count(*) as n_items from occ""")


LAST = 4  # databases D[1] to D[4]


def pass_databases(view: str, support: str, case: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Baskets and items of the database of each pass, with small baskets discarded (A) or kept (B)."""
    r = W.mined(spark, sf_dir, view, support, "bucket", m=BUCKETS[view], reduction="full" if case == "A" else "keep_small", databases=LAST)
    out = None
    for k in range(1, LAST + 1):
        one = r.database(k, case == "B").agg(F.lit(k).alias("k"), F.count("*").alias("n_baskets"), F.coalesce(F.sum(F.size("items")), F.lit(0)).cast("long").alias("n_items"))
        out = one if out is None else out.unionByName(one)
    return out


def pass_databases_sql(view: str, support: str, case: str) -> str:
    m = BUCKETS[view]
    q = Q.levels(view, support, LAST - 1) + f",\n{Q.buckets(m)},\nlive as (select bucket from h where hits >= (select s from t)),\nc2 as materialized (select x.r1, y.r1 as r2 from f1 x join f1 y on x.r1 < y.r1 where (x.r1 * (select items from t) + y.r1) % {m} in (select bucket from live))"
    if case == "A":
        q += Q.reduced(view, support, m)[len(Q.pairs(view, support, m)):]
    else:
        q += ",\nhits as materialized (select x.b, x.r as r1, y.r as r2 from e x join e y on x.b = y.b and x.r < y.r where (x.r, y.r) in (select r1, r2 from c2)),\nd3 as materialized (select b, r from (select b, r1 as r from hits union all select b, r2 from hits) group by b, r having count(*) >= 2)"
    for k in range(3, LAST):
        own = " ".join(f"join d{k} x{j} on x{j}.b = x1.b and x{j}.r > x{j - 1}.r" for j in range(2, k + 1))
        names = ", ".join(f"x{j}.r as r{j}" for j in range(1, k + 1))
        q += f",\n{Q.candidate_ctes(k)},\nh{k} as materialized (select * from (select x1.b, {names} from d{k} x1 {own}) where ({Q.cols(k)}) in (select {Q.cols(k)} from ck{k})),\no{k} as (select b, r from (select b, unnest([{Q.cols(k)}]) as r from h{k}) group by b, r having count(*) >= {k}),\n"
        q += f"d{k + 1} as materialized (select b, r from o{k}" + (f" where b in (select b from o{k} group by b having count(*) > {k})" if case == "A" else "") + ")"
    rows_of = lambda k: "e" if k < 3 else f"d{k}"
    baskets = lambda k: f"count(distinct b) from {rows_of(k)}" if case == "A" or k < 3 else "n from t"
    return q + "\n" + "\nunion all ".join(f"select {k} as k, (select {baskets(k)}) as n_baskets, (select count(*) from {rows_of(k)}) as n_items" for k in range(1, LAST + 1))


for view, support in (("b2", "0.003"), ("b7", SUPPORT["b7"])):
    for case in ("A", "B"):
        add(f"pass_databases_{case.lower()}_{view}", partial(pass_databases, view, support, case), pass_databases_sql(view, support, case))


def trim_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The occurrence and coverage trims side by side, of each order's brands with its candidate pairs; empty where nothing is left."""
    b, m = Baskets.of(W.VIEWS["b2"](spark, sf_dir)), BUCKETS["b2"]  # from the given tables, not the session's view
    s = b.support(SUPPORT["b2"])
    cand = C.bucket_candidates(C.frequent_items(b.data, s), B.live_buckets(B.bucket_table(b.data, b.n_items, m), s), 2, b.n_items, m)
    weak = T.drop_small(T.weak_trim(S.gather(S.matches(b.data, cand, 2)), 2), 2)
    sides = weak.select("basket_id", F.lit("weak").alias("side"), F.col("items").alias("itemset")).unionByName(
        T.drop_small(T.coverage_trim(weak, 2), 2).select("basket_id", F.lit("covered").alias("side"), F.col("items").alias("itemset")))
    one = lambda side: F.coalesce(F.max(F.when(F.col("side") == side, F.col("itemset"))), F.lit("")).alias(side)
    return A.decode(sides, b.dictionary).groupBy("basket_id").agg(one("weak"), one("covered")).select(F.col("basket_id").cast("string").alias("basket_id"), "weak", "covered")


add("trim_example", trim_example, Q.reduced("b2", SUPPORT["b2"], BUCKETS["b2"]) + """
select cast(b as varchar) as basket_id, string_agg(i, '|' order by r) as weak, coalesce(string_agg(i, '|' order by r) filter (kept), '') as covered
from (select w.b, w.r, rk.i, d3.r is not null as kept from weak w join rk using (r) left join d3 on d3.b = w.b and d3.r = w.r) group by b""")


# --- ledgers ---------------------------------------------------------------------------------

def sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    b = W.baskets(spark, sf_dir, "b1")
    data = [r[:9] for r in W.bucket_sweep(b, b.support(SUPPORT["b1"]), SWEEP)]
    return rows(spark, data, "m int, n_f1 long, n_live long, n_c2 long, n_f2 long, live_hits long, all_hits long, d3_baskets long, d3_bytes long")


add("table2_sweep_b1", sweep, Q.sweep("b1", SUPPORT["b1"], SWEEP))


def passes(view: str, support: str, m: int, spark: SparkSession, sf_dir: str) -> DataFrame:
    out = [p for method, opts in (("bucket", {"m": m}), ("level_wise", {}), ("tid", {}), ("switch_over", {})) for p in W.mined(spark, sf_dir, view, support, method, **opts).passes if p.k > 1]
    return L.frame(spark, out).select("method", "k", "n_freq", "n_cand")


def passes_sql(view: str, support: str, m: int, k: int) -> str:
    num, den = Q.share(support)
    q = Q.levels(view, support, k) + f",\n{Q.buckets(m)},\nlive as (select bucket from h where hits >= (select s from t)),\nc2 as (select x.r1, y.r1 as r2 from f1 x join f1 y on x.r1 < y.r1 where (x.r1 * (select items from t) + y.r1) % {m} in (select bucket from live))"
    for j in range(2, k + 1):
        q += f",\n{Q.candidate_ctes(j)}"
    parts = []
    for method in METHODS:
        for j in range(2, k + 1):
            source = "c2" if method == "bucket" and j == 2 else f"ck{j}"
            parts.append(f"select '{method}' as method, {j} as k, (select count(*) from f{j}) as n_freq, (select count(*) from {source}) as n_cand where (select count(*) from {source}) > 0")
    return q + "\n" + "\nunion all ".join(parts)


for view, support, k in (("b6", SUPPORT["b6"], 4), ("b2", "0.003", 4), ("b7", SUPPORT["b7"], 6)):
    add(f"table3_passes_{view}", partial(passes, view, support, BUCKETS[view]), passes_sql(view, support, BUCKETS[view], k))

LADDER = ("b13", "b2", "b1", "b11", "b12", "b3")


def ladder(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = []
    for v in LADDER:
        b = W.baskets(spark, sf_dir, v)
        data.append((v, b.n_items, C.frequent_items(b.data, b.support("0.0075")).count()))
    return rows(spark, data, "view string, n_items long, n_f1 long")


add("n_ladder_f1", ladder, "\nunion all ".join(f"select * from ({Q.levels(v, '0.0075', 1)}\nselect '{v}' as view, (select items from t) as n_items, (select count(*) from f1) as n_f1)" for v in LADDER))
SUPPORTS = ("0.02", "0.0225", "0.025", "0.0275")


def supports(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = [(f, p.k, p.n_freq) for f in SUPPORTS for p in W.mined(spark, sf_dir, "b2", f).passes if p.n_freq and p.k <= 2]
    return rows(spark, data, "support string, k int, n_sets long")


add("support_sweep_counts_b2", supports, "\nunion all ".join(f"select * from ({Q.levels('b2', f, 2)}\nselect '{f}' as support, 1 as k, count(*) as n_sets from f1 union all select '{f}', 2, count(*) from f2) where n_sets > 0" for f in SUPPORTS))


# --- rules -----------------------------------------------------------------------------------

def rule_rows(view: str, support: str, confidence: str, consequent: int | None, spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, view, support)
    found = R.association_rules(r.levels, r.baskets.n_baskets, confidence, consequent)
    return _named_rules(r.baskets, found).select("antecedent", "consequent", "n_both", "n_ante", "n_cons")


def _named_rules(b: Baskets, found: DataFrame) -> DataFrame:
    for side in ("antecedent", "consequent"):
        found = A.decode(found.withColumnRenamed(side, "itemset"), b.dictionary).withColumnRenamed("itemset", side)
    return found


def rules_sql(view: str, support: str, k: int, num: int, den: int, single: bool = False) -> str:
    """A rule for each split of each frequent set, by bit masks over its places."""
    q = Q.levels(view, support, k) + ",\nsets as materialized (" + "\nunion all ".join(f"select {j} as k, itemset, support from ({Q.named(f'f{j}', j, 'z.c as support')})" for j in range(1, k + 1)) + ")"
    parts = []
    for j in range(2, k + 1):
        for mask in range(1, (1 << j) - 1):
            inside = [x for x in range(1, j + 1) if mask >> (x - 1) & 1]
            outside = [x for x in range(1, j + 1) if x not in inside]
            if single and len(outside) != 1:
                continue
            part = lambda at: " || '|' || ".join(f"split_part(itemset, '|', {x})" for x in at)
            parts.append(f"select {part(inside)} as antecedent, {part(outside)} as consequent, support as n_both from sets where k = {j}")
    return q + ",\nsplits as (" + "\nunion all ".join(parts) + f")\nselect antecedent, consequent, n_both, a.support as n_ante, c.support as n_cons from splits join sets a on a.itemset = antecedent join sets c on c.itemset = consequent where n_both * {den} >= a.support * {num}"


add("rules_event_b6", partial(rule_rows, "b6", "0.05", "0.5", None), rules_sql("b6", "0.05", 3, 1, 2))
add("rules_brand_b2", partial(rule_rows, "b2", "0.003", "0.18", None), rules_sql("b2", "0.003", 3, 18, 100))
add("rules_single_b7", partial(rule_rows, "b7", SUPPORT["b7"], "0.6", 1), rules_sql("b7", SUPPORT["b7"], 6, 6, 10, True))


def top_rule(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, "b6", "0.05")
    found = R.top_rules(R.association_rules(r.levels, r.baskets.n_baskets, "0", 1), 1)
    return _named_rules(r.baskets, found).select("antecedent", "consequent", "n_both", "n_ante")


add("top_rule_per_antecedent_b6", top_rule, f"select antecedent, consequent, n_both, n_ante from ({rules_sql('b6', '0.05', 3, 0, 1, True)}) qualify row_number() over (partition by antecedent order by n_both / n_ante desc, consequent) = 1")


def summary(view: str, support: str, kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, view, support)
    found = R.maximal(r.levels) if kind == "maximal" else R.closed(r.levels)
    return A.decode(found, r.baskets.dictionary).select("k", "itemset", "support")


def summary_sql(view: str, support: str, k: int, kind: str) -> str:
    q, parts = Q.levels(view, support, k), []
    for j in range(1, k + 1):
        keep = "true"
        if j < k:
            drops = [[x for x in range(1, j + 2) if x != gone] for gone in range(1, j + 2)]
            tests = [" and ".join(f"u.r{x} = z.r{y}" for y, x in enumerate(d, 1)) for d in drops]
            same = " and u.c = z.c" if kind == "closed" else ""
            keep = f"not exists (select 1 from f{j + 1} u where ({' or '.join(f'({x})' for x in tests)}){same})"
        parts.append(f"select {j} as k, itemset, support from ({Q.named(f'(select * from f{j} z where {keep})', j, 'z.c as support')})")
    return q + "\n" + "\nunion all ".join(parts)


for kind in ("maximal", "closed"):
    for view, support, k in (("b6", SUPPORT["b6"], 4), ("b2", "0.003", 3)):
        add(f"{kind}_sets_{view}", partial(summary, view, support, kind), summary_sql(view, support, k, kind))


def recommend(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, "b6", "0.05")
    rules = R.association_rules(r.levels, r.baskets.n_baskets, "0.3", 1)
    out = R.recommend(r.baskets.data, rules)
    return out.join(r.baskets.dictionary.select(F.col("item_rank").alias("item"), F.col("item").alias("name")), "item").select(F.col("basket_id"), F.col("name").alias("item"), F.round(F.col("confidence").cast("double"), 5).alias("confidence"))


add("recommend_events_b6", recommend, f"with rules as materialized ({rules_sql('b6', '0.05', 3, 3, 10, True)}), v as materialized ({Q.VIEWS['b6']}),\nneed as (select antecedent, consequent, n_both / n_ante as confidence, unnest(string_split(antecedent, '|')) as i, len(string_split(antecedent, '|')) as n from rules),\nmet as (select b, antecedent, consequent, confidence from need join v using (i) group by b, antecedent, consequent, confidence, n having count(*) = n)\nselect b as basket_id, consequent as item, round(max(round(confidence, 6)), 5) as confidence from met where (b, consequent) not in (select b, i from v) group by b, consequent")


# --- relational surface ----------------------------------------------------------------------

def regional(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    t = partial(W.table, spark, sf_dir)
    star = (
        t("lineitem").select("l_orderkey", "l_partkey").join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t("customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
        .select("r_name", "n_name", "p_brand", "l_orderkey").distinct()
    )
    if kind == "rollup":
        grouped = star.rollup("r_name", "n_name")
    elif kind == "cube":
        grouped = star.cube("r_name", "p_brand")
    else:
        return star.groupingSets([["r_name"], ["p_brand"], []], "r_name", "p_brand").agg(F.count_distinct("l_orderkey").alias("n_orders")).select("r_name", "p_brand", "n_orders")
    keys = ["r_name", "n_name"] if kind == "rollup" else ["r_name", "p_brand"]
    return grouped.agg(F.count_distinct("l_orderkey").alias("n_orders")).select(*keys, "n_orders")


STAR = f"select distinct r_name, n_name, p_brand, l_orderkey from {Q.LINES} join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"
add("rollup_support_by_region", partial(regional, "rollup"), f"select r_name, n_name, count(distinct l_orderkey) as n_orders from ({STAR}) group by rollup (r_name, n_name)")
add("cube_support_by_region_brand", partial(regional, "cube"), f"select r_name, p_brand, count(distinct l_orderkey) as n_orders from ({STAR}) group by cube (r_name, p_brand)")
add("grouping_sets_support", partial(regional, "sets"), f"select r_name, p_brand, count(distinct l_orderkey) as n_orders from ({STAR}) group by grouping sets ((r_name), (p_brand), ())")


def rolling(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = partial(W.table, spark, sf_dir)
    daily = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey")).select("p_brand", F.to_date("o_orderdate").alias("day"), "l_orderkey").distinct().groupBy("p_brand", "day").agg(F.count("*").alias("n"))
    order = Window.partitionBy("p_brand").orderBy(F.unix_date("day")).rangeBetween(-29, 0)  # a brand's days, at most one row a day
    return daily.select("p_brand", F.col("day").cast("string").alias("day"), F.sum("n").over(order).alias("n_30d"))


add("rolling_30d_brand_support", rolling, f"select p_brand, cast(day as varchar) as day, cast(sum(n) over (partition by p_brand order by day range between interval 29 days preceding and current row) as bigint) as n_30d from (select p_brand, cast(o_orderdate as date) as day, count(distinct l_orderkey) as n from {Q.LINES} join orders on l_orderkey = o_orderkey group by 1, 2)")


def item_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = A.item_dictionary(W.VIEWS["b2"](spark, sf_dir))  # from the given tables, not the session's view
    order = Window.orderBy(F.desc("support"), "item")  # the dictionary of 25 brands
    return d.select("item", "support", F.row_number().over(order).alias("place"), F.rank().over(Window.orderBy(F.desc("support"))).alias("by_rank"), F.dense_rank().over(Window.orderBy(F.desc("support"))).alias("by_dense_rank"), F.ntile(4).over(order).alias("quarter"))


add("item_rank_b2", item_rank, Q.base("b2") + "\nselect i as item, c as support, cast(row_number() over (order by c desc, i) as int) as place, cast(rank() over (order by c desc) as int) as by_rank, cast(dense_rank() over (order by c desc) as int) as by_dense_rank, cast(ntile(4) over (order by c desc, i) as int) as quarter from rk")


def set_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    low, high = (W.mined(spark, sf_dir, "b2", f).decoded().filter("k = 2").select("itemset") for f in ("0.0225", "0.025"))
    return low.exceptAll(high)


add("except_between_supports", set_difference, f"select itemset from ({Q.frequent('b2', '0.0225', 2)}) except select itemset from ({Q.frequent('b2', '0.025', 2)})")


def set_intersection(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = W.mined(spark, sf_dir, "b2", "0.025", "bucket").decoded().select("k", "itemset", "support")
    b = W.mined(spark, sf_dir, "b2", "0.025", "level_wise").decoded().select("k", "itemset", "support")
    return a.intersect(b)


add("intersect_methods_b2", set_intersection, Q.all_levels("b2", "0.025", 2))


def miner_difference(spark: SparkSession, sf_dir: str) -> DataFrame:
    a, b = (W.mined(spark, sf_dir, "b6", SUPPORT["b6"], m).decoded() for m in ("bucket", "tid"))
    return R.difference(a, b)


add("difference_of_methods_b6", miner_difference, "select 1 as k, '' as itemset, cast(0 as bigint) as support_a, cast(0 as bigint) as support_b where false")


def dropped(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = W.mined(spark, sf_dir, "b2", SUPPORT["b2"], "bucket", m=BUCKETS["b2"])
    return r.baskets.data.join(r.database(3), "basket_id", "left_anti").select(F.col("basket_id").cast("string").alias("basket_id"))


add("anti_dropped_baskets_b2", dropped, Q.reduced("b2", SUPPORT["b2"], BUCKETS["b2"]) + "\nselect distinct cast(b as varchar) as basket_id from e where b not in (select b from d3)")


def purchase_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = W.table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", "ts")
    bought = ev.filter("event_type = 'purchase'").select(F.col("event_id").alias("basket_id"), F.col("user_id").alias("u"), F.col("ts").alias("at"))
    near = bought.join(ev, (F.col("u") == F.col("user_id")) & (F.col("ts") >= F.col("at") - F.expr("interval 60 minutes")) & (F.col("ts") <= F.col("at")))
    return near.groupBy("basket_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), "|").alias("items"), F.count("*").alias("n_events"))


add("interval_purchase_baskets", purchase_windows, "select p.event_id as basket_id, string_agg(distinct e.event_type, '|' order by e.event_type) as items, count(*) as n_events from events p join events e on e.user_id = p.user_id and e.ts between p.ts - interval 60 minutes and p.ts where p.event_type = 'purchase' group by 1")


def json_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = W.table(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return ev.filter("k is not null").select("user_id", F.concat(F.lit("k"), (F.col("k") % 5).cast("string")).alias("item")).groupBy("item").agg(F.count_distinct("user_id").alias("support"))


add("json_prop_items", json_items, "select 'k' || cast(cast(json_extract_string(props, '$.k') as bigint) % 5 as varchar) as item, count(distinct user_id) as support from events where json_extract_string(props, '$.k') is not null group by 1")


def recent_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = W.table(spark, sf_dir, "events")
    return A.recent(ev, "ts", 7, "2024-01-20 00:00:00").groupBy("event_type").agg(F.count_distinct("user_id").alias("support"))


add("recent_week_items", recent_items, "select event_type, count(distinct user_id) as support from events where ts > timestamp '2024-01-13 00:00:00' and ts <= timestamp '2024-01-20 00:00:00' group by 1")


def labelled_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = W.table(spark, sf_dir, "documents").join(W.table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")
    long = docs.select("quality", "doc_id", F.explode(A.words(F.col("text"))).alias("item"))
    return long.groupBy("quality", "item").agg(F.count_distinct("doc_id").alias("support")).filter("support >= 40")


add("stratified_word_support", labelled_items, f"select quality, w as item, count(distinct doc_id) as support from (select quality, doc_id, unnest({Q.WORDS.format('text')}) as w from documents join labels using (doc_id)) group by 1, 2 having count(distinct doc_id) >= 40")


# --- streams ---------------------------------------------------------------------------------

def stream_folder(spark: SparkSession) -> str:
    """A new folder for a stream's state and tables, where driver and executors see it."""
    return f"{shared_folder(spark)}/streams/{uuid.uuid4().hex}"


def daily_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User-day baskets of a stream, of windows that the watermark has closed."""
    folder = stream_folder(spark)
    got = E.run_to_files(E.tumbling_baskets(E.event_stream(spark, sf_dir)), f"{folder}/table", f"{folder}/checkpoint")
    return got.select("user_id", F.date_format("start", "yyyy-MM-dd").alias("day"), F.array_join("items", "|").alias("items"))


CLOSED = "cast(ts as date) + interval 1 day <= (select max(ts) - interval 1 day from events)"
add("stream_daily_baskets", daily_stream, f"select user_id, cast(cast(ts as date) as varchar) as day, string_agg(distinct event_type, '|' order by event_type) as items from events where {CLOSED} group by 1, cast(ts as date)")


def pair_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pair counts of closed windows, merged batch by batch into a table."""
    folder = stream_folder(spark)
    counters = E.PairCounters(f"{folder}/counts", 1)
    E.each_batch(E.tumbling_baskets(E.event_stream(spark, sf_dir)), counters, f"{folder}/checkpoint")
    return counters.counts(spark)


add("stream_pair_counts", pair_stream, f"with v as (select distinct user_id, cast(ts as date) as day, event_type from events where {CLOSED}) select x.event_type as a, y.event_type as b, count(*) as n from v x join v y on x.user_id = y.user_id and x.day = y.day and x.event_type < y.event_type group by 1, 2")


# --- synthetic data --------------------------------------------------------------------------

def synthetic_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numbers of buckets on 100,000 synthetic baskets of ten items, at 0.75 %: the published setting."""
    b = W.synthetic(spark, 100_000, 10, 4)
    data = [r[:9] for r in W.bucket_sweep(b, b.support("0.0075"), [524_288, 262_144, 131_072, 65_536, 32_768])]
    return rows(spark, data, "m int, n_f1 long, n_live long, n_c2 long, n_f2 long, live_hits long, all_hits long, d3_baskets long, d3_bytes long")


def synthetic_ladder(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent items and sets with 1,000 to 10,000 items, on baskets of three kinds; a tenth of the published baskets (bench-sized runs call the workload)."""
    return rows(spark, [r[:6] for r in W.synthetic_ladder(spark, 10_000)], "kind string, n_items int, n_baskets long, n_f1 long, n_sets long, n_c2 long")


def synthetic_growth(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Baskets and frequent sets as baskets grow."""
    return rows(spark, [r[:2] for r in W.synthetic_scale_up(spark, (10_000, 20_000, 40_000))[0]], "n_baskets long, n_sets long")


def costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What Spark spends on each method, on one view."""
    b = W.baskets(spark, sf_dir, "b2")
    data = [(m, *L.spark_costs(spark, lambda m=m: W.METHODS[m](b, b.support("0.003"), W.Options())).values()) for m in METHODS]
    return rows(spark, data, "method string, stages long, tasks long, input_bytes long, shuffle_write_bytes long, shuffle_read_bytes long, spilled_bytes long, cpu_ns long")


for query in (synthetic_sweep, synthetic_ladder, synthetic_growth):
    add(query.__name__, query)
add("spark_costs_b2", costs)


def synth_shape(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shape of five kinds of synthetic baskets, one basket of each for every customer."""
    keys, out = W.table(spark, sf_dir, "customer").select("c_custkey"), None
    n = keys.count()
    for t, i in ((5, 2), (10, 4), (15, 4), (20, 4), (20, 6)):
        spec = synth.SynthSpec(n_baskets=n, avg_basket=t, avg_pattern=i)
        one = synth.generate_for(keys, spec).agg(F.lit(spec.name).alias("name"), F.count("*").alias("n_baskets"), F.avg("n_items").alias("avg_items"), F.sum(F.col("n_items") * (F.col("n_items") - 1) / 2).cast("long").alias("n_pairs"))
        out = one if out is None else out.unionByName(one)
    return out


add("synth_shape", synth_shape)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All frequent sets of brands over orders, by the bucket-pruned miner."""
    return W.mined(spark, sf_dir, "b2", "0.003").decoded()
