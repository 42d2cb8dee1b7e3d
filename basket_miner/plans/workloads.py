"""Basket views on the given tables, and the experiments run on them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baskets as A
from ..operators import buckets as B
from ..operators import candidates as C
from ..sources import synth
from . import ledger as L
from .miners import METHODS, Baskets, MiningResult, Options


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _lines(spark: SparkSession, sf_dir: str, part: bool = False, orders: bool = False) -> DataFrame:
    out = table(spark, sf_dir, "lineitem")
    if part:
        out = out.join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    if orders:
        out = out.join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return out


def _user_day(spark, sf_dir):
    day = F.concat_ws("-", F.col("user_id").cast("string"), F.to_date("ts").cast("string"))
    return A.pairs(table(spark, sf_dir, "events"), day, "event_type")


def _conversations(spark, sf_dir):
    return table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("basket_id"), F.explode(A.words(F.col("text"))).alias("item")).distinct()


def _pages(spark, sf_dir):
    plain = F.regexp_replace("html", "<[^>]*>", " ")
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("basket_id"), F.explode(A.words(plain)).alias("item"))


#: Long form (basket_id, item) of each view, items distinct within a basket.
VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "b1": lambda s, d: A.pairs(_lines(s, d), "l_orderkey", "l_suppkey"),
    "b2": lambda s, d: A.pairs(_lines(s, d, part=True), "l_orderkey", "p_brand"),
    "b3": lambda s, d: A.pairs(_lines(s, d), "l_orderkey", "l_partkey"),
    "b4": lambda s, d: A.pairs(_lines(s, d, part=True, orders=True), "o_custkey", "p_brand"),
    "b5": lambda s, d: A.pairs(_lines(s, d, orders=True), "o_custkey", "l_suppkey"),
    "b6": _user_day,
    "b7": lambda s, d: A.sentence_pairs(table(s, d, "documents")),
    "b8": lambda s, d: A.document_pairs(table(s, d, "documents"), "en"),
    "b9": _conversations,
    "b10": _pages,
    "b11": lambda s, d: A.pairs(_lines(s, d, part=True), "l_orderkey", A.composite_item("p_brand", "p_type")),
    "b12": lambda s, d: A.pairs(_lines(s, d, part=True), "l_orderkey", A.composite_item("p_brand", "p_size")),
    "b13": lambda s, d: A.pairs(_lines(s, d, part=True), "l_orderkey", "p_type"),
    "b14": lambda s, d: A.pairs(table(s, d, "events"), "user_id", F.concat_ws("@", "event_type", F.hour("ts").cast("string"))),
}

#: Views and runs of the running session; another session's are dropped, as its files may be gone.
_BASKETS: dict[tuple, Baskets] = {}
_RUNS: dict[tuple, MiningResult] = {}


def _own(known: dict, spark: SparkSession) -> dict:
    """known, without entries of other applications."""
    for key in [k for k in known if k[0] != spark.sparkContext.applicationId]:
        del known[key]
    return known


def baskets(spark: SparkSession, sf_dir: str, view: str) -> Baskets:
    """The encoded view; kept for the session, as queries share views."""
    key = (spark.sparkContext.applicationId, sf_dir, view)
    if key not in _own(_BASKETS, spark):
        _BASKETS[key] = Baskets.of(VIEWS[view](spark, sf_dir))
    return _BASKETS[key]


def mined(spark: SparkSession, sf_dir: str, view: str, support: str, method: str = "bucket", **opts) -> MiningResult:
    """A run on a view; kept for the session."""
    key = (spark.sparkContext.applicationId, sf_dir, view, support, method, tuple(sorted(opts.items())))
    if key not in _own(_RUNS, spark):
        b = baskets(spark, sf_dir, view)
        _RUNS[key] = METHODS[method](b, b.support(support), Options(**opts))
    return _RUNS[key]


# --- experiments -----------------------------------------------------------------------------

def bucket_sweep(b: Baskets, s: int, sizes: list[int], o: Options = Options()) -> list[tuple]:  # noqa: B008
    """(m, n_f1, n_live, n_c2, n_f2, live_hits, all_hits, d3_baskets, d3_bytes, seconds) by number of buckets."""
    rows = []
    for m in sizes:
        stat = L.bucket_stats(B.bucket_table(b.data, b.n_items, m), s).first()
        r = METHODS["bucket"](b, s, replace(o, m=m, max_k=2))
        f1, p2 = r.passes[0].n_freq, r.passes[1] if len(r.passes) > 1 else None
        d3 = L.sizes(r.reduced[3]) if 3 in r.reduced else {"n_baskets": 0, "n_bytes": 0}
        rows.append((m, f1, stat["n_live"], p2.n_cand if p2 else 0, p2.n_freq if p2 else 0, stat["live_hits"], stat["all_hits"], d3["n_baskets"], d3["n_bytes"], sum(p.seconds for p in r.passes)))
    return rows


def reduction(b: Baskets, s: int, sizes: list[int]) -> list[tuple[int, int, int]]:
    """(m, level-wise pairs, bucketed pairs)."""
    f1 = C.frequent_items(b.data, s).select("itemset")
    n = f1.count()
    return [(m, L.levelwise_pairs(n), C.generate(f1, 2, B.live_buckets(B.bucket_table(b.data, b.n_items, m), s), b.n_items, m).count()) for m in sizes]


def head_to_head(b: Baskets, s: int, methods: tuple[str, ...] = ("bucket", "level_wise"), o: Options = Options()) -> list[L.Pass]:  # noqa: B008
    """The passes of several methods on one input."""
    return [p for m in methods for p in METHODS[m](b, s, o).passes]


def support_sweep(b: Baskets, supports: list[str], methods: tuple[str, ...] = ("bucket", "level_wise"), o: Options = Options()) -> list[tuple]:  # noqa: B008
    """(support, method, sets found, seconds)."""
    return [(f, m, sum(p.n_freq for p in ps), sum(p.seconds for p in ps)) for f in supports for m in methods for ps in [METHODS[m](b, b.support(f), o).passes]]


def cases(b: Baskets, s: int, o: Options = Options()) -> list[tuple[str, int, int, float | None]]:  # noqa: B008
    """(case, k, baskets, average items) with baskets discarded (A) and only trimmed (B)."""
    out = []
    for case, kind in (("A", "full"), ("B", "keep_small")):
        r = METHODS["bucket"](b, s, replace(o, reduction=kind))
        out += [(case, k, x["n_baskets"], x["avg_items"]) for k, d in sorted(r.reduced.items()) for x in [L.sizes(d)]]
    return out


def synthetic(spark: SparkSession, n_baskets: int, avg_basket: float, avg_pattern: float, n_items: int = 1000) -> Baskets:
    """Encoded synthetic baskets of the published kind."""
    made = synth.generate(spark, synth.SynthSpec(n_baskets=n_baskets, avg_basket=avg_basket, avg_pattern=avg_pattern, n_items=n_items))
    return Baskets.of(made.select("basket_id", F.explode("items").alias("item")))


def synthetic_ladder(spark: SparkSession, n_baskets: int, sizes: tuple[int, ...] = (1000, 2500, 5000, 7500, 10_000), kinds: tuple = ((5, 2), (10, 4), (20, 6)), support: str = "0.0075", m: int = 1 << 19) -> list[tuple]:
    """(kind, items, baskets, frequent items, frequent sets, C2, seconds) with ever more items, by the main miner."""
    out = []
    for t, i in kinds:
        for n in sizes:
            b = synthetic(spark, n_baskets, t, i, n)
            ps = METHODS["bucket"](b, b.support(support), Options(m=m)).passes
            out.append((f"T{t}.I{i}", n, b.n_baskets, ps[0].n_freq, sum(p.n_freq for p in ps), ps[1].n_cand if len(ps) > 1 else 0, sum(p.seconds for p in ps)))
    return out


def synthetic_scale_up(spark: SparkSession, sizes: tuple[int, ...], avg_basket: float = 10, avg_pattern: float = 4, support: str = "0.0075", m: int = 1 << 19) -> tuple[list[tuple[int, int, float]], float, float]:
    """(baskets, frequent sets, seconds) with ever more baskets, and the slope and intercept of seconds by baskets."""
    points = []
    for n in sizes:
        b = synthetic(spark, n, avg_basket, avg_pattern)
        ps = METHODS["bucket"](b, b.support(support), Options(m=m)).passes
        points.append((b.n_baskets, sum(p.n_freq for p in ps), sum(p.seconds for p in ps)))
    return points, *L.slope([(x, y) for x, _, y in points])


def phase_sweep(b: Baskets, s: int, thresholds: list[float], o: Options = Options()) -> list[tuple]:  # noqa: B008
    """(threshold, passes with a bucket filter, seconds)."""
    out = []
    for t in thresholds:
        ps = METHODS["bucket"](b, s, replace(o, phase_threshold=t, max_bucket_level=None)).passes
        out.append((t, sum(p.n_live is not None for p in ps), sum(p.seconds for p in ps)))
    return out


def scale_up(spark: SparkSession, dirs: list[str], view: str, support: str, o: Options = Options()) -> tuple[list[tuple[int, float]], float, float]:  # noqa: B008
    """(baskets, seconds) by input, with slope and intercept of the line through them."""
    points = []
    for d in dirs:
        b = baskets(spark, d, view)
        points.append((b.n_baskets, sum(p.seconds for p in METHODS["bucket"](b, b.support(support), o).passes)))
    return points, *L.slope(points)


def item_ladder(spark: SparkSession, sf_dir: str, views: tuple[str, ...] = ("b13", "b2", "b1", "b11", "b12", "b3"), support: str = "0.0075") -> list[tuple]:
    """(view, items, frequent items, seconds of pass 1, seconds after) on the same orders with ever more items."""
    out = []
    for v in views:
        b = baskets(spark, sf_dir, v)
        ps = METHODS["bucket"](b, b.support(support), Options()).passes
        out.append((v, b.n_items, ps[0].n_freq, ps[0].seconds, sum(p.seconds for p in ps[1:])))
    return out
