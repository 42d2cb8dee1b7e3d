"""Records in files, synthetic data, registered functions, streams, queries against SQL."""

import pytest
from pyspark.sql import functions as F

from basket_miner import queries as Q
from basket_miner.functions.registered import register
from basket_miner.sources import records, synth
from basket_miner.streaming import events as E

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("fmt", records.FORMATS)
def test_records_round_trip(spark, tmp_path, fmt):
    df = spark.createDataFrame([(1, [2, 5, 9]), (7, [3]), (8, [])], "basket_id long, items array<int>")
    records.write_baskets(df, str(tmp_path / fmt), fmt)
    got = {r["basket_id"]: (r["n_items"], r["items"]) for r in records.read_baskets(spark, str(tmp_path / fmt), fmt).collect()}
    assert got[1] == (3, [2, 5, 9]) and got[7] == (1, [3]) and got[8][0] == 0


def test_synthetic_shape(spark):
    spec = synth.SynthSpec(n_baskets=4000, avg_basket=10, avg_pattern=4, seed=5)
    sets, weights, levels = synth.patterns(spec)
    assert len(sets) == 2000 and abs(weights.sum() - 1) < 1e-9 and 0 <= levels.min() <= levels.max() <= 1 and spec.name == "T10.I4.D4"
    df = synth.generate(spark, spec, 4)
    first, again = (sorted((r[0], tuple(r[2])) for r in df.collect()) for _ in range(2))
    assert first == again
    mean = sum(len(x) for _, x in first) / len(first)
    pairs = sum(len(x) * (len(x) - 1) / 2 for _, x in first)
    assert abs(mean - 10) < 0.5 and abs(pairs / (4000 * 100 / 2) - 1) < 0.1


def test_registered_functions(spark):
    register(spark)
    row = spark.sql("select bucket_of(array(1, 2), 10, 7) a, contains_all(array(1, 2, 3), array(1, 3)) b, drop_one(array(1, 2)) c, bucket_value(array(1, 2), 10, 7) d").first()
    assert (row["a"], row["b"], row["c"], row["d"]) == (12 % 7, True, [[2], [1]], 12 % 7)
    assert spark.sql("select count(*) n from values (array(1, 2, 3, 4)) t(items), lateral subset_stream(items, 3)").first()["n"] == 4
    assert spark.sql("select support_of(x) s from values (1), (0), (1) t(x)").first()["s"] == 2


def test_streams(spark, tmp_path):
    ev = E.event_stream(spark, SF)
    closed = E.run_to_table(E.tumbling_baskets(ev), "t_daily", str(tmp_path / "a"))
    assert closed.count() == 369
    assert E.run_to_table(E.sliding_baskets(ev), "t_sliding", str(tmp_path / "b")).count() > 369
    assert E.run_to_table(E.session_baskets(ev), "t_session", str(tmp_path / "c")).count() > 0
    assert E.run_to_table(E.distinct_events(ev), "t_distinct", str(tmp_path / "d")).count() == 1000
    users = spark.range(0, 10).withColumnRenamed("id", "user_id").withColumn("segment", F.lit("x"))
    joined = E.run_to_table(E.enriched(ev, users), "t_joined", str(tmp_path / "e"))
    assert joined.filter("segment = 'x' and user_id >= 10").count() == 0 and joined.count() == 1000
    counters = E.PairCounters(str(tmp_path / "counts"), 20)
    E.each_batch(E.tumbling_baskets(ev), counters, str(tmp_path / "f"))
    assert counters.alerts(spark).count() <= counters.counts(spark).count() == 10
    seen = []
    E.each_batch(ev, lambda df, i: seen.append(df.count()), str(tmp_path / "g"))
    assert sum(seen) == 1000


NAMES = ["basket_sizes_b4", "item_dictionary_b2", "pair_buckets_b2", "live_bitmap_b2", "pairs_bucketed_b2", "freq_pairs_bucket_b2", "freq_all_levels_b6", "coverage_trim_d3_candidate_b2", "rules_event_b6", "closed_sets_b6", "recommend_events_b6", "rolling_30d_brand_support", "stream_pair_counts", "interval_purchase_baskets"]


@pytest.mark.parametrize("name", NAMES)
def test_query_against_sql(spark, duck, name):
    df = Q.QUERIES[name](spark, SF)
    want = duck.sql(Q.ORACLES[name])
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    at = [want.columns.index(c) for c in cols]
    assert sorted(repr(tuple(r[c] for c in cols)) for r in df.collect()) == sorted(repr(tuple(r[i] for i in at)) for r in want.fetchall())


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 25 + 300 + 1049 + 27
    assert set(Q.ORACLES) <= set(Q.QUERIES) and len(Q.ORACLES) >= 60
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_alerts_and_mining_of_streams(spark, tmp_path):
    from basket_miner.streaming import events as E

    sf = "/root/testdata/sf0.001"
    folder = f"file://{tmp_path}"
    baskets = lambda: E.tumbling_baskets(E.event_stream(spark, sf))
    remine = E.Remine(f"{folder}/mined", 2)
    E.each_batch(baskets(), remine, f"{folder}/c1")
    counters = E.PairCounters(f"{folder}/counts", 100)
    E.each_batch(baskets(), counters, f"{folder}/c2")
    want = {(r["a"], r["b"]): r["n"] for r in counters.counts(spark).collect()}
    got = {tuple(r["itemset"].split("|")): r["support"] for r in remine.result.decoded().filter("k = 2").collect()}
    assert got == {k: n for k, n in want.items() if n >= 2} and want
    met = []
    # each pair is told once, with the count of the batch in which it reached the limit
    query = E.crossings(E.event_stream(spark, sf).select(E.F.array(E.F.lit("x"), E.F.col("event_type")).alias("items")), 50)
    running = query.writeStream.outputMode("update").foreachBatch(lambda df, i: met.extend(tuple(r) for r in df.collect())).option("checkpointLocation", f"{folder}/c3").trigger(availableNow=True).start()
    running.awaitTermination()
    counts = {("x", r["event_type"]): r["count"] for r in spark.read.parquet(f"{sf}/events.parquet").groupBy("event_type").count().collect()}
    assert sorted((a, b) for a, b, _ in met) == sorted(k for k, n in counts.items() if n >= 50) and met
    assert E.late_rows(running) == 0


def reading(spark, query, sf_dir):
    """Rows that Spark's tasks read while the query runs, on a session that may have its view."""
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = lambda: {s.stageId(): s.inputRecords() for s in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None))}
    before = stages()
    query(spark, sf_dir).collect()
    return sum(n for i, n in stages().items() if i not in before)


@pytest.mark.parametrize("name", ["item_rank_b2", "trim_example"])
def test_moved_query_against_sql(spark, duck, name):
    test_query_against_sql(spark, duck, name)


@pytest.mark.parametrize(("name", "table"), [("item_dictionary_b2", "lineitem"), ("item_rank_b2", "lineitem"), ("trim_example", "lineitem"), ("synth_shape", "customer")])
def test_given_tables_are_read(spark, name, table):
    """F4 to F7: the query reads its table even where the session has made the view before."""
    from basket_miner.plans import workloads as W

    W.baskets(spark, SF, "b2")
    assert reading(spark, Q.QUERIES[name], SF) >= spark.read.parquet(f"{SF}/{table}.parquet").count()


def test_synthetic_baskets_of_given_keys(spark):
    """a basket for each key, the same however the rows lie, and of the shape asked for."""
    spec = synth.SynthSpec(avg_basket=10, avg_pattern=4, seed=5)
    keys = spark.range(-50, 6000)
    first, again = (sorted((r[0], tuple(r[2])) for r in synth.generate_for(k, spec).collect()) for k in (keys, keys.repartition(7)))
    assert first == again and [i for i, _ in first] == list(range(-50, 6000))
    assert abs(sum(len(x) for _, x in first) / len(first) - 10) < 0.5
