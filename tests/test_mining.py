"""Worked examples, brute force, properties and the agreement of all miners."""

from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from basket_miner.functions.columns import bucket_of, covered_sets, drop_one, k_subsets
from basket_miner.operators import baskets as A
from basket_miner.operators import buckets as B
from basket_miner.operators import candidates as C
from basket_miner.operators import counting as S
from basket_miner.operators import rules as R
from basket_miner.operators import trimming as T
from basket_miner.plans import ledger as L
from basket_miner.plans.miners import INFINITE, METHODS, Baskets, Options, mine

TINY = {1: "abd", 2: "bcd", 3: "abcd", 4: "ce", 5: "ab", 6: "bde"}


def long_of(spark, data):
    return spark.createDataFrame([(k, x) for k, items in data.items() for x in sorted(set(items))], "basket_id int, item string")


@pytest.fixture(scope="module")
def tiny(spark):
    return Baskets.of(long_of(spark, TINY))


def brute(data, s):
    count = {}
    for items in data.values():
        for k in range(1, len(set(items)) + 1):
            for c in combinations(sorted(set(items)), k):
                count[c] = count.get(c, 0) + 1
    return {"|".join(c): n for c, n in count.items() if n >= s}


def found(result):
    return {r["itemset"]: r["support"] for r in result.decoded().collect()}


def test_tiny_buckets_and_next_database(tiny):
    expected = {4: ({0: 4, 1: 6, 2: 2, 3: 5}, {"ab", "ad", "bc", "bd", "cd"}, {"abd", "bcd", "abcd"}, 15), 7: ({0: 3, 1: 7, 2: 2, 3: 2, 5: 1, 6: 2}, {"ab", "bc", "bd"}, set(), 10), 25: ({1: 3, 2: 1, 3: 2, 7: 2, 8: 4, 9: 1, 13: 2, 14: 1, 19: 1}, {"ab", "bd"}, set(), 7)}
    for m, (counts, c2, d3, live_hits) in expected.items():
        table = B.bucket_table(tiny.data, 5, m)
        assert {r["bucket"]: r["hits"] for r in table.collect()} == counts
        assert {r["bucket"]: r["hits"] for r in B.dense_pairs(tiny.data, 5, m).collect()} == counts
        stat = L.bucket_stats(table, 3).first()
        assert (stat["live_hits"], stat["all_hits"]) == (live_hits, 17)
        f1 = C.frequent_items(tiny.data, 3)
        cand = C.bucket_candidates(f1, B.live_buckets(table, 3), 2, 5, m)
        assert {"".join("abcde"[i] for i in r[0]) for r in cand.collect()} == c2
        nxt = T.reduce_baskets(S.gather(S.matches(tiny.data, cand, 2)), 2)
        assert {"".join("abcde"[i] for i in r["items"]) for r in nxt.collect()} == d3
        r = mine(tiny, 3, m=m)
        assert found(r) == brute(TINY, 3) and r.passes[1].n_cand == len(c2)


def test_trimming_example(spark):
    hits = [["ABCDEF".index(x) for x in p] for p in ("AC", "AE", "AF", "CD", "EF")]
    df = spark.createDataFrame([(1, hits)], "basket_id int, hits array<array<int>>")
    name = lambda items: "".join("ABCDEF"[i] for i in items)
    weak = T.weak_trim(df, 2)
    assert name(weak.first()["items"]) == "ACEF"
    assert name(T.coverage_trim(weak, 2).first()["items"]) == "AEF"
    assert T.drop_small(T.coverage_trim(weak, 2), 2).count() == 1
    tuples = [tuple(h) for h in hits]
    assert name(S.occurrence_trim(tuples, 2)) == "ACEF" and S.covered(tuples, S.occurrence_trim(tuples, 2), 2) == [(0, 4, 5)]
    rows = df.select("basket_id", F.explode("hits").alias("itemset"))
    assert name(T.weak_trim_rows(rows, 2).first()["items"]) == "ACEF"


def test_columns(spark):
    df = spark.createDataFrame([([1, 3, 5, 9],)], "items array<int>")
    for k in range(1, 6):
        assert [tuple(x) for x in df.select(k_subsets("items", k)).first()[0]] == list(combinations([1, 3, 5, 9], k))
    assert df.select(bucket_of("items", 10, 7)).first()[0] == 1359 % 7
    assert sorted(map(tuple, df.select(drop_one("items")).first()[0])) == sorted(combinations([1, 3, 5, 9], 3))
    hits = spark.createDataFrame([([list(c) for c in combinations([1, 2, 3], 2)], [1, 2, 3])], "hits array<array<int>>, items array<int>")
    assert hits.select(covered_sets("hits", "items", 2)).first()[0] == [[1, 2, 3]]


@pytest.mark.parametrize("fraction,n,s", [("0.0075", 100_000, 750), ("0.07", 100, 7), ("0.1", 11, 2), ("0.5", 0, 1)])
def test_exact_threshold(fraction, n, s):
    assert A.absolute_support(fraction, n) == s


def test_bucket_numbers():
    assert B.choose_buckets(1000) == 524_288
    assert [B.choose_buckets(1000, divide=d) for d in (2, 4, 8, 16)] == [262_144, 131_072, 65_536, 32_768]
    assert B.choose_buckets(10_000_000) == B.MAX_BUCKETS
    assert L.levelwise_pairs(820) == 335_790


OPTIONS = [
    {}, {"m": 1}, {"m": 7}, {"m": 64, "max_bucket_level": None}, {"coverage_test": "bucket", "max_bucket_level": None}, {"phase_threshold": INFINITE}, {"phase_threshold": 3, "max_bucket_level": 3},
    {"subset_prune": False}, {"reduction": "weak"}, {"reduction": "none"}, {"reduction": "keep_small"}, {"reduction": "discard_only"}, {"square": False}, {"first_pass": "native", "counting": "subset_probe"}, {"tail": "tid"}, {"bucket_kind": "mixed", "max_bucket_level": None}, {"counting": "subset_probe"}, {"counting": "relational_division", "m": 7},
]


def random_data(seed):
    rng = np.random.default_rng(seed)
    return {i: "".join(rng.choice(list("abcdefghij"), rng.integers(1, 9))) for i in range(int(rng.integers(15, 40)))}


@pytest.mark.parametrize("seed", [0, 1])
def test_all_miners_agree_with_brute_force(spark, seed):
    data = random_data(seed)
    b = Baskets.of(long_of(spark, data))
    s = 5
    truth = brute(data, s)
    for method in METHODS:
        assert found(mine(b, s, method)) == truth, method
    for opts in OPTIONS if seed == 0 else OPTIONS[:5]:
        r = mine(b, s, **opts)
        assert found(r) == truth, opts
        for k, d in r.reduced.items():  # sub-baskets, larger than k - 1, with the supports of every frequent k-set
            rows = {x["basket_id"]: set(x["items"]) for x in d.collect()}
            whole = {x["basket_id"]: set(x["items"]) for x in b.data.collect()}
            assert all(rows[i] <= whole[i] for i in rows)
            if opts.get("reduction") != "keep_small" and k > 2 and opts.get("reduction") != "none":
                assert all(len(x) >= k for x in rows.values())
            for x in r.levels.filter(F.col("k") == k).collect():
                assert sum(set(x["itemset"]) <= t for t in rows.values()) == x["support"]


def test_distributed_paths_agree(spark, monkeypatch):
    """The same results where nothing may be done on the driver, and where the tail is."""
    from basket_miner.plans import miners

    data = random_data(3)
    b, truth = Baskets.of(long_of(spark, data)), brute(data, 5)
    monkeypatch.setattr(miners, "DRIVER_ITEMS", 0)
    assert found(mine(b, 5)) == truth
    for name in ("DRIVER_SETS", "DRIVER_JOINS", "DRIVER_BUCKETS"):
        monkeypatch.setattr(miners, name, 1)
    for method in ("bucket", "level_wise", "tid", "switch_over"):
        assert found(mine(b, 5, method)) == truth, method


def test_square_and_trie_probes_agree(spark):
    rng = np.random.default_rng(5)
    rows = [(i, sorted(rng.choice(30, int(rng.integers(0, 14)), replace=False).tolist())) for i in range(400)]
    df = spark.createDataFrame(rows, "basket_id int, items array<int>").repartition(3)
    cand = [(i, j) for i in range(30) for j in range(i + 1, 30) if rng.random() < 0.4]
    for coverage in (False, True):
        got = []
        for square in (True, False):
            out = S.summed_probe(df, cand, 2, 30, True, coverage, square=square)
            got.append((S.sums_of(out, cand, 3), sorted((r["basket_id"], tuple(r["items"])) for r in out.filter("key is null").collect())))
        assert got[0] == got[1] and got[0][1]
    # next buckets: a table above a task's slice, added up from several tasks
    table = {r["key"]: r["hits"] for r in B.dense_first_pass(df, 30, 1 << 14, 2).filter("kind = 1").collect()}
    assert table == {r["bucket"]: r["hits"] for r in B.bucket_table(df, 30, 1 << 14).filter("hits >= 2").collect()}
    some = spark.createDataFrame([(i,) for i in range(0, 30, 3)], "item_rank int")
    want = {}
    for _, items in rows:
        own = [x for x in items if x % 3 == 0]
        for i, x in enumerate(own):
            for y in own[i + 1 :]:
                want[(x * 30 + y) % 64] = want.get((x * 30 + y) % 64, 0) + 1
    assert {r["bucket"]: r["hits"] for r in B.bucket_table(df, 30, 64, only_items=some).collect()} == want


def test_rules_of_any_size(spark):
    big = tuple(range(13))
    levels = spark.createDataFrame([(k, list(c), 5) for k in range(1, 14) for c in combinations(big, k) if k in (1, 12, 13) or c == big[:k]], "k int, itemset array<int>, support long")
    top = R.association_rules(levels, 10, "0", 12).filter(F.size("consequent") == 12)
    assert top.count() == 13 and {r["lift"] for r in top.collect()} == {2.0} and {r["leverage"] for r in top.collect()} == {0.25}


def test_costs_and_ratios(spark, tiny):
    cost = L.spark_costs(spark, lambda: mine(tiny, 2, "level_wise"))
    assert cost["stages"] > 0 and cost["tasks"] >= cost["stages"] and cost["cpu_ns"] > 0
    ps = [L.Pass("r", "bucket", 1, seconds=1.0), L.Pass("r", "bucket", 2, seconds=2.0), L.Pass("r", "level_wise", 1, seconds=6.0)]
    assert L.time_ratios(ps) == [("r", "bucket", 0.5), ("r", "level_wise", 1.0)]


def test_strategies_agree(tiny):
    cand = C.join_candidates(C.frequent_items(tiny.data, 2), 2)
    want = sorted((r[0], tuple(r[1])) for r in S.matches(tiny.data, cand, 2, "containment_join").collect())
    for strategy in S.STRATEGIES:
        assert sorted((r[0], tuple(r[1])) for r in S.matches(tiny.data, cand, 2, strategy).collect()) == want, strategy


def test_degenerate_inputs(spark):
    empty = Baskets.of(spark.createDataFrame([], "basket_id int, item string"))
    single = Baskets.of(spark.createDataFrame([(i, "x") for i in range(3)], "basket_id int, item string"))
    for method in ("bucket", "level_wise", "tid", "switch_over", "naive"):
        assert mine(empty, 1, method).levels.count() == 0
        assert found(mine(single, 2, method)) == {"x": 3}
        assert mine(single, 9, method).levels.count() == 0
    odd = A.make_baskets(spark.createDataFrame([(1, "ü"), (1, None), (None, "a"), (1, "ü"), (1, "日")], "k int, i string"), "k", "i")
    assert [r["items"] for r in odd.collect()] == [["ü", "日"]]
    wide = spark.createDataFrame([(1, list(range(50)))], "basket_id int, items array<int>")
    assert A.size_guard(wide, 50).count() == 1
    with pytest.raises(Exception, match="max_basket_items"):
        A.size_guard(wide, 49).collect()


def test_rules_and_summaries(spark, tiny):
    r = mine(tiny, 2)
    truth = brute(TINY, 2)
    rules = A.decode(R.association_rules(r.levels, 6).withColumnRenamed("antecedent", "itemset").drop("lift", "leverage"), tiny.dictionary)
    got = {(x["itemset"], x["n_both"], x["n_ante"]) for x in rules.collect()}
    want = set()
    for both, n in truth.items():
        items = both.split("|")
        for k in range(1, len(items)):
            for a in combinations(items, k):
                want.add(("|".join(a), n, truth["|".join(a)]))
    assert got == want
    sets = {frozenset(x.split("|")): n for x, n in truth.items()}
    name = lambda df: {x["itemset"] for x in A.decode(df, tiny.dictionary).collect()}
    assert name(R.maximal(r.levels)) == {"|".join(sorted(x)) for x in sets if not any(x < y for y in sets)}
    assert name(R.closed(r.levels)) == {"|".join(sorted(x)) for x, n in sets.items() if not any(x < y and sets[y] == n for y in sets)}
    assert R.difference(r.decoded(), mine(tiny, 2, "naive").decoded()).count() == 0


def test_sweep_is_monotone(spark):
    from basket_miner.plans import workloads as W
    b = W.baskets(spark, "/root/testdata/sf0.001", "b7")
    rows = W.bucket_sweep(b, b.support("0.0075"), [1 << 20, 1 << 16, 1 << 12])
    assert rows[0][1] == 143 and all(r[4] == 395 for r in rows)  # frequent sets do not depend on the buckets
    for column in (3, 5, 7):  # candidates, emissions in live buckets, baskets left do not fall with fewer buckets
        assert rows[0][column] <= rows[1][column] <= rows[2][column]


def test_known_ledger(spark):
    """Level sizes of the sentence view on the smallest tables, and that the main miner reads less than the baseline."""
    from basket_miner.plans import workloads as W
    d = "/root/testdata/sf0.001"
    main, base = (W.mined(spark, d, "b7", "0.0075", m, **o).passes for m, o in (("bucket", {"m": 1 << 22}), ("level_wise", {})))
    assert [p.n_freq for p in main] == [p.n_freq for p in base] == [143, 395, 423, 174, 19, 1]
    assert base[1].n_cand == 10_153 and main[1].n_cand < 450 and [p.n_cand for p in main[2:]] == [p.n_cand for p in base[2:]] == [1238, 318, 41, 1]
    assert main[2].n_baskets == 1835 and main[2].n_bytes == 61_632
    ratios = L.ratios(L.frame(spark, main + base)).collect()
    assert {r["method"]: round(r["d3_count_ratio"], 2) for r in ratios} == {"bucket": 0.44, "level_wise": 1.0}


def test_phases(spark, tiny):
    from basket_miner.plans import workloads as W
    rows = W.phase_sweep(tiny, 2, [1, 3, INFINITE])
    assert rows[0][1] >= rows[1][1] >= rows[2][1] == 1
    assert [c[0] for c in W.cases(tiny, 2, Options(m=25))].count("A") >= 1
    assert L.slope([(1, 2), (2, 4), (3, 6)]) == (2.0, 0.0)


def test_queries_named_for_the_bucket_miner_run_it():
    from basket_miner.queries import QUERIES

    named = {n: q for n, q in QUERIES.items() if n.startswith(("freq_pairs_bucket_", "freq_triples_bucket_"))}
    assert "freq_pairs_bucket_b8" in named and all("bucket" in q.args for q in named.values())


def test_databases_where_passes_end_early(spark):
    """without candidate pairs D[3] is empty; with small baskets kept, every basket is left without items."""
    b = Baskets.of(long_of(spark, {1: "ab", 2: "cd", 3: "ac", 4: "bd"}))  # each item twice, no pair twice
    r = mine(b, 2, m=64)
    assert found(r) == {x: 2 for x in "abcd"} and len(r.passes) == 1
    assert r.database(3).count() == 0 and r.database(1).count() == 4 and r.database(4).columns == ["basket_id", "items"]
    kept = mine(b, 2, m=64, reduction="keep_small").database(3, True).collect()
    assert sorted(x["basket_id"] for x in kept) == [1, 2, 3, 4] and all(x["items"] == [] for x in kept)
    # one basket is left after pairs, fewer than the support: D[4] is made where it is asked for
    b = Baskets.of(long_of(spark, {1: "abcd", 2: "ab", 3: "ac", 4: "ad", 5: "bc", 6: "bd", 7: "cd"}))
    r = mine(b, 2, m=64, databases=4)
    assert found(r) == found(mine(b, 2, m=64)) and [sorted(x["items"]) for x in r.database(4).collect()] == [[0, 1, 2, 3]]


def test_carried_hits(spark, monkeypatch):
    """hits grown from carried hits, by square and by sorted keys, in one piece and in many, carried and joined."""
    rng = np.random.default_rng(8)
    data = {i: sorted(rng.choice(12, int(rng.integers(0, 9)), replace=False).tolist()) for i in range(60)}
    pairs = sorted({c for x in data.values() for c in combinations(x, 2) if rng.random() < 0.8})
    known = set(pairs)
    triples = [c for c in combinations(range(12), 3) if all(p in known for p in combinations(c, 2))]
    values, sizes = np.array([x for v in data.values() for x in v], np.int64), np.array([len(v) for v in data.values()])
    for squares, at_once in ((S.SQUARE_STEP, S.SQUARES_AT_ONCE), (0, 3)):
        monkeypatch.setattr(S, "SQUARE_STEP", squares)
        monkeypatch.setattr(S, "SQUARES_AT_ONCE", at_once)
        h, n = S.grown_hits(S.step(pairs, None, 12), values, sizes)
        assert [pairs[i] for i in h] == [c for v in data.values() for c in combinations(v, 2) if c in known]
        h, n = S.grown_hits(S.step(triples, pairs, 12), h, n)
        want = [[c for c in combinations(v, 3) if c in set(triples)] for v in data.values()]
        assert [triples[i] for i in h] == [c for w in want for c in w] and n.tolist() == [len(w) for w in want]
    data = random_data(4)
    b, truth = Baskets.of(long_of(spark, data)), brute(data, 5)
    for limit in (S.BROADCAST_CANDIDATES, 20, 60):  # placed throughout; joined at first; joined between
        monkeypatch.setattr(S, "BROADCAST_CANDIDATES", limit)
        for method, opts in (("tid", {}), ("switch_over", {"switch": 2}), ("switch_over", {"switch": 3}), ("bucket", {"tail": "tid"})):
            r = mine(b, 5, method, **opts)
            assert found(r) == truth, (limit, method, opts)
            if method == "tid" and limit > 60:  # nothing of a pass is shuffled
                assert "Exchange" not in S.carried_probe(b.data, [S.step([(0, 1)], None, b.n_items)], 1)._jdf.queryExecution().toString()


def test_level_wise_grows_hits_as_the_trie_finds_them(spark):
    """triples and above are counted by grown hits or by a trie, with the same passes."""
    data = random_data(6)
    b, truth = Baskets.of(long_of(spark, data)), brute(data, 4)
    grown, trie = (mine(b, 4, "level_wise", square=square) for square in (True, False))
    assert found(grown) == found(trie) == truth and max(map(len, truth)) > 3
    assert [(p.k, p.n_cand, p.n_freq, p.n_baskets) for p in grown.passes] == [(p.k, p.n_cand, p.n_freq, p.n_baskets) for p in trie.passes]
