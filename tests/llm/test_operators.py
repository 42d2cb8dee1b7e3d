"""Each operator against a plain version, and in the defined edge cases."""

import hashlib
import json
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from basket_miner.llm import decontaminate, jaccard_join, line_dedup, packing, passages, pii, quality_model, quality_rules, sharding, token_counts
from basket_miner.llm.common import components, hashed_words, words_of
from basket_miner.llm.queries import QUERIES

SF = "/root/testdata/sf0.001"
SCHEMA = "doc_id long, text string, source string, n_words string, shard string, score string, kept string"
LONG = " ".join(f"word{i % 977}x{i}" for i in range(20_000))
ROWS = [
    (1, None, "a"), (2, "", "a"), (3, " \t\n ", None), (4, "One line. One line.\nSame\nsame \nSAME", "a"), (4, "One line. One line.\nSame\nsame \nSAME", "a"), (5, "É ñ 日本 <|endoftext|> x", "b"), (6, LONG, "b"), (7, LONG, "a"), (8, "a\n\n\nb", "a"),
    (None, "no id here", "a"), (9, "mail me at Bob.99@mail7.example.com or +1 (017) 555-7713, 97.51.17.173", "a"),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(*r, "clash", "clash", "clash", "clash") for r in ROWS], SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "source")


@pytest.fixture(scope="module")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}


def test_line_dedup(spark, odd):
    data = [(i, f"x{i}\n {'Shared'}\t\ny{i % 3}\n") for i in range(12)]
    df = spark.createDataFrame(data, "doc_id long, text string")
    out = {r["doc_id"]: r for r in line_dedup.line_dedup(df, 4).collect()}
    keys = lambda t: [line.strip(" \t\n\x0b\x0c\r").lower() for line in t.split("\n")]
    counts = Counter(k for _, t in data for k in set(keys(t)))
    for i, t in data:
        kept = [x for x, k in zip(t.split("\n"), keys(t), strict=True) if not (k and counts[k] >= 4)]
        assert (out[i]["text"], out[i]["n_lines"], out[i]["n_dropped"]) == ("\n".join(kept), 4, 4 - len(kept))
    # rows with one id are one document in the count, rows without an id none
    again = spark.createDataFrame([(7, "only here\nand\u00e9")] * 12 + [(i, f"common\nx{i}") for i in range(10)] + [(None, "Common\nonly here"), (None, None)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), r["text"] or "", r["n_dropped"]) for r in line_dedup.line_dedup(again, 10).collect())
    assert got == sorted([("7", "only here\nand\u00e9", 0)] * 12 + [(str(i), f"x{i}", 1) for i in range(10)] + [("None", "only here", 1), ("None", "", 0)])
    strange = line_dedup.line_dedup(odd, 2).collect()
    assert len(strange) == len(ROWS) and "shard" in strange[0].asDict()
    by = {r["doc_id"]: r for r in strange}
    assert by[1]["text"] is None and by[1]["n_lines"] == 1 and by[4]["text"] == ROWS[3][1] and by[6]["text"] == ""
    assert line_dedup.line_dedup(odd.limit(0)).count() == 0


def shingles(t):
    w = words_of(t)
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def plain_components(sets):
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[n + 1 :]:
            a, b = sets[i], sets[j]
            c = len(a & b)
            if a and b and 100 * c >= 75 * (len(a) + len(b) - c) and find(i) != find(j):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in sets}


def test_jaccard_join(spark, odd):
    rng = np.random.default_rng(4)
    vocabulary = [f"w{i}" for i in range(60)]
    data = {}
    for base in range(12):
        words = list(rng.choice(vocabulary, int(rng.integers(1, 60))))
        for copy in range(int(rng.integers(1, 14))):
            edited = list(words)
            for _ in range(int(rng.integers(0, 4))):
                edited[int(rng.integers(len(edited)))] = f"new{rng.integers(1000)}"
            data[base * 20 + copy] = " ".join(edited)
    data |= {900: None, 901: "", 902: "a b c", 903: "A  b\tc", 904: "a b c d"}
    df = spark.createDataFrame(list(data.items()), "doc_id long, text string")
    sets = {i: shingles(t) for i, t in data.items()}
    want = plain_components(sets)
    for limit in (None, 0, 10**6):  # boundary by cost, all heavy, all light
        keep = jaccard_join.boundary
        if limit is not None:
            jaccard_join.boundary = lambda *a, limit=limit: limit
        try:
            got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard_join.near_components(df).collect()}
        finally:
            jaccard_join.boundary = keep
        assert got == {i: (len(sets[i]), want[i]) for i in data}, limit
    strange = jaccard_join.near_components(odd).collect()
    assert len(strange) == len(ROWS)
    by = {r["doc_id"]: r for r in strange}
    assert by[7]["component_id"] == 6 and by[1]["n_shingles"] == 0 and by[3]["component_id"] == 3 and by[None]["component_id"] is None
    assert jaccard_join.near_components(odd.limit(0)).count() == 0


def test_possible_pairs_lose_nothing():
    import pyarrow as pa

    t, rng = jaccard_join.Threshold(), np.random.default_rng(1)
    base = rng.integers(0, 2**63, 80, np.uint64)
    sets = [np.unique(rng.permutation(base)[: int(rng.integers(50, 81))]) for _ in range(40)]
    table = pa.table({"node": list(range(40)), "n": [len(s) for s in sets], "label": list(range(40)), "p": pa.array([None] * 40, pa.int32()), "sketch": [jaccard_join.sketch_of(s) for s in sets]})
    got = set(zip(*(c.to_pylist() for c in jaccard_join.possible(table, t).columns), strict=True))
    for i in range(40):
        for j in range(i + 1, 40):
            c = len(np.intersect1d(sets[i], sets[j]))
            if 4 * c >= 3 * (len(sets[i]) + len(sets[j]) - c):
                assert (i, j) in got


def test_long_lists_are_dealt_in_blocks(spark):
    """Blocks of four, sixteen or more entries leave the same pairs, for subset keys, lists and one large component."""
    t, rng = jaccard_join.Threshold(), np.random.default_rng(3)
    base = rng.integers(0, 2**63, 60, np.uint64)
    rows = []
    for key, kind in ((1, True), (2, False)):
        for node in range(60):
            s = np.unique(rng.permutation(base)[: int(rng.integers(40, 61))])
            rows.append((key, kind, 60, node, len(s), None if kind else int(rng.integers(0, 9)), 0 if node < 35 else node, bytearray(jaccard_join.sketch_of(s))))
    labelled = spark.createDataFrame(rows, "key long, kind boolean, size long, node long, n long, p int, label long, sketch binary")
    want = {tuple(r) for r in jaccard_join.remaining(labelled, t, 1000).collect()}
    assert len(want) > 500 and not any(a < 35 and b < 35 for a, b in want)
    for block in (4, 16, 59):
        got = [tuple(r) for r in jaccard_join.remaining(labelled, t, block).collect()]
        assert len(got) == len(set(got)) and set(got) == want, block


def test_all_links(spark, odd):
    """Every link between different texts and the number of links of each document, against all pairs."""
    rng = np.random.default_rng(8)
    data = {}
    for base in range(8):
        words = list(rng.choice([f"w{i}" for i in range(60)], int(rng.integers(5, 60))))
        for copy in range(int(rng.integers(1, 14))):
            edited = list(words)
            for _ in range(int(rng.integers(0, 4))):
                edited[int(rng.integers(len(edited)))] = f"new{rng.integers(1000)}"
            data[base * 20 + copy] = " ".join(edited)
    data |= {900: None, 901: "", 902: "a b c", 903: "A  b\tc"}
    sets = {i: shingles(t) for i, t in data.items()}
    linked = {(i, j) for i in data for j in data if i != j and sets[i] and 4 * (c := len(sets[i] & sets[j])) >= 3 * (len(sets[i]) + len(sets[j]) - c)}
    links, membership = jaccard_join.near_links(spark.createDataFrame(list(data.items()), "doc_id long, text string"))
    first = {i: min(j for j in data if (data[j] or "") == (data[i] or "")) for i in data}
    assert {tuple(r) for r in links.collect()} == {(first[i], first[j]) for i, j in linked if first[i] < first[j]}
    assert sorted(tuple(r) for r in membership.collect()) == sorted((i, first[i], sum(a == i for a, _ in linked)) for i in data)
    assert jaccard_join.near_links(odd)[1].filter("doc_id is null").count() == 0
    assert [part.count() for part in jaccard_join.near_links(odd.limit(0))] == [0, 0]
    named = spark.createDataFrame([("b", "a b c d e f"), ("a", "a b c d e f"), ("c", "A b c d e f")], "id string, text string")
    links, membership = jaccard_join.near_links(named, id_col="id")
    assert [tuple(r) for r in links.collect()] == [("a", "c")] and sorted(tuple(r) for r in membership.collect()) == [("a", "a", 2), ("b", "a", 2), ("c", "c", 2)]


def test_components(spark):
    edges = [(5, 4), (4, 3), (3, 2), (2, 1), (9, 8), (8, 7), (20, 20), (7, 9), (6, 30), (30, 31), (31, 32), (32, 33)]
    for size in (500_000, 4):  # one task, several tasks with rounds
        got = {r["node"]: r["label"] for r in components(spark.createDataFrame(edges, "a long, b long"), size).collect()}
        assert got == {1: 1, 2: 1, 3: 1, 4: 1, 5: 1, 7: 7, 8: 7, 9: 7, 6: 6, 30: 6, 31: 6, 32: 6, 33: 6}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_substring_dedup(spark, odd):
    rng = np.random.default_rng(2)
    fresh = lambda n: " ".join(f"u{rng.integers(10**9)}" for _ in range(n))
    passage = fresh(55)
    data = [(i, fresh(40) + " " + passage + "\n" + fresh(30)) for i in range(4)] + [(i, fresh(120)) for i in range(10, 16)] + [(20, fresh(12)), (21, "short text")]
    df = spark.createDataFrame(data, "doc_id long, text string")
    spans = passages.repeats(df).collect()
    assert {r["doc_id"] for r in spans} == {0, 1, 2, 3} and {r["doc_id"] for r in spans if r["removed"]} == {1, 2, 3}
    assert all(37 <= r["start_word"] <= 40 and 95 <= r["start_word"] + r["n_words"] <= 98 for r in spans)  # the whole passage; a similar paragraph may hold three words more
    left = {r["doc_id"]: r for r in passages.remove_repeats(df, passages.repeats(df)).collect()}
    assert left[0]["text"] == data[0][1] and left[10]["n_removed_words"] == 0 and left[1]["n_removed_words"] >= 55 and left[1]["text"].startswith(data[1][1][:100])
    got = passages.repeats(odd).collect()
    assert {(r["doc_id"], r["removed"]) for r in got} >= {(6, False), (7, True)}
    assert {r["doc_id"] for r in got} == {6, 7} and passages.repeats(odd.limit(0)).count() == 0
    bands, width = passages.Settings().bands()
    assert 1 - (1 - 0.75**width) ** bands >= 0.98


def test_near_paragraphs_under_a_crowded_key(spark):
    """Every similar pair that shares a key is linked, however many unrelated contents the key holds."""
    s, rng = passages.Settings(), np.random.default_rng(12)
    many = [f"z{i}".encode() for i in range(400_000)]
    h = passages.windows(hashed_words([b" ".join(many)])[0], s.k)
    level = np.zeros(len(h), np.uint64)
    for n in (1, 2, 3, 4):  # a phrase that is the least shingle in each band nearly everywhere
        level = np.maximum(level, passages.ordered(h, n))
    at = int(level.argmin())
    phrase, texts = [w.decode() for w in many[at : at + s.k]], {}
    for i in range(150):
        words = [f"r{x}" for x in rng.integers(0, 10**9, 12)] + phrase + [f"r{x}" for x in rng.integers(0, 10**9, 30)]
        texts[i], texts[1000 + i] = list(words), [*words[:13], *words[13:-16], f"e{i}", *words[-15:]]
    held = {i: passages.paragraphs([" ".join(w_).encode()], s)[1:] for i, w_ in texts.items()}
    sets = {i: [set(words[p : p + s.words][j : j + s.k].__repr__() for j in range(s.words - s.k + 1)) for p in held[i][0]] for i, words in texts.items()}
    want = set()
    for i in range(150):
        for x, a in enumerate(sets[i]):
            for y, b in enumerate(sets[1000 + i]):
                if len(a & b) >= 0.75 * len(a | b) and any(k[x] == m[y] for k, m in zip(held[i][2], held[1000 + i][2], strict=True)):
                    want.add(i)
    assert len(want) > 40
    got = passages.repeats(spark.createDataFrame([(i, " ".join(w)) for i, w in texts.items()], "doc_id long, text string")).collect()
    assert {r["doc_id"] for r in got if r["removed"]} == {1000 + i for i in want} and {r["doc_id"] for r in got if not r["removed"]} == want


def similar_paragraphs(texts, s):
    """Plain version: pairs of places in different documents whose paragraphs are similar; texts are distinct."""
    sets, places = {}, {}
    for i, t in texts.items():
        words = words_of(t)
        for p, c in zip(*(x.tolist() for x in passages.paragraphs([t.encode()], s)[1:3]), strict=True):
            sets[c] = frozenset(tuple(words[p + j : p + j + s.k]) for j in range(s.words - s.k + 1))
            places.setdefault(c, []).append((i, p))
    lists, out = {}, []
    for c, one in sets.items():
        met = Counter(d for x in one for d in lists.get(x, ()))
        out += [(x, y) for d, n in met.items() if 4 * n >= 3 * (len(one) + len(sets[d]) - n) for x in places[c] for y in places[d] if x[0] != y[0]]
        for x in one:
            lists.setdefault(x, []).append(c)
    return out


def test_recall_of_similar_paragraphs(spark):
    """Pairs at 0.75 or more, by brute force over a whole table: the later place lies in a removed span."""
    s = passages.Settings()
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    texts, seen = {}, set()
    for r in docs.orderBy("doc_id").collect():
        if r["text"] not in seen:
            seen.add(r["text"])
            texts[r["doc_id"]] = r["text"]
    pairs = similar_paragraphs(texts, s)
    inside = lambda spans, i, p: any(a <= p and p + s.words <= b for a, b in spans.get(i, ()))
    for parts in (1, 7):  # however the rows lie in tasks
        spans, removed = {}, {}
        for r in passages.repeats(docs.repartition(parts), s).collect():
            span = (r["start_word"], r["start_word"] + r["n_words"])
            spans.setdefault(r["doc_id"], []).append(span)
            if r["removed"]:
                removed.setdefault(r["doc_id"], []).append(span)
        met = sum(inside(spans, *x) and inside(spans, *y) and inside(removed, *max(x, y)) for x, y in pairs)
        assert len(pairs) > 100 and met / len(pairs) >= 0.98, (len(pairs), met)


def test_large_keys_are_dealt_by_lists(spark):
    """Keys above the limit: the same pairs, met by the lists of rare shingles."""
    s, rng = passages.Settings(), np.random.default_rng(9)
    rows = []
    for i in range(60):
        base = rng.integers(0, 2**62, 21)
        base[:4] = [7, 8, 9, 10]  # found in all
        for j in range(3):
            one = np.append(base[: 21 - j], rng.integers(0, 2**62, j))
            rows.append((i % 2, i * 10 + j, i * 10 + j, i * 10 + j, 0, 0, sorted(one.tolist())))
    rest = spark.createDataFrame(rows, "key long, content long, label long, doc long, place int, last int, shingles array<bigint>")

    def linked(limit):
        out = passages.dealt(rest, s, limit).groupBy("task").applyInArrow(lambda g: passages.between(g, s), "a long, b long")
        return {(r["node"], r["label"]) for r in components(out).collect()}

    want = {(i * 10 + j, i * 10) for i in range(60) for j in range(3)}
    assert linked(10**6) == linked(20) == want


def test_ids_of_other_types(spark):
    rng = np.random.default_rng(31)
    passage = " ".join(f"u{x}" for x in rng.integers(0, 10**9, 60))
    rows = [("b-2", passage), ("a-1", passage + " one more"), ("c-3", " ".join(f"v{x}" for x in rng.integers(0, 10**9, 60))), ("d", None)]
    df = spark.createDataFrame(rows, "doc_id string, text string")
    assert {(r["doc_id"], r["removed"]) for r in passages.repeats(df).collect()} == {("a-1", False), ("b-2", True)}
    assert {r["doc_id"]: r["component_id"] for r in jaccard_join.near_components(df).collect()} == {"a-1": "a-1", "b-2": "a-1", "c-3": "c-3", "d": "d"}


def test_facing_loses_nothing():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**63, 40, np.uint64)
    bits = base[rng.integers(0, 40, 300)]
    for _ in range(5):
        bits = bits ^ (np.uint64(1) << rng.integers(0, 64, 300).astype(np.uint64))
    key = np.sort(rng.integers(0, 3, 300))
    want = {(i, j) for i in range(300) for j in range(i + 1, 300) if key[i] == key[j] and (int(bits[i]) ^ int(bits[j])).bit_count() <= 6}
    keep = passages.SPLIT
    for split in (keep, 10):
        passages.SPLIT = split
        try:
            got = {(int(i), int(j)) for a, b in passages.facing(key, bits, 6) for i, j in zip(a, b, strict=True)}
        finally:
            passages.SPLIT = keep
        assert got == want and len(want) > 20


def test_paragraphs_do_not_depend_on_their_place():
    rng = np.random.default_rng(3)
    s = passages.Settings()
    many = lambda n: [f"q{i}" for i in rng.integers(0, 10**9, n)]
    passage = many(s.words + s.gap)
    alone = passages.paragraphs([" ".join(passage).encode()], s)
    for _ in range(20):
        placed = passages.paragraphs([" ".join(many(int(rng.integers(0, 60))) + passage + many(int(rng.integers(0, 60)))).encode()], s)
        assert set(placed[2].tolist()) & set(alone[2].tolist())
    texts = [" ".join(many(n)).encode() if n else None for n in (0, 3, 24, 25, 26, 28, 29, 30, 60, 400, 0, 27)]
    together, at = passages.paragraphs(texts, s), 0
    for i, t in enumerate(texts):  # a text's paragraphs do not depend on what else is in the batch
        own = passages.paragraphs([t], s)
        n = len(own[0])
        assert all(np.array_equal(x, y[at : at + n]) for x, y in zip((own[1], own[2], *own[3], own[4]), (together[1], together[2], *together[3], together[4]), strict=True))
        assert (together[0][at : at + n] == i).all() and (n > 0) == (len(words_of(t)) >= s.words)
        at += n


def test_word_hashes():
    rng = np.random.default_rng(8)
    words = list({bytes(rng.choice(list(b"ab\xc3\xa9"), int(rng.integers(1, 30))).tolist()) for _ in range(3000)}) + [b"x" * 2000, b"x" * 2001, b"x" * 512, b"x" * 513]
    texts = [b"", None, b" \t\n", b" ".join(words[:100]) + b"\x0b", b"\x0c".join(words[100:]), b"A b", b"a B ", words[0]]
    h, bounds = hashed_words(texts)
    assert [int(n) for n in np.diff(bounds)] == [len(words_of(t)) for t in texts]
    by = {}
    for w, x in zip((w for t in texts for w in words_of(t)), h.tolist(), strict=True):
        assert by.setdefault(w, x) == x
    assert len(set(by.values())) == len(by)


def test_decontamination(spark, odd):
    rng = np.random.default_rng(6)
    word = lambda: f"v{rng.integers(10**9)}"
    items = [[word() for _ in range(n)] for n in (40, 14, 7, 3)]
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)] + [(9, None)], "item_id int, text string")
    noise = lambda n: " ".join(word() for _ in range(n))
    edited = [w if k % 9 else word() for k, w in enumerate(items[0])]
    docs = [(0, noise(30) + " " + " ".join(items[0]).upper() + ". " + noise(5)), (1, noise(9) + " " + " | ".join(edited)), (2, noise(50)), (3, noise(4) + " " + " ".join(items[2])), (4, " ".join(items[0][:10]) + " " + noise(30)), (5, " ".join(items[3])), (6, " ".join(items[1]))]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r for r in decontaminate.overlaps(df, bench).collect()}
    assert set(got) == {(0, 0), (1, 0), (3, 2), (6, 1)}
    assert (got[0, 0]["doc_start"], got[0, 0]["n_words"], got[0, 0]["n_matched"]) == (30, 40, 40) and got[1, 0]["n_matched"] >= 30
    small = decontaminate.Settings(block_words=20)  # several blocks
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.overlaps(df, bench, small).collect()} == set(got)
    assert {r["doc_id"]: r["n_items"] for r in decontaminate.marked(df, bench, small).collect()} == {0: 1, 1: 1, 2: 0, 3: 1, 4: 0, 5: 0, 6: 1}
    assert decontaminate.overlaps(odd, bench).count() == 0 and decontaminate.overlaps(df, bench.limit(0)).count() == 0 and decontaminate.overlaps(odd.limit(0), bench).count() == 0


def test_decontamination_by_all_alignments():
    """Every alignment of small texts and items with substitutions, by plain loops."""
    rng, s = np.random.default_rng(17), decontaminate.Settings(hits_at_once=5)
    items = [(i, [f"i{i}w{j % 9 if i == 3 else j}".encode() for j in range(n)]) for i, n in enumerate((40, 15, 9, 30, 7, 12, 18))]
    block = decontaminate.Block(items, s)
    texts = []
    for _ in range(60):
        words = [b"n%d" % x for x in rng.integers(0, 10**6, 10)]
        for _ in range(int(rng.integers(1, 4))):
            own = list(items[int(rng.integers(len(items)))][1])
            for _ in range(int(rng.integers(0, 5))):
                own[int(rng.integers(len(own)))] = b"sub%d" % rng.integers(1000)
            words += own[int(rng.integers(0, 4)) :] + [b"n%d" % x for x in rng.integers(0, 10**6, int(rng.integers(0, 6)))]
        texts.append(b" ".join(words))

    def seeded(a, b):
        """Whether a mask, or the whole of a short item, agrees somewhere on two aligned runs."""
        same = [x == y for x, y in zip(a, b, strict=True)]
        return any(all(same[p + o] for o in range(len(m)) if m[o] == "1") for m in s.masks for p in range(len(same) - len(m) + 1))

    want = {}
    for d, t in enumerate(texts):
        words = t.split()
        for i, item in items:
            for shift in range(-len(item) + 1, len(words)):
                low, high = max(0, -shift), min(len(item), len(words) - shift)
                a, b = words[low + shift : high + shift], item[low:high]
                if not (seeded(a, b) if len(item) >= 9 else a == item):
                    continue
                same, top = [x == y for x, y in zip(a, b, strict=True)], (0, 0, 0)
                for p in range(len(same)):  # the best run: an equal word counts 1, another -2
                    total = 0
                    for q in range(p, len(same)):
                        total += 1 if same[q] else -2
                        top = max(top, (total, sum(same[p : q + 1]), -(q + 1 - p)))
                if top[1] >= s.enough(len(item)) and top[1] >= s.min_identity * -top[2]:
                    want[d, i] = max(want.get((d, i), 0), top[0])
    got = {(r[0], r[1]): r[5] - 2 * (r[4] - r[5]) for r in block.search(texts, decontaminate.Vocabulary(block.words))}
    assert got.keys() == want.keys() and len(want) > 40
    assert all(got[k] <= want[k] for k in want)


def test_quality_rules(odd):
    clean = " ".join(f"Some{i} words{i} number{i} end{i} here{i}." for i in range(20))
    judge = lambda t: quality_rules.judge(t.encode(), quality_rules.LineRules())
    assert judge(clean)[6:8] == (False, True) and judge(clean + "\nAll rights reserved by us.")[8].decode() == clean
    assert judge(" | ".join(f"w{i}" for i in range(80)))[7] is False
    assert judge("\n".join(f"SHOUT{i}!! LOUD{i}!! NOW{i}!!" for i in range(40)))[7] is False
    assert judge("the cat sat " * 30)[4] == 90 and judge("the cat sat " * 30)[6] is True
    assert judge("a b c d\nx\na b c d")[3:6] == (1, 8, 5)
    out = quality_rules.quality_rules(odd).collect()
    assert len(out) == len(ROWS) and {r["doc_id"]: r["n_words"] for r in out}[6] == 20_000
    assert all(r["base_failed"] and not r["kept"] for r in out if r["doc_id"] in (1, 2, 3))
    assert quality_rules.quality_rules(odd.limit(0)).count() == 0


def test_quality_classifier(spark, odd, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    out = QUERIES["op6_quality_classifier"](spark, SF)
    rows = out.join(labels, "doc_id").filter("held_out").collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in out.collect())
    assert sum(r["predicted"] == r["quality"] for r in rows) / len(rows) >= 0.9
    # held-out labels change nothing
    changed = labels.withColumn("quality", F.when(quality_model.held_out(F.col("doc_id")), 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = quality_model.fit(docs, labels), quality_model.fit(docs, changed)
    assert np.array_equal(a[0], b[0]) and a[1] == b[1]
    s = quality_model.Settings(max_train=20)
    none = quality_model.fit(odd, labels.limit(0), s)
    scored = quality_model.score(odd, *none, s).collect()
    assert len(scored) == len(ROWS) and all(r["score"] == 0.5 and r["predicted"] == 1 for r in scored)
    assert quality_model.score(odd.limit(0), *none, s).count() == 0
    table = np.random.default_rng(0).normal(size=s.buckets).astype(np.float32)
    many = [b"a b b c", None, b"", b"x", b"a b b c d e f"]
    plain = [1 / (1 + np.exp(-(0.1 + (table.astype(float)[f].mean() if len(f) else 0)))) for f in (quality_model.text_features(t, s) for t in many)]
    assert np.allclose(quality_model.Scorer(table, 0.1, s).score(many), plain)
    scorer = quality_model.Scorer(table, 0.1, s)  # equal texts, equal bits, whatever stands beside them
    alone, beside = scorer.score([many[4]])[0], scorer.score([b"q w e r t " * 50, many[4], None, many[4]])
    assert alone == beside[1] == beside[3]
    few = quality_model.Settings(max_train=20, max_train_bytes=1)
    assert quality_model.fit(docs, labels, few)[1] == 0.0  # no text fits the bound


def test_packing(spark, odd, docs, texts):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(token_counts.tokenizer_file("byte_bpe_50k.json"))
    ids = lambda t: np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
    for df, want in ((docs, [(i, ids(t)) for i, t in texts.items()]), (odd, [(r[0], ids(r[1])) for r in ROWS])):
        rows = packing.pack(df, block_docs=50).collect()
        assert sum(r["length"] for r in rows) == sum(len(a) for _, a in want)
        known = dict(want)
        for r in rows:
            part = known[r["doc_id"]][r["start"] : r["start"] + r["length"]].tobytes()
            assert r["ids"] == part and r["ids_crc32"] == zlib.crc32(part) and r["doc_tokens"] == len(known[r["doc_id"]])
        sequences = {}
        for r in rows:
            sequences.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
        for parts in sequences.values():
            at = 0
            for offset, n in sorted(parts):
                assert offset == at
                at += n
            assert at <= 1024
        if df is docs:
            assert sum(r["length"] for r in rows) / (1024 * len(sequences)) > 0.95
    assert packing.pack(odd.limit(0)).count() == 0
    encode, one = packing.encoder(token_counts.tokenizer_file("byte_bpe_50k.json")), " é<|endoftext|> it's 12 \n\n" * 9
    keep, packing.LONG_TEXT = packing.LONG_TEXT, len(one) - 1
    try:  # both encoders give the same ids
        assert np.array_equal(encode(one), ids(one)[:-1])
        packing.LONG_TEXT = len(one)
        assert np.array_equal(encode(one), ids(one)[:-1])
    finally:
        packing.LONG_TEXT = keep
    small = packing.pack(docs.coalesce(1), block_tokens=3000).groupBy("sequence_id").agg(F.sum("length").alias("n")).collect()
    assert sum(r["n"] for r in small) == sum(len(ids(t)) for t in texts.values()) and max(r["n"] for r in small) <= 1024
    pieces, count = packing.assign([900, 600, 500, 40, 30, 3], 1024, 1.0, 1 / 1024)
    assert count == 3 and sum(p[2] for p in pieces) == 2073
    assert [p[:3] for p in pieces[:3]] == [(0, 0, 900), (1, 0, 600), (2, 0, 500)]


def test_packing_cuts_only_where_nothing_fits():
    rng = np.random.default_rng(7)
    for lengths in (np.clip(rng.lognormal(4.5, 1.3, 2000), 1, 1023).astype(int).tolist(), rng.integers(1, 1024, 500).tolist()):
        pieces, count = packing.assign(lengths, 1024, 1.0, 1 / 1024)
        used, cost = [0] * count, [0.0] * count
        for item, start, n, s, offset in pieces:
            left = lengths[item] - start
            fit = [c for c, u in zip(cost, used, strict=True) if 1024 - u >= left]
            assert offset == used[s] and (n == left and cost[s] == min(fit) if fit else n < left)
            used[s] += n
            cost[s] += n + n * n / 1024
        assert sum(used) == sum(lengths)


def test_token_counts(odd, texts):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(token_counts.tokenizer_file("word_bpe_49k.json"))
    counter = token_counts.counter(token_counts.tokenizer_file("word_bpe_49k.json"))
    many = [*texts.values(), *(r[1] or "" for r in ROWS), "ΣΑΣ don't İstanbul ǅ é a b 12ab३ <|startoftext|><|endoftext|>!?", *(f"a{chr(c)}b {chr(c)}" for c in range(1, 0x3000))]
    assert counter.counts([t.encode() for t in many]) == [len(e.ids) for e in library.encode_batch(many, add_special_tokens=False)]
    out = {r["doc_id"]: r for r in token_counts.token_counts(odd, limit=2048).collect()}
    assert out[1]["n_tokens"] == 0 and out[1]["n_bytes"] == 0 and out[6]["over_limit"] and len(out) == 10
    assert token_counts.token_counts(odd.limit(0)).count() == 0
    assert len(counter.whole) > 30_000
    with pytest.raises(ValueError, match="word tokenizer"):
        token_counts.counter(token_counts.tokenizer_file("byte_bpe_50k.json"))


EMAIL, IP = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD, PHONE = re.compile(r"[0-9]([\x20-]?[0-9])+"), re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def plain_base(text):
    digits = lambda m: re.sub("[^0-9]", "", m.group())
    out = [(m.start(), 0, m.end()) for m in EMAIL.finditer(text)] + [(m.start(), 1, m.end()) for m in IP.finditer(text) if all(int(x) <= 255 for x in m.group().split("."))]
    out += [(m.start(), 2, m.end()) for m in CARD.finditer(text) if 12 <= len(digits(m)) <= 19 and pii.luhn(digits(m))]
    return sorted(out + [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 9 <= len(digits(m)) <= 15])


def test_personal_data(odd, texts):
    rng = np.random.default_rng(8)
    made = ["".join(rng.choice(list("a@.-+1 (9)%b0é"), rng.integers(1, 30))) for _ in range(5000)] + list(texts.values()) + ["4111 1111 1111 1111", "1" * 50_000, "a" * 50_000 + "@", "1.2.3.4.5.6.7.8"]
    assert all(pii.base_spans(t) == plain_base(t) for t in made)
    field = pii.Field(pii.trained(), pii.Settings())
    held, n, hit, wrong = np.random.default_rng(99), 0, 0, 0
    for _ in range(200):  # kinds that the base misses count; base spans are not the field's business
        text, gold = pii.sentence(held)
        base = pii.base_spans(text)
        free = {g for g in gold if not any(a < g[2] and b > g[0] for a, _, b in base)}
        added = set(pii.added_spans(text, base, field))
        n, hit, wrong = n + len(free), hit + len(free & added), wrong + len(added - free)
    assert hit / n >= 0.8 and wrong <= 0.1 * n
    out = {r["doc_id"]: r for r in pii.personal_data(odd).collect()}
    r = out[9]
    assert (r["n_email"], r["n_ip"], r["n_card"], r["n_phone"]) == (1, 1, 0, 1) and set(r["base"].split(",")) <= set(r["spans"].split(","))
    assert out[1]["base"] == out[1]["spans"] == "" and pii.personal_data(odd.limit(0)).count() == 0


def test_every_made_span_is_a_candidate():
    s, rng = pii.Settings(), np.random.default_rng(21)
    for _ in range(500):
        text, gold = pii.sentence(rng)
        tokens = [m.span() for m in pii.TOKEN.finditer(text)]
        spans = {(tokens[i][0], tokens[j - 1][1]) for j, begins in enumerate(pii.segments(tokens, text, s)) for i in begins}
        assert all((a, b) in spans for a, _, b in gold), (text, gold)


def test_field_decodes_the_best_segmentation():
    """The dynamic programme against all segmentations."""
    rng = np.random.default_rng(3)
    s = pii.Settings(max_tokens=6, buckets=64)
    for text in ("ab 555 1234 x", "(01) 234-5678", "a at b dot c 1234", "1234567 12 345", "é 12.34.56.78"):
        field = pii.Field(rng.normal(size=(s.buckets, len(pii.KINDS))) * 0.2, s)
        tokens, spans, found = field.lattice(text)
        score = {span: field.weights[f].sum(0).max() for span, f in zip(spans, found, strict=True)}

        def best(j):
            return 0.0 if not j else max([best(j - 1), *(best(i) + v for (i, k), v in score.items() if k == j)])

        got = field.decode(text)
        of = {(tokens[i][0], tokens[j - 1][1]): (i, j) for i, j in spans}
        assert abs(sum(score[of[a, b]] for a, _, b in got) - best(len(tokens))) < 1e-9
        assert all(x[2] <= y[0] for x, y in zip(got, got[1:], strict=False)) and spans


#: Written by hand: what the patterns miss stands between marks, with its kind.
BY_HAND = [
    "Reach our front desk under {phone:(212) 555-0187} until six.", "Her office is at 40 Elm Street, tel. {phone:020 7946 0958}.", "Write to {email:jane.roe [at] example [dot] org} for the 2019 report.",
    "My mobile: {phone:0171 555 4321}, or leave a note in room 512.", "Please call {phone:5551234567} about order 20391.", "Contact {email:bob at mail dot example dot com} before 12/05/2021.",
    "Phone {phone:555-867-5309} and ask for the manager.", "The relay answered from {ip:10[.]0[.]14[.]7} at 09:41:22.", "Fax {phone:(030) 901-8204} is out of service since 1998.", "Send it to {email:sales (at) example (dot) net} by 5 p.m.",
    "In 1987 about 12,500 people lived there, 3.4 per household.", "Version 4.12.7 fixed bug 20931 on 2021-03-04.", "The score was 101-98 after 48 minutes.", "We met at noon and ate 24 dot cakes.", "ISBN 9780306406157 costs 23.50 or 19.99 used.",
    "Chapters 3 - 7 cover pages 120-188.", "Pi is 3.14159 26535 89793, as far as I know.", "Order 48213390 shipped in 3 boxes of 12 x 30 x 45 cm.", "The id is 3fa4c9e07712bd55a8e90c1f.", "From 10:30 to 11:45 the line 7 bus was late (15 min).",
]


def test_field_on_sentences_by_hand():
    field = pii.Field(pii.trained(), pii.Settings())
    n = hit = wrong = 0
    for line in BY_HAND:
        text, gold = "", set()
        for part in re.split(r"(\{[a-z]+:[^}]*\})", line):
            if part.startswith("{"):
                kind, _, part = part[1:-1].partition(":")
                gold.add((len(text), pii.KINDS.index(kind), len(text) + len(part)))
            text += part
        base = pii.base_spans(text)
        added = set(pii.added_spans(text, base, field))
        n, hit, wrong = n + len(gold), hit + len(gold & added), wrong + len(added - gold)
    print(n, hit, wrong)
    assert hit >= 0.7 * n and wrong <= 0.2 * n, (n, hit, wrong)


def test_sharding(odd, docs, texts):
    for df, n in ((docs, len(texts)), (odd, len(ROWS))):
        rows = sharding.stratified_shards(df, 8).collect()
        counts = Counter(r["shard"] for r in rows)
        assert len(rows) == n and max(counts.values()) - min(counts.get(s, 0) for s in range(8)) <= 1
        for s in counts:
            assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(counts[s]))
    rows = sharding.stratified_shards(docs, 4).collect()
    for source in {r["source"] for r in rows}:
        per = Counter(r["shard"] for r in rows if r["source"] == source)
        assert max(per.values()) - min(per.get(s, 0) for s in range(4)) <= 2
    assert all(r["size"] == len(texts[r["doc_id"]].encode()) + 1 and r["text_crc32"] == zlib.crc32(texts[r["doc_id"]].encode()) for r in rows)
    # the law, by a plain version: fractions of seeded ranks within sources, cut evenly
    light = [(r["source"], hashlib.md5(f"7:{r['doc_id']}".encode()).hexdigest(), r["doc_id"], r["text_crc32"]) for r in rows]
    spread = []
    for source in {x[0] for x in light}:
        own = sorted(x for x in light if x[0] == source)
        spread += [((i + 0.5) / len(own), *x[1:]) for i, x in enumerate(own)]
    want = {x[2]: (i * 4 // len(spread), i) for i, x in enumerate(sorted(spread))}
    first = {s: min(i for q, i in want.values() if q == s) for s in range(4)}
    assert {r["doc_id"]: (r["shard"], r["slot"]) for r in rows} == {d: (s, i - first[s]) for d, (s, i) in want.items()}
    assert sharding.stratified_shards(odd.limit(0)).count() == 0


@pytest.mark.parametrize("name", ["op1_line_dedup", "op4_ngram_jaccard_join", "op5_quality_rules", "op10_sharding"])
def test_query_against_sql(spark, duck, name):
    from basket_miner.llm.oracles import ORACLES

    df, want = QUERIES[name](spark, SF), duck.sql(ORACLES[name])
    cols = sorted(df.columns)
    at = [want.columns.index(c) for c in cols]
    assert sorted(repr(tuple(r[c] for c in cols)) for r in df.collect()) == sorted(repr(tuple(r[i] for i in at)) for r in want.fetchall())


def test_digest_columns(spark, texts):
    out = {r["doc_id"]: r for r in QUERIES["op9_personal_data"](spark, SF).collect()}
    for i, t in texts.items():
        text = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in plain_base(t))
        assert out[i]["base_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert json.dumps(sorted(QUERIES)) and len(QUERIES) == 10


def test_freed_memory_is_handed_back():
    """op2: what a task has freed does not stay with its worker."""
    rss = lambda: int(open("/proc/self/statm").read().split()[1]) * 4096 / 1e6
    blocks = [np.ones(8000) for _ in range(3200)]  # about 200 MB in pieces that malloc keeps
    full, last = rss(), blocks[-1]
    del blocks
    passages.hand_back()
    assert rss() < full - 150 and last.sum() == 8000
