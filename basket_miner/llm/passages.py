"""Substring dedup: paragraphs by content, MinHash bands, verified Jaccard, removals by components.

A paragraph is a run of `words` words that begins at an anchor; anchors are chosen by the words' own
hashes (the least of every `gap` places), so a passage of words + gap words or more has the same
paragraphs wherever it stands, whatever the line breaks. Paragraphs collide when a band of their
MinHash signature over 5-word shingles agrees; the number of bands and rows is the cheapest with the
wanted recall at the threshold. Equal paragraphs are one content; different contents that collide are
verified by exact Jaccard similarity, and verified pairs make components. In each component the
occurrence with the smallest (id, place) stays, with those of its document that overlap it one after
another; the others are removals.

A key may hold many contents. Of a content's possible partners under a key (by sketches of 64 bits, which
pass over nothing similar) the first and the last are verified at once. What then lies in different
components of a key is met by the key's rare shingles: of two similar sets, some shingle is among the first
few of both, in any one order, so contents are listed by those and all pairs of a list are verified. Keys
are dealt to tasks by their hash; a key of very many contents is dealt by its shingles' lists instead.

A removed span is then grown word by word, left and right, as long as it agrees with the occurrence that
stays, so a repeated passage is found whole and not from its first anchor to its last. Each removed word has
an equal (or, inside a similar paragraph, a similar) one at a smaller (id, place), so one always stays.

Collisions are found in buckets of packed arrays. A task forwards a content that several of its texts
hold for two of them, so a passage found everywhere costs a bucket two entries a task. Equal texts are one text;
the later ones are removed whole.

Defined cases: null, empty and shorter texts (under `words` words) have no paragraph and no row; rows
without an id are not looked at; rows that repeat under one id are one document; ids may be of any type that
can be ordered; empty tables give no rows; extra columns are not read.
"""

from __future__ import annotations

import ctypes
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import map_arrow
from .common import NEAR_DEN, NEAR_NUM, SHINGLE_WORDS, column_bytes, bounded, components, discard, hashed_words, numbered_ids, small_or_not, stored, text_bytes, tick, windows, without

RECORD = np.dtype([("key", "<u8"), ("content", "<u8"), ("doc", "<i8"), ("place", "<i4"), ("bits", "<u8")])
PLACE = np.dtype([("content", "<u8"), ("doc", "<i8"), ("place", "<i4")])
#: The last place of a content that several documents hold.
ELSEWHERE = 1 << 30
#: The last bits of a key are its band.
BAND_BITS = 6
#: Records that a bucket should hold, and that a task gathers before it sends them.
BUCKET_RECORDS, FLUSH = 1 << 18, 1 << 18
#: Contents of one key above which equal parts of sketches are looked for first.
SPLIT = 2048
#: Pairs that are verified at a time; posts that a task of the last round should hold, and a key at most.
VERIFY, ROUND_POSTS, KEY_POSTS = 8192, 1 << 16, 1 << 18
#: Texts whose paragraphs are hashed together.
TEXTS = 250
WORD = re.compile(rb"[^ \t-\r]+")


@dataclass(frozen=True)
class Settings:
    words: int = 25
    gap: int = 25
    k: int = SHINGLE_WORDS
    num: int = NEAR_NUM
    den: int = NEAR_DEN
    recall: float = 0.99

    def bands(self) -> tuple[int, int]:
        """(bands, rows a band): fewest hashes, then most rows, with the recall at the threshold."""
        t = self.num / self.den
        fits = [(b * r, -r, b, r) for r in range(1, 5) for b in range(1, 65) if 1 - (1 - t**r) ** b >= self.recall]
        return min(fits)[2:]

    def differing(self) -> int:
        """Shingles that are in one only of two similar paragraphs, at most."""
        return 2 * (self.words - self.k + 1) * (self.den - self.num) // (self.den + self.num)


def sliding(a: np.ndarray, k: int, f: np.ufunc = np.minimum) -> np.ndarray:
    """Minimum, maximum or union of each run of k."""
    size = 1
    while 2 * size <= k:
        a = f(a[:-size], a[size:])
        size *= 2
    return f(a[: len(a) - (k - size)], a[k - size :]) if k > size else a


def ordered(shingles: np.ndarray, n: int) -> np.ndarray:
    """The n-th order of shingles: their hashes times an odd number; the least is the MinHash."""
    return shingles * np.uint64(0x94D049BB133111EB + 2 * 0x9E3779B97F4A7C15 * n & 0xFFFFFFFFFFFFFFFF)


def anchors(x: np.ndarray, low: np.ndarray, high: np.ndarray, gap: int) -> np.ndarray:
    """Places whose value is the least of some run of gap places of its text, or of all of a shorter text; x has texts at low to high."""
    found = []
    if len(x) >= gap:
        least = sliding(x, gap)
        inside = np.zeros(len(least) + 1, np.int64)  # runs that lie in one text
        long = high - low >= gap
        np.add.at(inside, low[long], 1)
        np.add.at(inside, high[long] - gap + 1, -1)
        least[np.cumsum(inside[:-1]) == 0] = 0
        pad = np.zeros(gap - 1, x.dtype)
        found.append(np.flatnonzero((x == sliding(np.concatenate([pad, least, pad]), gap, np.maximum)) & (x > 0)))
    for a, b in zip(low.tolist(), high.tolist(), strict=True):
        if 0 < b - a < gap:
            found.append(a + np.flatnonzero(x[a:b] == x[a:b].min()))
    return np.sort(np.concatenate(found)) if found else np.empty(0, np.int64)


def paragraphs(texts: list[bytes | None], s: Settings) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[np.ndarray], np.ndarray]:
    """The text, place, content hash, band keys and sketch of all texts' paragraphs."""
    a, bounds = hashed_words(texts)
    shingles, width = windows(a, s.k), s.words - s.k + 1
    fits = bounds[1:] - bounds[:-1] >= s.words
    low, high = bounds[:-1][fits], bounds[1:][fits]
    at = anchors(shingles, low, high - s.k + 1, s.gap)
    of = np.searchsorted(bounds, at, "right") - 1
    whole = at + s.words <= bounds[of + 1]
    at, of = at[whole], of[whole]
    inner = shingles[at[:, None] + np.arange(width)] if len(at) else np.empty((0, width), np.uint64)
    bands, rows = s.bands()
    keys = []
    for b in range(bands):
        key = np.full(len(at), b + 1, np.uint64)
        for r in range(rows):
            key = (key ^ ordered(inner, b * rows + r + 1).min(1)) * np.uint64(0x9E3779B97F4A7C15)
        keys.append((key ^ (key >> np.uint64(29))) << np.uint64(BAND_BITS) | np.uint64(b))
    bits = np.bitwise_or.reduce(np.uint64(1) << (inner >> np.uint64(58)), axis=1)
    return of, at - bounds[of], windows(a, s.words)[at], keys, bits


def runs(*columns: np.ndarray) -> np.ndarray:
    """Where a new value begins in sorted columns."""
    new = np.zeros(len(columns[0]), bool)
    new[:1] = True
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return np.flatnonzero(new)


def several(group: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """Whether each group (numbered by group) has more than one document."""
    n = int(group[-1]) + 1 if len(group) else 0
    low, high = np.full(n, np.iinfo(np.int64).max), np.full(n, np.iinfo(np.int64).min)
    np.minimum.at(low, group, doc)
    np.maximum.at(high, group, doc)
    return low < high


def numbered(starts: np.ndarray, n: int) -> np.ndarray:
    out = np.zeros(n, np.int64)
    out[starts[1:]] = 1
    return np.cumsum(out)


def placed(records: np.ndarray) -> np.ndarray:
    """The distinct places of records."""
    out = np.empty(len(records), PLACE)
    for name in PLACE.names:
        out[name] = records[name]
    return np.unique(out)


def combine(records: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(to send, known): a content of several documents is known here, by its first band; two of them are sent a key."""
    records = records[np.lexsort((records["place"], records["doc"], records["content"], records["key"]))]
    starts = runs(records["key"], records["content"])
    group = numbered(starts, len(records))
    many = several(group, records["doc"])
    send = ~many[group]
    send[starts] = send[np.append(starts[1:], len(records)) - 1] = True
    return records[send], records[many[group] & first_band(records)]


def first_band(records: np.ndarray) -> np.ndarray:
    return records["key"] & np.uint64((1 << BAND_BITS) - 1) == 0


def facing(key: np.ndarray, bits: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """All pairs of places (some twice) with one key (sorted) whose sketches differ in at most `most` bits."""
    def lags(order: np.ndarray, same: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        own, left, lag = bits[order], np.arange(len(order)), 0
        while len(left):
            lag += 1
            left = left[left + lag < len(order)]
            left = left[same[left] == same[left + lag]]
            hit = left[np.bitwise_count(own[left] ^ own[left + lag]) <= most]
            if len(hit):
                a, b = order[hit], order[hit + lag]
                yield np.minimum(a, b), np.maximum(a, b)

    starts = runs(key)
    group = numbered(starts, len(key))
    large = np.diff(np.append(starts, len(key)))[group] > SPLIT if len(key) else group > 0
    few = np.flatnonzero(~large)
    yield from lags(few, group[few])
    many = np.flatnonzero(large)
    if len(many):  # sketches that differ in `most` bits are equal in one of most + 1 parts
        edges = np.linspace(0, 64, most + 2).astype(int).tolist()
        for low, high in zip(edges, edges[1:], strict=False):
            part = (bits[many] >> np.uint64(low)) & np.uint64((1 << (high - low)) - 1)
            order = np.lexsort((part, group[many]))
            same = numbered(runs(group[many][order], part[order]), len(order))
            yield from lags(many[order], same)


def collide(records: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(members, pairs, posts): records of keys that several documents hold, pairs of contents to verify first,
    and a record of each content that has a possible partner under such a key.

    Equal contents share the keys of all bands, so a content of several documents is named by its first band only.
    """
    records = records[np.lexsort((records["place"], records["doc"], records["content"], records["key"]))]
    starts = runs(records["key"])
    group = numbered(starts, len(records))
    shared = several(group, records["doc"])[group]
    contents = numbered(runs(records["key"], records["content"]), len(records))
    named = shared & (first_band(records) | ~several(contents, records["doc"])[contents])
    members = records[shared]
    one = members[runs(members["key"], members["content"])] if len(members) else members
    first, last = np.full(len(one), len(one)), np.full(len(one), -1)
    for a, b in facing(one["key"], one["bits"], most):
        for x, y in ((a, b), (b, a)):
            np.minimum.at(first, x, y)
            np.maximum.at(last, x, y)
    met = np.flatnonzero(last >= 0)
    content = one["content"]
    pairs = np.concatenate([np.stack([content[met], content[partner[met]]], 1) for partner in (first, last)])
    return records[named], np.unique(np.sort(pairs, 1), axis=0), one[met]


def shared_prefixes(key: np.ndarray, sets: np.ndarray, size: np.ndarray, s: Settings) -> tuple[np.ndarray, np.ndarray]:
    """(list number, row), sorted: rows by the shingles that a similar set under the same key must share one of.

    The order is by how many sets of the key hold a shingle, rare first; what one set holds alone is in no list.
    """
    row = np.repeat(np.arange(len(size)), size)
    flat = sets[np.arange(sets.shape[1]) < size[:, None]]
    tag = (flat ^ key[row] * np.uint64(0x9E3779B97F4A7C15)) * np.uint64(0xD6E8FEB86659FD93)
    _, number, count = np.unique(tag, return_inverse=True, return_counts=True)
    order = np.lexsort((number, count[number], row))
    row, number = row[order], number[order]
    place = np.arange(len(order)) - (np.cumsum(size) - size)[row]
    first = (place < (size + (-size * s.num // s.den) + 1)[row]) & (count[number] > 1)
    row, number = row[first], number[first]
    order = np.lexsort((row, number))
    return number[order], row[order]


def between(posts: pa.Table, s: Settings) -> pa.Table:
    """Similar pairs of contents that share a key and lie in different components; what a pair joins is one component from then on."""
    content, label, key, doc, place, last = (np.asarray(posts.column(c)).copy() for c in ("content", "label", "key", "doc", "place", "last"))
    shingles = posts.column("shingles").combine_chunks()
    size = np.asarray(shingles.value_lengths()).astype(np.int64)
    sets, there = np.zeros((len(size), s.words - s.k + 1), np.uint64), np.arange(s.words - s.k + 1) < size[:, None]
    sets[there] = np.asarray(shingles.flatten()).view(np.uint64)
    number, row = shared_prefixes(key.view(np.uint64), sets, size, s)
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := parent.get(x, x)) != x:
            parent[x] = x = parent.get(up, up)
        return x

    out, left, lag = [np.empty((0, 2), np.int64)], np.arange(len(row)), 0
    while len(left):
        lag += 1
        left = left[left + lag < len(row)]
        left = left[number[left] == number[left + lag]]
        for at in range(0, len(left), VERIFY):
            a, b = row[left[at : at + VERIFY]], row[left[at : at + VERIFY] + lag]
            apart = np.maximum(last[a] - place[b], last[b] - place[a]) >= s.words  # overlaps in one text are no repeat
            ok = (label[a] != label[b]) & ((doc[a] != doc[b]) | apart)
            a, b = a[ok], b[ok]
            common = np.zeros(len(a), np.int64)
            for j in range(sets.shape[1]):
                common += ((sets[b] == sets[a, j][:, None]) & there[b]).any(1) & there[a, j]
            ok = s.den * common >= s.num * (size[a] + size[b] - common)
            met = len(out)
            for x, y in zip(a[ok].tolist(), b[ok].tolist(), strict=True):
                p, q = find(int(label[x])), find(int(label[y]))
                if p != q:
                    parent[max(p, q)] = min(p, q)
                    out.append(content[[[x, y]]])
            if len(out) > met:
                known, back = np.unique(label, return_inverse=True)
                label = np.array([find(x) for x in known.tolist()], np.int64)[back]
    found = np.concatenate(out)
    return pa.table({"a": pa.array(np.ascontiguousarray(found[:, 0])), "b": pa.array(np.ascontiguousarray(found[:, 1]))})


def between_and_back(posts: pa.Table, s: Settings) -> pa.Table:
    found = between(posts, s)
    hand_back()
    return found


def dealt(rest: DataFrame, s: Settings, key_posts: int = KEY_POSTS) -> DataFrame:
    """Posts with the number of the task that holds their key; keys of more than key_posts posts are replaced by lists of rare shingles."""
    sizes = rest.groupBy("key").agg(F.count("*").alias("n"))
    large = stored(sizes.filter(F.col("n") > key_posts).select("key"), "large-keys")
    if large.limit(1).count():
        few = small_or_not(large)
        hot = rest.join(few, "key", "left_semi")
        held = hot.select("key", "content", F.explode("shingles").alias("x"))
        shared = held.groupBy("key", "x").agg(F.count("*").alias("n")).filter("n > 1")
        prefix = held.join(shared, ["key", "x"], "left").groupBy("key", "content").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("n", F.lit(1)).alias("n"), "x"))).alias("xs"))  # one content's shingles
        firsts = F.slice("xs", 1, F.size("xs") + F.floor(-F.size("xs") * s.num / s.den).cast("int") + 1)
        lists = prefix.select("key", "content", F.explode(firsts).alias("x")).filter("x.n > 1").select("key", "content", F.xxhash64("key", "x.x").alias("list"))
        spread = hot.join(lists, ["key", "content"]).drop("key").withColumnRenamed("list", "key").select(*rest.columns)
        rest = rest.join(few, "key", "left_anti").unionByName(spread)
    groups = max(8, rest.count() // ROUND_POSTS)
    return rest.withColumn("task", F.pmod(F.xxhash64("key"), F.lit(groups)).cast("int"))


def hand_back() -> None:
    """Return freed memory to the system: a worker lives on after its task, and so would its largest task's memory."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # where the C library has it
    if trim is not None:
        trim(0)


def collisions(texts: DataFrame, s: Settings, buckets: int) -> DataFrame:
    """content, doc, place of colliding paragraphs; or content, other for pairs to verify; or content, key, bits of posts."""
    most = s.differing()

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n, turn = [], 0, 0

        def flush() -> pa.RecordBatch:
            nonlocal turn
            send, known = combine(np.concatenate(held))
            bucket = ((send["key"] >> np.uint64(BAND_BITS)) % np.uint64(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            send, bucket = send[order], bucket[order]
            cut = runs(bucket)
            ends = np.append(cut[1:], len(send))
            turn += 1
            places = [int(bucket[c]) for c in cut]
            passed = {places[(turn * 7919) % len(places)]: placed(known).tobytes()} if len(known) else {}
            return pa.RecordBatch.from_arrays([pa.array(places, pa.int32()), pa.array([send[a:b].tobytes() for a, b in zip(cut, ends, strict=True)], pa.binary()), pa.array([passed.get(p, b"") for p in places], pa.binary())], names=["bucket", "sent", "known"])

        for batch in batches:
            for start in range(0, batch.num_rows, TEXTS):
                part = batch.slice(start, TEXTS)
                of, at, content, keys, bits = paragraphs(column_bytes(part, "text"), s)
                doc = np.asarray(part.column(0))[of]
                for key in keys:
                    r = np.empty(len(at), RECORD)
                    r["key"], r["content"], r["doc"], r["place"], r["bits"] = key, content, doc, at, bits
                    held.append(r)
                    n += len(r)
                if n >= FLUSH:
                    yield flush()
                    held, n = [], 0
        if n:
            yield flush()
        hand_back()

    def meet(group: pa.Table) -> pa.Table:
        members, pairs, posts = collide(np.concatenate([np.frombuffer(x.as_buffer(), RECORD) for x in group.column("sent")]), most)
        known = [np.frombuffer(x.as_buffer(), PLACE) for x in group.column("known") if len(x.as_py())]
        own = np.unique(np.concatenate([placed(members), *known]))
        long = lambda x: np.ascontiguousarray(x).view(np.int64)
        blocks = ({"content": long(own["content"]), "doc": long(own["doc"]), "place": own["place"]}, {"content": long(pairs[:, 0]), "other": long(pairs[:, 1])}, {"content": long(posts["content"]), "key": long(posts["key"]), "bits": long(posts["bits"])})
        out = pa.concat_tables([pa.table([pa.array(np.ascontiguousarray(x[n]), kind) if n in x else pa.nulls(len(x["content"]), kind) for n, kind in columns.items()], names=list(columns)) for x in blocks])
        del members, pairs, posts, known, own, blocks
        hand_back()
        return out

    columns = {"content": pa.int64(), "doc": pa.int64(), "place": pa.int32(), "other": pa.int64(), "key": pa.int64(), "bits": pa.int64()}
    sent = map_arrow(texts.select("node", "text"), emit, "bucket int, sent binary, known binary")
    return sent.groupBy("bucket").applyInArrow(meet, "content long, doc long, place int, other long, key long, bits long")


def texts_at(wanted: DataFrame, texts: DataFrame) -> DataFrame:
    """doc, at (what is wanted of it, structs), text."""
    places = wanted.groupBy("doc").agg(F.collect_list(F.struct(*(c for c in wanted.columns if c != "doc"))).alias("at"))  # one text's places
    return texts.withColumnRenamed("node", "doc").join(F.broadcast(places) if bounded(wanted) else places, "doc").select("doc", "at", "text")


def keyed_shingles(wanted: DataFrame, texts: DataFrame, s: Settings) -> DataFrame:
    """content, doc, place, last and the paragraph's shingles, for wanted (content, doc, place, last)."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            contents, docs, at_words, lasts, shingles = [], [], [], [], []
            hashes, bounds = hashed_words(column_bytes(batch, "text"))
            for i, (doc, at) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                a = windows(hashes[bounds[i] : bounds[i + 1]], s.k).view(np.int64)
                for x in at:
                    if x["place"] + s.words - s.k < len(a):  # else a second text under the same id
                        contents.append(x["content"])
                        docs.append(doc)
                        at_words.append(x["place"])
                        lasts.append(x["last"])
                        shingles.append(np.unique(a[x["place"] : x["place"] + s.words - s.k + 1]).tolist())
            yield pa.RecordBatch.from_arrays([pa.array(contents, pa.int64()), pa.array(docs, pa.int64()), pa.array(at_words, pa.int32()), pa.array(lasts, pa.int32()), pa.array(shingles, pa.list_(pa.int64()))], names=["content", "doc", "place", "last", "shingles"])

    return map_arrow(texts_at(wanted, texts), run, "content long, doc long, place int, last int, shingles array<bigint>")


def surroundings(wanted: DataFrame, texts: DataFrame, s: Settings) -> DataFrame:
    """doc, place, side and the 32-bit hashes of up to `gap` words before (side -1, nearest first) or from (side 1) a place."""
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            hashes, bounds = hashed_words(column_bytes(batch, "text"))
            for i, (doc, at) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                a = (hashes[bounds[i] : bounds[i + 1]] >> np.uint64(32)).astype(np.uint32).view(np.int32)
                for x in at:
                    p = x["place"]
                    rows.append((doc, p, x["side"], (a[p : p + s.gap] if x["side"] > 0 else a[max(0, p - s.gap) : p][::-1]).tolist()))
            columns = list(zip(*rows, strict=True)) or [()] * 4
            kinds = (pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=["doc", "place", "side", "near"])

    found = map_arrow(texts_at(wanted, texts), run, "doc long, place int, side int, near array<int>")
    return found.groupBy("doc", "place", "side").agg(F.max("near").alias("near"))  # one, where an id has several texts


def merged(spans: DataFrame) -> DataFrame:
    """Spans (doc, removed, start, end, first, last) joined where they overlap or touch; first and last name the content and passage at the ends."""
    order = Window.partitionBy("doc", "removed").orderBy("start", "end")  # one document's spans
    reach = F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1))
    runs_ = spans.withColumn("new", (F.coalesce(reach, F.lit(-1)) < F.col("start")).cast("int")).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return runs_.groupBy("doc", "removed", "run").agg(F.min(F.struct("start", "first")).alias("l"), F.max(F.struct("end", "last")).alias("r"), F.min("passage").alias("passage")).select(
        "doc", "removed", F.col("l.start").alias("start"), F.col("r.end").alias("end"), F.col("l.first").alias("first"), F.col("r.last").alias("last"), "passage"
    )


def grown(spans: DataFrame, first: DataFrame, contents: DataFrame, texts: DataFrame, s: Settings) -> DataFrame:
    """Merged spans, and further ones beside their ends, over words that agree with an earlier occurrence: the first of
    the same content (content, c), or that of the passage (passage, x) where there is no earlier one."""
    end = lambda side: spans.filter("removed").select("doc", F.col("start" if side < 0 else "end").alias("place"), F.lit(side).alias("side"), F.col("first.*" if side < 0 else "last.*"))
    own_place = F.when(F.col("side") < 0, F.col("place")).otherwise(F.col("place") - s.words)
    known = end(-1).union(end(1)).join(small_or_not(first), "passage").join(small_or_not(contents), "content", "left")
    origin = F.when(F.col("c") < F.struct("doc", own_place.cast("int").alias("place")), F.col("c")).otherwise(F.col("x"))
    known = known.withColumn("o", origin).withColumn("kept_place", F.when(F.col("side") < 0, F.col("o.place")).otherwise(F.col("o.place") + s.words).cast("int"))
    ends = stored(known.select("doc", "place", "side", F.col("o.doc").alias("kept"), "kept_place", F.struct("content", "passage").alias("of")), "ends")
    near = stored(surroundings(ends.select("doc", "place", "side").union(ends.select("kept", "kept_place", "side")).distinct(), texts, s), "near-ends")
    theirs = near.select(F.col("doc").alias("kept"), F.col("place").alias("kept_place"), "side", F.col("near").alias("other"))
    differs = F.array_position(F.zip_with("near", "other", lambda x, y: ~x.eqNullSafe(y)), True)
    equal = F.when(differs == 0, F.size("near")).otherwise(differs - 1).cast("int")
    more = ends.join(near, ["doc", "place", "side"]).join(theirs, ["kept", "kept_place", "side"]).withColumn("more", equal).filter("more > 0")
    low = lambda at: F.when(F.col("side") < 0, F.col(at) - F.col("more")).otherwise(F.col(at)).alias("start")
    high = lambda at: F.when(F.col("side") < 0, F.col(at)).otherwise(F.col(at) + F.col("more")).alias("end")
    there = more.groupBy("kept", "side", "kept_place").agg(F.max("more").alias("more"), F.min("of").alias("of"))
    added = more.select("doc", F.lit(True).alias("removed"), low("place"), high("place"), "of").union(there.select("kept", F.lit(False), low("kept_place"), high("kept_place"), "of"))
    return spans.unionByName(added.select("doc", "removed", "start", "end", F.col("of").alias("first"), F.col("of").alias("last"), F.col("of.passage").alias("passage")))


def verified(pairs: DataFrame, shingles: DataFrame, s: Settings) -> DataFrame:
    """The pairs (a, b) of contents whose shingles are similar."""
    common = F.size(F.array_intersect("sa", "sb"))
    side = lambda c: shingles.select(F.col("content").alias(c), *(F.col(f"w.{n}").alias(f"{n[0]}{c}") for n in ("doc", "place", "last", "shingles")))
    apart = F.greatest(F.col("la") - F.col("pb"), F.col("lb") - F.col("pa")) >= s.words  # overlaps in one text are no repeat
    near = pairs.join(side("a"), "a").join(side("b"), "b").filter((F.col("da") != F.col("db")) | apart)
    return near.filter(s.den * common >= s.num * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def repeats(docs: DataFrame, s: Settings = Settings(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:  # noqa: B008
    """Spans of documents that repeat elsewhere: the id, start_word, n_words, passage_id, removed.

    passage_id is the same for occurrences of one component; where overlapping spans were merged, the
    least. removed is false for the occurrence that stays.
    """
    rows, ids = numbered_ids(docs.filter(tick(id_col).isNotNull()).select(tick(id_col).alias("id"), tick(text_col).alias("text"), F.md5(F.coalesce(tick(text_col), F.lit("")).cast("binary")).alias("fp")), "id", "doc")
    copies = stored(rows.groupBy("fp").agg(F.min("doc").alias("node"), F.count("*").alias("n")).filter("n > 1").select("fp", "node"), "copies")
    copied = stored(rows.join(small_or_not(copies), "fp").select("fp", "node", "doc", F.regexp_count("text", F.lit("[^ \t-\r]+")).cast("int").alias("n_words")).distinct(), "copied")
    later = copied.filter("doc > node").select("fp", "doc")
    texts = rows.join(small_or_not(later), ["doc", "fp"], "left_anti").select(F.col("doc").alias("node"), "text")

    records = s.bands()[0] * text_bytes(docs, text_col) // 6 * 2 // (s.gap + 1)
    found = stored(collisions(texts, s, max(8, records // BUCKET_RECORDS)), "collisions")
    members = stored(found.filter("doc is not null").select("content", "doc", "place").distinct(), "members")
    pairs = found.filter("other is not null").select(F.col("content").alias("a"), F.col("other").alias("b")).distinct()
    posts = found.filter("bits is not null").select("key", "content")
    last = F.when(F.col("x.doc") == F.col("y.doc"), F.col("y.place")).otherwise(F.lit(ELSEWHERE)).alias("last")
    wanted = members.groupBy("content").agg(F.min(F.struct("doc", "place")).alias("x"), F.max(F.struct("doc", "place")).alias("y")).join(posts.select("content").distinct(), "content", "left_semi").select("content", "x.doc", "x.place", last)
    shingles = stored(keyed_shingles(wanted, texts, s).groupBy("content").agg(F.min(F.struct("doc", "place", "last", "shingles")).alias("w")), "shingles")
    near = stored(verified(pairs, shingles, s), "near")
    first_labels = stored(components(near), "labels")
    labelled = posts.join(small_or_not(first_labels), posts["content"] == first_labels["node"], "left").select("key", "content", F.coalesce("label", "content").alias("label"))
    open_keys = labelled.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high")).filter("low < high").select("key")
    rest = stored(labelled.join(open_keys, "key", "left_semi").join(shingles.select("content", "w.doc", "w.place", "w.last", "w.shingles"), "content"), "rest")
    more = stored(dealt(rest, s).groupBy("task").applyInArrow(lambda g: between_and_back(g, s), "a long, b long"), "near-more")
    labels = stored(components(near.union(more)), "labels")
    for used in (found, shingles, near, first_labels, rest, more):
        discard(used)

    placed_ = stored(members.join(small_or_not(labels), members["content"] == labels["node"], "left").select(F.coalesce("label", "content").alias("passage"), "content", "doc", "place"), "placed")
    discard(members)
    contents = placed_.groupBy("content").agg(F.min(F.struct("doc", "place")).alias("c"), F.count("*").alias("n")).filter("n > 1").select("content", "c")
    first = stored(placed_.groupBy("passage").agg(F.min(F.struct("doc", "place")).alias("x"), F.max("doc").alias("last")).filter("last > x.doc").select("passage", "x"), "first")
    # both sides are stored, so a passage found everywhere is a skewed partition that adaptive execution splits
    spans = placed_.join(small_or_not(first), "passage").select("doc", "place", "content", "passage", F.col("x.doc").alias("kept"))
    order = Window.partitionBy("passage").orderBy("place")  # one passage's places in one document
    own = spans.filter("doc = kept").withColumn("new", (F.col("place") >= F.lag("place").over(order) + s.words).cast("int")).withColumn("removed", F.coalesce(F.sum("new").over(order), F.lit(0)) > 0)
    spans = spans.filter("doc <> kept").withColumn("removed", F.lit(True)).select("doc", "removed", "place", "content", "passage").union(own.select("doc", "removed", "place", "content", "passage"))
    ends = spans.select("doc", "removed", F.col("place").alias("start"), (F.col("place") + s.words).alias("end"), "passage", F.struct("content", "passage").alias("first"), F.struct("content", "passage").alias("last"))
    joined, contents = stored(merged(ends), "spans"), stored(contents, "contents")
    discard(placed_)
    whole = copied.filter(F.col("n_words") >= s.words).select("doc", (F.col("doc") > F.col("node")).alias("removed"), F.lit(0).alias("start"), F.col("n_words").alias("end"), F.xxhash64("fp").alias("passage"))
    whole = whole.withColumn("first", F.struct(F.col("passage").alias("content"), "passage")).withColumn("last", F.col("first"))
    out = merged(grown(joined, first, contents, texts, s).unionByName(whole))
    result = out.select("doc", F.col("start").cast("long").alias("start_word"), (F.col("end") - F.col("start")).cast("long").alias("n_words"), F.col("passage").alias("passage_id"), "removed")
    return ids(result).select(F.col("id").alias(id_col), "start_word", "n_words", "passage_id", "removed")


def remove_repeats(docs: DataFrame, spans: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the removed spans, plus n_removed_words; what stands between words stays with the word before it."""
    own = without(docs.columns, "n_removed_words")
    cuts = spans.filter("removed").groupBy(tick(id_col).alias("_id")).agg(F.collect_list(F.struct("start_word", "n_words")).alias("_cuts"))
    joined = docs.select(*map(tick, own)).join(cuts.hint("shuffle_hash"), F.col("_id") == tick(id_col), "left").drop("_id")
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own) + ", n_removed_words long"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, counts = [], []
            for raw, cut in zip(column_bytes(batch, text_col), batch.column(batch.num_columns - 1).to_pylist(), strict=True):
                n = 0
                if raw and cut:
                    starts = [m.start() for m in WORD.finditer(raw)] + [len(raw)]
                    gone = np.zeros(len(starts) - 1, bool)
                    for c in cut:
                        gone[c["start_word"] : c["start_word"] + c["n_words"]] = True
                    raw = raw[: starts[0]] + b"".join(raw[a:b] for a, b, g in zip(starts, starts[1:], gone, strict=False) if not g)
                    n = int(gone.sum())
                texts.append(raw)
                counts.append(n)
            at = batch.schema.get_field_index(text_col)
            columns = [*batch.columns[:-1], pa.array(counts, pa.int64())]
            columns[at] = pa.array(texts, pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays(columns, names=[*batch.schema.names[:-1], "n_removed_words"])

    return map_arrow(joined, run, schema)
