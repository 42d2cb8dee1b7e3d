"""N-gram Jaccard join: a size-aware heavy-light join that returns connected components.

Sets are the distinct k-word shingles of a text, as 64-bit hashes. One global order of shingles, rare
ones first, makes two sets of similarity at least num/den share a shingle among the first
n - ceil(n*num/den) + 1 of each, and a pair of shingles among the first n - ceil(n*num/den) + 2.

* Light sets (up to a boundary size) meet by fixed-size subsets: pairs of shingles of their prefix.
* Heavy sets, and light ones large enough to be similar to a heavy one, meet by inverted lists of
  single prefix shingles, with size and position filters.
* The boundary is the size of least estimated cost, from the histogram of sizes and the mean length of
  a list of a shared shingle.

How rare a shingle is comes from counting all shingles of all distinct texts, in buckets of packed
32-bit remainders. It goes out as three bitmaps of fixed size (found in 2, 16, 256 texts or more): what
is found once can link nothing and is not emitted, and passages that many texts share come last. The
bitmaps only shape the order; whatever they hold, the result is exact.

Lists give links in rounds: each member is first held against its lists' best centre, and components are
contracted. Then each open list (one with members of several components) is put in a random order and
neighbours of different components are compared, until a round finds nothing. Last come all remaining
pairs of an open list that lie in different components; a long list is cut in blocks, and a task compares
one block with another. So a group of copies costs a few comparisons an entry, and no link is lost. Equal
texts are one member.

near_components() gives the components. near_links() gives the links themselves: every pair of different
texts that is similar, with the documents of each text and their number of links. Its cost grows with the
number of links, so with the square of a group of near copies.

Defined cases: a text without words (or null) has no shingle and links with nothing; a text under k
words is one shingle; rows with one id are one node, so texts under the same id are linked; a row
without an id has no component, and a count only where its text has one elsewhere; empty tables give no rows; extra columns are not read.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import map_arrow
from .common import NEAR_DEN, NEAR_NUM, SHINGLE_WORDS, column_bytes, components, discard, numbered_ids, shingle_sets, small_or_not, stored, text_bytes, tick

#: Levels: found in so many texts or more, and the bits (as a power of two) of the level's map.
LEVELS = ((2, 27), (16, 24), (256, 24))
#: Shingles that a counting bucket should hold.
BUCKET_SHINGLES = 1 << 20
FLUSH = 1 << 20
#: Rounds of random chains before the rest is compared; entries of a list that one task orders, and compares.
MAX_CHAINS, CHAIN_PART, BLOCK = 3, 4096, 2048
#: A sketch has so many counters, as a power of two.
SKETCH_LOG2 = 7
#: Bins of the size histogram: sizes up to these.
BINS = np.unique(np.round(1.15 ** np.arange(0, 140)).astype(np.int64))


@dataclass(frozen=True)
class Threshold:
    num: int = NEAR_NUM
    den: int = NEAR_DEN
    k: int = SHINGLE_WORDS

    def overlap(self, n: int) -> int:
        """Shingles that a set of n shares at least with any similar set."""
        return -(-self.num * n // self.den)


# --- counting --------------------------------------------------------------------------------

def count_shingles(texts: DataFrame, t: Threshold, bits: int) -> tuple[list[bytes], np.ndarray, int, int]:
    """Bitmaps by level, the histogram of set sizes, and how many shingles are shared, how often in sum."""
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        starts = np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits) if bits else np.zeros(1, np.uint64)
        sizes, held, n = [], [], 0

        def flush() -> pa.RecordBatch:
            h = np.sort(np.concatenate(held))
            cut = [*np.searchsorted(h, starts).tolist(), len(h)]
            rest = ((h << np.uint64(bits)) >> np.uint64(32)).astype("<u4")
            full = [b for b in range(1 << bits) if cut[b + 1] > cut[b]]
            return pa.RecordBatch.from_arrays([pa.array(full, pa.int32()), pa.array([rest[cut[b] : cut[b + 1]].tobytes() for b in full], pa.binary())], names=["bucket", "payload"])

        for batch in batches:
            for s in shingle_sets(column_bytes(batch, "text"), t.k):
                if len(s):
                    sizes.append(len(s))
                    held.append(s)
                    n += len(s)
                    if n >= FLUSH:
                        yield flush()
                        held, n = [], 0
        if held:
            yield flush()
        if sizes:
            yield pa.RecordBatch.from_arrays([pa.array([-1], pa.int32()), pa.array([np.bincount(np.searchsorted(BINS, sizes), minlength=len(BINS) + 1).astype("<i8").tobytes()], pa.binary())], names=["bucket", "payload"])

    def merge(group: pa.Table) -> pa.Table:
        bucket, payloads = group.column("bucket")[0].as_py(), group.column("payload")
        if bucket < 0:
            out = [sum(np.frombuffer(p.as_py(), "<i8") for p in payloads).astype("<i8").tobytes(), b"", b""]
            shared = total = 0
        else:
            v = np.sort(np.concatenate([np.frombuffer(p.as_buffer(), "<u4") for p in payloads]))
            first = np.flatnonzero(np.concatenate([[True], v[1:] != v[:-1]]))
            count = np.diff(np.append(first, len(v)))
            out = []
            for level, log2 in LEVELS:
                width = log2 - bits
                bit = np.zeros(1 << width, bool)
                bit[v[first[count >= level]] >> np.uint32(32 - width)] = True
                out.append(zlib.compress(np.packbits(bit).tobytes(), 1))
            shared, total = int((count >= 2).sum()), int(count[count >= 2].sum())
        return pa.table([pa.array([bucket], pa.int32()), *(pa.array([x], pa.binary()) for x in out), pa.array([shared], pa.int64()), pa.array([total], pa.int64())], names=["bucket", "b0", "b1", "b2", "shared", "total"])

    rows = map_arrow(texts.select("text"), emit, "bucket int, payload binary").groupBy("bucket").applyInArrow(merge, "bucket int, b0 binary, b1 binary, b2 binary, shared long, total long").collect()
    histogram = next((np.frombuffer(r["b0"], "<i8") for r in rows if r["bucket"] < 0), np.zeros(len(BINS) + 1, np.int64))
    by = {r["bucket"]: r for r in rows}
    maps = [b"".join(zlib.decompress(by[b][f"b{i}"]) if b in by else bytes(1 << (log2 - bits - 3)) for b in range(1 << bits)) for i, (_, log2) in enumerate(LEVELS)]
    return maps, histogram, sum(r["shared"] for r in rows), sum(r["total"] for r in rows)


class Rarity:
    """The class of a shingle (0: in one text only) from the bitmaps."""

    def __init__(self, maps: list[bytes]) -> None:
        self.maps = [(np.frombuffer(m, np.uint8), np.uint64(64 - log2)) for m, (_, log2) in zip(maps, LEVELS, strict=True)]

    def of(self, h: np.ndarray) -> np.ndarray:
        out = np.zeros(len(h), np.int8)
        for level, (m, shift) in enumerate(self.maps):
            left = np.flatnonzero(out == level)
            a = h[left] >> shift
            on = (m[(a >> np.uint64(3)).astype(np.int64)] >> (np.uint8(7) - (a & np.uint64(7)).astype(np.uint8))) & 1
            out[left[on.astype(bool)]] += 1
        return out


def boundary(histogram: np.ndarray, shared: int, total: int, t: Threshold) -> int:
    """The set size up to which pairs of shingles cost less than inverted lists."""
    length = total / shared if shared else 2.0
    sizes = np.append(BINS, BINS[-1] * 2).astype(np.int64)
    spare = np.array([n - t.overlap(int(n)) for n in sizes], float)
    light = histogram * (spare + 2) * (spare + 1) / 2
    heavy = histogram * (spare + 1) * (1 + length)
    costs = [light[: i + 1].sum() + heavy[sizes >= int(b) * t.num / t.den].sum() for i, b in enumerate(sizes)]
    return int(sizes[int(np.argmin(costs))])


# --- keys ------------------------------------------------------------------------------------

def keys_of(s: np.ndarray, rarity: Rarity, limit: int, t: Threshold) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """List keys, their positions, and subset keys of a set (light sets only)."""
    n, none = len(s), np.empty(0, np.uint64)
    order = np.argsort(kind := rarity.of(s), kind="stable")
    spare = n - t.overlap(n)
    first = order[: spare + 2]
    ranked, shared = s[first], kind[first] > 0
    lists = places = subsets = none
    if n * t.den >= (limit + 1) * t.num:
        places = np.flatnonzero(shared[: spare + 1])
        lists = ranked[places]
    if n <= limit:
        x = ranked[shared] if n > 1 else np.repeat(ranked[shared], 2)
        i, j = np.triu_indices(len(x), 1)
        a, b = np.minimum(x[i], x[j]), np.maximum(x[i], x[j])
        subsets = (a * np.uint64(0x9E3779B97F4A7C15) ^ (b >> np.uint64(7))) * np.uint64(0xD6E8FEB86659FD93) + b
    return lists, places, subsets


def sketch_of(s: np.ndarray) -> bytes:
    """Counts of shingles by their first bits; a set too large for a counter gets more than it holds."""
    return np.minimum(np.bincount((s >> np.uint64(64 - SKETCH_LOG2)).astype(np.int64), minlength=1 << SKETCH_LOG2), 65535).astype("<u2").tobytes() if len(s) < 65536 else np.full(1 << SKETCH_LOG2, 65535, "<u2").tobytes()


def keyed_sets(texts: DataFrame, maps: list[bytes], limit: int, t: Threshold) -> DataFrame:
    """node, fp, n, lists, places, subsets, shingles, sketch; the arrays are empty for a set that shares nothing in its prefix."""
    sent = texts.sparkSession.sparkContext.broadcast(maps)  # bitmaps of the fixed sizes in LEVELS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rarity = Rarity(sent.value)
        for batch in batches:
            rows, held = [], 0
            for node, fp, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), shingle_sets(column_bytes(batch, "text"), t.k), strict=True):
                keys = keys_of(s, rarity, limit, t) if len(s) else (s, s, s)
                use = len(keys[0]) + len(keys[2]) > 0
                rows.append((node, fp, len(s), keys[0].view(np.int64), keys[1].astype(np.int32), keys[2].view(np.int64), s.view(np.int64) if use else np.empty(0, np.int64), sketch_of(s) if use else None))
                held += len(rows[-1][6]) + len(keys[2]) if use else 1
                if held >= FLUSH:
                    yield packed(rows)
                    rows, held = [], 0
            if rows:
                yield packed(rows)

    def packed(rows: list[tuple]) -> pa.RecordBatch:
        node, fp, n, *arrays, sketches = zip(*rows, strict=True)
        lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(x) for x in a])]), pa.int32()), pa.array(np.concatenate(a))) for a in arrays]
        return pa.RecordBatch.from_arrays([pa.array(node, pa.int64()), pa.array(fp, pa.string()), pa.array(n, pa.int64()), *lists, pa.array(sketches, pa.binary())], names=["node", "fp", "n", "lists", "places", "subsets", "shingles", "sketch"])

    return map_arrow(texts.select("node", "fp", "text"), run, "node long, fp string, n long, lists array<bigint>, places array<int>, subsets array<bigint>, shingles array<bigint>, sketch binary")


# --- links -----------------------------------------------------------------------------------

def similar(n, m, common, t: Threshold):
    return t.den * common >= t.num * (n + m - common)


def verified(pairs: DataFrame, sets: DataFrame, t: Threshold) -> DataFrame:
    """The pairs (a, b) whose sets are similar."""
    one, other = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa")), sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    common = F.size(F.array_intersect("sa", "sb"))
    return pairs.select("a", "b").join(one, "a").join(other, "b").filter(similar(F.size("sa"), F.size("sb"), common, t)).select("a", "b")


def fits(t: Threshold):
    """Size and position filters on columns n, p of one member and cn, cp of another; p is null for subset keys."""
    need = F.ceil(F.lit(t.num) * (F.col("n") + F.col("cn")) / F.lit(t.num + t.den))
    by_place = F.col("p").isNull() | (F.least(F.col("n") - F.col("p"), F.col("cn") - F.col("cp")) >= need)
    return (F.least("n", "cn") * t.den >= F.greatest("n", "cn") * t.num) & by_place


def shared_posts(used: DataFrame) -> DataFrame:
    """The entries (key, kind, node, n, p) of all lists with more than one entry."""
    posted = used.select("node", "n", F.explode(F.arrays_zip("lists", "places")).alias("x")).select("node", "n", F.col("x.lists").alias("key"), F.col("x.places").alias("p")).union(
        used.select("node", "n", F.explode("subsets").alias("key"), F.lit(None).cast("int").alias("p"))
    )
    kind = F.col("p").isNull().alias("kind")
    posted = posted.select("key", kind, "node", "n", "p")
    several = posted.groupBy("key", "kind").count().filter("count > 1").select("key", "kind")
    return stored(posted.join(several, ["key", "kind"], "left_semi"), "posts")


def links(sets: DataFrame, t: Threshold) -> DataFrame:
    """Links (a, b) between members that connect exactly what all links connect."""
    used = sets.filter(F.size("shingles") > 0)
    posts = shared_posts(used)

    # Round 1: every member against the centre that it shares most keys with.
    centre = posts.groupBy("key", "kind").agg(F.min(F.struct("node", "n", "p")).alias("c"))
    facing = posts.join(centre, ["key", "kind"]).withColumn("cn", F.col("c.n")).withColumn("cp", F.col("c.p")).filter(F.col("node") > F.col("c.node"))
    best = facing.filter(fits(t)).groupBy("node", F.col("c.node").alias("centre")).count().groupBy("node").agg(F.max(F.struct("count", -F.col("centre"))).alias("m"))
    tried = stored(best.select((-F.col("m.col2")).alias("a"), F.col("node").alias("b")), "tried-1")
    found = stored(verified(tried, sets, t), "links-1")

    # Chains: in each open list, in a new random order, neighbours of different components. Every round costs
    # at most a pair an entry, and a member meets about as many partners as it has keys.
    for turn in range(MAX_CHAINS):
        labelled = open_posts(posts, found)
        order = Window.partitionBy("key", "kind", F.pmod(F.xxhash64("node", F.lit(turn)), F.ceil(F.col("size") / CHAIN_PART))).orderBy(F.xxhash64("node", "key", F.lit(turn)), "node")
        facing = labelled.withColumn("c", F.lag(F.struct("node", "n", "p", "label")).over(order)).filter(F.col("c").isNotNull() & (F.col("label") != F.col("c.label"))).withColumn("cn", F.col("c.n")).withColumn("cp", F.col("c.p"))
        more = stored(facing.filter(fits(t)).select(F.least("node", "c.node").alias("a"), F.greatest("node", "c.node").alias("b")).distinct().join(tried, ["a", "b"], "left_anti"), "tried-more")
        new = stored(verified(more, sets, t), "links-more")
        discard(labelled)
        tried, found = tried.union(more), found.union(new)
        if not new.limit(1).count():
            break

    # Last: all that is left between components of an open list, where sketches leave it possible.
    labelled = open_posts(posts, found).join(used.select("node", "sketch"), "node")
    rest = stored(remaining(labelled, t).join(tried, ["a", "b"], "left_anti"), "tried-rest")
    return stored(found.union(verified(rest, sets, t)), "links")


def all_links(sets: DataFrame, t: Threshold) -> DataFrame:
    """Every link (a, b) between members, a < b."""
    used = sets.filter(F.size("shingles") > 0)
    posts = shared_posts(used)
    sizes = posts.groupBy("key", "kind").agg(F.count("*").alias("size"))
    single = posts.join(sizes, ["key", "kind"]).withColumn("label", F.col("node")).join(used.select("node", "sketch"), "node")
    tried = stored(remaining(single, t), "tried")
    found = stored(verified(tried, sets, t), "links")
    for read in (posts, tried):
        discard(read)
    return found


def remaining(labelled: DataFrame, t: Threshold, block: int = BLOCK) -> DataFrame:
    """Distinct pairs (a, b) that possible() leaves in the lists of labelled (key, kind, size, node, n, p, label, sketch).

    A list of at most `block` entries is one group. Of a longer one, those outside its largest component are dealt
    into rows of about `block`, all its entries into columns, and a group is a row against a column.
    """
    by_label = labelled.filter(F.col("size") > block).groupBy("key", "kind", "label").agg(F.count("*").alias("c"))
    long = by_label.groupBy("key", "kind").agg(F.sum("c").alias("entries"), F.max(F.struct("c", "label")).alias("top"))
    long = stored(long.select("key", "kind", F.col("top.label").alias("main"), F.ceil(F.col("entries") / block).alias("n_columns"), F.ceil(F.greatest(F.col("entries") - F.col("top.c"), F.lit(1)) / block).alias("n_rows")), "long-lists")
    at = labelled.join(small_or_not(long), ["key", "kind"], "left").select(
        "key", "kind", "node", "n", "p", "label", "sketch",
        F.explode(F.expr("""
            if(main is null, array(struct(0L as r, 0L as c, 'both' as side)), concat(
              transform(sequence(0L, n_rows - 1), x -> struct(x as r, pmod(xxhash64(node, 1), n_columns) as c, 'column' as side)),
              if(label = main, array(), transform(sequence(0L, n_columns - 1), x -> struct(pmod(xxhash64(node, 2), n_rows) as r, x as c, 'row' as side)))))""")).alias("at"),
    ).select("*", "at.r", "at.c", "at.side").drop("at")

    def compare(group: pa.Table) -> pa.Table:
        side = np.asarray(group.column("side").to_pylist())
        if side[0] == "both":
            return possible(group, t)
        return possible(group.filter(pa.array(side == "column")), t, group.filter(pa.array(side == "row")))

    return at.groupBy("key", "kind", "r", "c").applyInArrow(compare, "a long, b long").distinct()


def possible(members: pa.Table, t: Threshold, outside: pa.Table | None = None) -> pa.Table:
    """Pairs of a list's members of different components whose sizes, positions and sketches allow the similarity.

    A sketch counts a set's shingles by their first bits, so the sum of the lesser counts bounds what two
    sets share; that is nearly exact for copies of one text. Those `outside` (by default the members outside the
    largest component) are held against all members, one at a time, so nothing of a pair is kept but the pairs that pass.
    """
    if outside is None:
        label = np.asarray(members.column("label"))
        values, counts = np.unique(label, return_counts=True)
        outside = members.filter(pa.array(label != values[counts.argmax()]))
    if not members.num_rows or not outside.num_rows:
        return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
    ours = fields(outside)
    node, n, label, p, sketch = fields(members)
    out = [np.empty((0, 2), np.int64)]
    for other, m, component, place, counters in zip(*ours, strict=True):
        need = -(-t.num * (n + m) // (t.num + t.den))
        ok = (label != component) & (np.minimum(n, m) * t.den >= np.maximum(n, m) * t.num) & (np.minimum(n - p, m - place) >= need)
        ok = np.flatnonzero(ok)
        ok = ok[np.minimum(sketch[ok], counters).sum(1, dtype=np.int64) >= need[ok]]
        out.append(np.stack([np.minimum(node[ok], other), np.maximum(node[ok], other)], 1))
    found = np.unique(np.concatenate(out), axis=0)
    return pa.table({"a": pa.array(found[:, 0]), "b": pa.array(found[:, 1])})


def fields(members: pa.Table) -> tuple[np.ndarray, ...]:
    """node, n, label, p, sketch in arrays; a subset key has no position and filters nothing, as position 0 does."""
    node, n, label = (np.asarray(members.column(c)) for c in ("node", "n", "label"))
    p = np.asarray(members.column("p").fill_null(0))
    return node, n, label, p, np.frombuffer(b"".join(members.column("sketch").to_pylist()), "<u2").reshape(len(node), -1)


def open_posts(posts: DataFrame, found: DataFrame) -> DataFrame:
    """Members, with their component's label, of the lists that hold several components."""
    labels = stored(components(found), "labels")
    labelled = posts.join(small_or_not(labels), "node", "left").withColumn("label", F.coalesce("label", "node"))
    several = labelled.groupBy("key", "kind").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.count("*").alias("size")).filter("low < high").select("key", "kind", "size")
    return stored(labelled.join(several, ["key", "kind"]), "open")


def prepared(docs: DataFrame, t: Threshold, id_col: str, text_col: str) -> tuple[DataFrame, Callable, DataFrame, DataFrame]:
    """Rows (doc, fp), the way back to ids, the first document of each distinct text (fp, node, copies), and its sets."""
    rows, ids = numbered_ids(docs.select(tick(id_col).alias("id"), tick(text_col).alias("text"), F.md5(F.coalesce(tick(text_col), F.lit("")).cast("binary")).alias("fp")), "id", "doc")
    keyed = rows.filter("doc is not null")
    firsts = stored(keyed.groupBy("fp").agg(F.min("doc").alias("node"), F.count("*").alias("copies")), "firsts")
    copies = firsts.filter("copies > 1")
    # a copy is any row of a repeated text but its first; copies of copies' ids are few beside the texts
    later = stored(keyed.select("doc", "fp").join(small_or_not(copies), "fp").filter("doc > node").select("doc", "fp").distinct(), "later")
    texts = keyed.join(small_or_not(later), ["doc", "fp"], "left_anti").select(F.col("doc").alias("node"), "fp", "text")
    size = text_bytes(docs, text_col)
    bits = min(20, max(2, (max(1, size // 6) // BUCKET_SHINGLES).bit_length()))
    maps, histogram, shared, total = count_shingles(texts, t, bits)
    sets = stored(keyed_sets(texts, maps, boundary(histogram, shared, total, t), t), "sets")
    discard(later)
    return rows.select("doc", "fp"), ids, firsts, sets


def near_links(docs: DataFrame, t: Threshold = Threshold(), id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:  # noqa: B008
    """(links, membership). Links: pairs a < b of representatives (the smallest id of a text) of similar different texts.

    Membership: id, representative, n_links (other rows of it with an equal or a similar text), a row a document
    and text. A text without words is linked with nothing, not with its copies either. A document under whose id
    several texts stand has a row for each. Rows without an id are in neither.
    """
    rows, ids, firsts, sets = prepared(docs, t, id_col, text_col)
    found = all_links(sets, t)
    members = stored(rows.filter("doc is not null").distinct().join(firsts.select("fp", "node"), "fp").join(sets.select("node", F.col("n").alias("n_shingles")).distinct(), "node"), "members")
    copies = members.groupBy("node").agg(F.count("*").alias("copies"), F.max("n_shingles").alias("n_shingles"))
    both = found.union(found.select(F.col("b").alias("a"), F.col("a").alias("b")))
    beside = both.join(copies.select(F.col("node").alias("b"), "copies"), "b").groupBy(F.col("a").alias("node")).agg(F.sum("copies").alias("beside"))
    counted = copies.join(beside, "node", "left").select("node", F.when(F.col("n_shingles") > 0, F.col("copies") - 1 + F.coalesce("beside", F.lit(0))).otherwise(0).alias("n_links"))
    listed = members.select("node", "doc").join(counted, "node")
    discard(sets)

    def back(df: DataFrame, number: str, name: str) -> DataFrame:
        return ids(df.withColumnRenamed(number, "doc")).withColumnRenamed("id", name)

    return back(back(found, "a", "first"), "b", "second").select(F.col("first").alias("a"), F.col("second").alias("b")), back(back(listed, "doc", "own"), "node", "representative").select(F.col("own").alias(id_col), "representative", "n_links")


def near_components(docs: DataFrame, t: Threshold = Threshold(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:  # noqa: B008
    """A row a document: the id, n_shingles, component_id (the smallest id reachable by links)."""
    rows, ids, firsts, sets = prepared(docs, t, id_col, text_col)
    linked = links(sets, t)
    labels = stored(components(linked), "labels")
    discard(linked)
    placed = firsts.join(sets.select("fp", "n").distinct(), "fp").join(labels, "node", "left").select("fp", "n", F.coalesce("label", "node").alias("class"))
    placed = stored(placed, "placed")
    for used in (sets, labels):
        discard(used)
    found = rows.select("doc", "fp").join(small_or_not(placed), "fp", "left").select("doc", F.col("n").alias("n_shingles"), F.when(F.col("n") == 0, F.col("doc")).when(F.col("doc").isNotNull(), F.col("class")).alias("node"))
    named = ids(ids(found).withColumnRenamed("id", "own").withColumnRenamed("node", "doc"))
    return named.select(F.col("own").alias(id_col), "n_shingles", F.col("id").alias("component_id"))
