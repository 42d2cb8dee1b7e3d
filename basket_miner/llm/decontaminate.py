"""Benchmark decontamination with spaced seeds.

A seed is a fixed mask: the words under its ones are hashed, those under its zeros ignored, so a seed
still meets its item when an ignored word was substituted. Seeds of the benchmark and of the documents
meet by hash; around each hit document and item are laid on one diagonal, and the best run of equal
words with few substitutions decides: it must have min_match equal words, or min_identity of a shorter item. Words are ASCII-lower-cased and stripped of punctuation; what is
punctuation alone is no word, so separators between words do not hide a passage.

The benchmark goes out in blocks of at most block_words words, each block over all documents, so the
size of what is broadcast is fixed. Nothing is shuffled.

Defined cases: null or empty texts meet nothing; items under min_item_words words are not looked for;
items shorter than the shortest mask must be met whole; repeated rows are found as often as they occur;
an empty table gives no rows; extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from ..shipping import map_arrow
from .common import column_bytes, tick, without

#: Masks (fixed values): 1 is compared, 0 is ignored.
MASKS = ("111010111", "11011000111", "1100101101011")
PUNCTUATION = b".,;:!?\"'()[]{}<>|*#$%&-_=+/\\"
DROP = -1


@dataclass(frozen=True)
class Settings:
    masks: tuple[str, ...] = MASKS
    min_match: int = 13  # equal words in the run; of an item with fewer, the share min_identity
    min_identity: float = 0.8
    min_item_words: int = 5
    block_words: int = 1_000_000
    hits_at_once: int = 1_000_000

    def enough(self, n: int) -> int:
        """Equal words that the best run on an item of n words needs."""
        return min(self.min_match, int(np.ceil(round(self.min_identity * n, 9))))


class Vocabulary(dict):
    """Raw word to id: above 0 for words of the block, 0 for others, DROP for punctuation."""

    ROOM = 400_000

    def __init__(self, words: dict[bytes, int]) -> None:
        super().__init__()
        self.words = words

    def __missing__(self, raw: bytes) -> int:
        if len(self) > self.ROOM:
            self.clear()
        w = raw.lower().strip(PUNCTUATION)
        self[raw] = i = self.words.get(w, 0) if w else DROP
        return i


def clean(text: str | bytes | None) -> list[bytes]:
    raw = text.encode("utf-8", "surrogatepass") if isinstance(text, str) else text or b""
    return [w for w in (x.strip(PUNCTUATION) for x in raw.lower().split()) if w]


def hashed(ids: np.ndarray, at: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    c = np.zeros(len(at), np.uint64)
    for o in offsets:
        c = (c + ids[at + o].astype(np.uint64) + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15)
        c ^= c >> np.uint64(31)
    return c


class Block:
    """A part of the benchmark: its vocabulary, its items' words and the seeds that find them."""

    def __init__(self, items: list[tuple[object, list[bytes]]], s: Settings) -> None:
        self.s, self.keys = s, [k for k, _ in items]
        self.words: dict[bytes, int] = {}
        ids = [np.array([self.words.setdefault(w, len(self.words) + 1) for w in ws], np.int32) for _, ws in items]
        self.lengths = np.array([len(a) for a in ids], np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)]).astype(np.int64)
        self.ids = np.concatenate(ids) if ids else np.empty(0, np.int32)
        self.seeds: list[tuple[np.ndarray, int, np.ndarray, np.ndarray]] = []  # offsets, span, sorted hashes, places
        shortest = min(map(len, s.masks))
        shapes = {m: lambda n, m=m: n >= len(m) for m in s.masks} | {"1" * k: (lambda n, k=k: n == k) for k in range(s.min_item_words, shortest)}
        for mask, fits in shapes.items():
            offsets, span = np.flatnonzero(np.frombuffer(mask.encode(), np.uint8) == 49), len(mask)
            at = [np.arange(self.starts[i], self.starts[i + 1] - span + 1) for i, n in enumerate(self.lengths) if fits(n)]
            at = np.concatenate(at) if at else np.empty(0, np.int64)
            if len(at):
                h = hashed(self.ids, at, offsets)
                order = np.argsort(h, kind="stable")
                self.seeds.append((offsets, span, h[order], at[order]))

    def hits(self, ids: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Positions in ids and in the block's words where a seed agrees, about hits_at_once at a time."""
        known = ids > 0
        for offsets, span, hashes, places in self.seeds:
            n = len(ids) - span + 1
            if n <= 0:
                continue
            ok = known[offsets[0] : offsets[0] + n].copy()
            for o in offsets[1:]:
                ok &= known[o : o + n]
            at = np.flatnonzero(ok)
            h = hashed(ids, at, offsets)
            low, high = np.searchsorted(hashes, h, "left"), np.searchsorted(hashes, h, "right")
            met = np.flatnonzero(high > low)
            for part in np.split(met, np.flatnonzero(np.diff(np.cumsum(high[met] - low[met]) // self.s.hits_at_once)) + 1):
                count = high[part] - low[part]
                inner = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
                yield np.repeat(at[part], count), places[np.repeat(low[part], count) + inner]

    def verify(self, ids: np.ndarray, begin: int, end: int, item: int, diagonal: int) -> tuple[int, int, int, int] | None:
        """Best run on a diagonal: start in the document, start in the item, words, equal words; None if too weak."""
        first, n = int(self.starts[item]), int(self.lengths[item])
        a, b = max(begin, diagonal + first), min(end, diagonal + first + n)
        equal = ids[a:b] == self.ids[a - diagonal : b - diagonal]
        sums = np.concatenate([[0], np.cumsum(np.where(equal, 1, -2))])
        gain = sums[1:] - np.minimum.accumulate(sums[:-1])
        hits = np.concatenate([[0], np.cumsum(equal)])
        start, last, matched = 0, -1, -1
        for end in np.flatnonzero(gain == gain.max()).tolist():  # of the best runs, that with most equal words
            begin = int(np.flatnonzero(sums[: end + 1] == sums[end + 1] - gain[end])[0])
            if hits[end + 1] - hits[begin] > matched:
                start, last, matched = begin, end, int(hits[end + 1] - hits[begin])
        words = last + 1 - start
        if matched < self.s.enough(n) or matched < self.s.min_identity * words:
            return None
        return a + start - begin, a + start - diagonal - first, words, matched

    def search(self, texts: list[bytes | None], vocabulary: Vocabulary) -> list[tuple[int, object, int, int, int, int, int]]:
        """(text, item key, start in text, start in item, words, equal words, item's words), a row for each text and item: the best run."""
        pieces, bounds, at = [], [0], 0
        for t in texts:
            raw = (t or b"").split()
            a = np.fromiter(map(vocabulary.__getitem__, raw), np.int32, len(raw))
            a = a[a != DROP]
            pieces += [a, np.zeros(1, np.int32)]
            at += len(a) + 1
            bounds.append(at)
        ids = np.concatenate(pieces) if pieces else np.empty(0, np.int32)
        edges = np.array(bounds, np.int64)
        diagonals = np.empty((0, 3), np.int64)  # a text and item have at most as many as their words
        for spot, place in self.hits(ids):
            doc, item = np.searchsorted(edges, spot, "right") - 1, np.searchsorted(self.starts, place, "right") - 1
            diagonals = np.unique(np.concatenate([diagonals, np.stack([doc, item, spot - place], 1)]), axis=0)
        best: dict[tuple[int, int], tuple] = {}
        for d, i, g in diagonals.tolist():
            run = self.verify(ids, bounds[d], bounds[d + 1] - 1, i, g)
            if run and ((d, i) not in best or best[d, i][3] < run[3]):
                best[d, i] = run
        return [(d, self.keys[i], *run, int(self.lengths[i])) for (d, i), run in best.items()]


def blocks(benchmark: DataFrame, s: Settings, id_col: str, text_col: str) -> Iterator[Block]:
    """The benchmark in blocks; the driver holds one at a time."""
    items, size = [], 0
    for row in benchmark.select(tick(id_col), tick(text_col)).toLocalIterator():
        words = clean(row[1])
        if len(words) >= s.min_item_words:
            if items and size + len(words) > s.block_words:
                yield Block(items, s)
                items, size = [], 0
            items.append((row[0], words))
            size += len(words)
    if items:
        yield Block(items, s)


def overlaps(docs: DataFrame, benchmark: DataFrame, s: Settings = Settings(), id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:  # noqa: B008
    """A row for each document and item that overlap: ids, doc_start, item_start, n_words, n_matched, item_words."""
    spark, read = docs.sparkSession, docs.select(tick(id_col), tick(text_col))
    kinds = docs.schema[id_col].dataType.simpleString(), benchmark.schema[item_col].dataType.simpleString()
    schema = f"`{id_col}` {kinds[0]}, `{item_col}` {kinds[1]}, doc_start long, item_start long, n_words long, n_matched long, item_words long"
    out, item_kind = spark.createDataFrame([], schema), to_arrow_type(benchmark.schema[item_col].dataType)
    for block in blocks(benchmark, s, item_col, item_text_col):
        sent = spark.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            block = sent.value
            vocabulary = Vocabulary(block.words)
            for batch in batches:
                rows = block.search(column_bytes(batch, batch.schema.names[1]), vocabulary)
                if rows:
                    d, item, *rest = zip(*rows, strict=True)
                    yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(d)), pa.array(item, item_kind), *(pa.array(c, pa.int64()) for c in rest)], names=[id_col, item_col, "doc_start", "item_start", "n_words", "n_matched", "item_words"])

        out = out.unionByName(map_arrow(read, run, schema))
    return out


def marked(docs: DataFrame, benchmark: DataFrame, s: Settings = Settings(), text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:  # noqa: B008
    """docs with n_items (long): how many items a row overlaps. One pass a block, no join."""
    out = docs.select(*map(tick, without(docs.columns, "n_items"))).withColumn("n_items", F.lit(0).cast("long"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in out.schema)
    for block in blocks(benchmark, s, item_col, item_text_col):
        sent = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            block = sent.value
            vocabulary = Vocabulary(block.words)
            for batch in batches:
                n = np.array(batch.column(batch.num_columns - 1).to_pylist(), np.int64)
                for d, *_ in block.search(column_bytes(batch, text_col), vocabulary):
                    n[d] += 1
                yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(n)], names=batch.schema.names)

        out = map_arrow(out, run, schema)
    return out
