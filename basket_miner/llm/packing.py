"""Cost-balanced packing of token documents into sequences of a fixed length.

Each document is its token ids and an end id. A document longer than a sequence fills whole sequences
first. What is left over is packed in blocks: the number of sequences is the least that holds the
block, each remainder, in descending length, goes to the sequence of lowest cost (linear plus
quadratic in each piece, as attention within a document costs) that has room, and a remainder that
fits nowhere is cut over the cheapest sequences, until one holds what is left. So only the last sequence of a block has padding.

A block is a run of documents of one input partition, closed at block_docs documents or block_tokens
tokens, so a task holds one block and nothing is shuffled; a task that runs again gives the same rows. Sequence ids are the partition's number, shifted,
plus the sequence's place in it.

Defined cases: a null or empty text is the end id alone; repeated rows are packed as often as they
occur; no rows give no rows; extra columns are not read.
"""

from __future__ import annotations

import base64
import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from ..shipping import map_arrow
from .common import tick
from .token_counts import tokenizer_file

#: Sequences of one partition have ids from its number times this.
SEQUENCES = 1 << 32
END_ID = 0
#: Texts above this many characters go to the tokenizers library itself, whose splitter keeps no stack.
LONG_TEXT = 1_000_000
_ENCODERS: dict[str, object] = {}


def encoder(json_file: str):
    """A function from texts to id arrays, equal to the tokenizers library on json_file.

    The same vocabulary as ranks runs several times faster there; texts of more than LONG_TEXT characters go
    to the library of the JSON file, with the same ids.
    """
    if json_file not in _ENCODERS:
        import tiktoken
        from basket_miner._tokenizer_assets import PATTERN
        from tokenizers import Tokenizer

        with open(json_file.removesuffix(".json") + ".tiktoken", "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        plain = Tokenizer.from_file(json_file)
        specials = {t.content: i for i, t in plain.get_added_tokens_decoder().items()}
        fast = tiktoken.Encoding("ranks", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=specials)
        marks = tuple(specials)

        def one(text: str) -> np.ndarray:
            if len(text) > LONG_TEXT:
                return np.array(plain.encode(text, add_special_tokens=False).ids, np.uint32)
            if any(m in text for m in marks):
                return np.array(fast.encode(text, allowed_special="all"), np.uint32)
            return np.array(fast.encode_ordinary(text), np.uint32)

        _ENCODERS[json_file] = one
    return _ENCODERS[json_file]


class Sequences:
    """Open sequences by room: for each room a heap of (cost, sequence), over the rooms a tree of the least of them."""

    NONE = (float("inf"), -1)

    def __init__(self, capacity: int, count: int) -> None:
        self.leaves = 1 << capacity.bit_length()
        self.heaps: list[list[tuple[float, int]]] = [[] for _ in range(capacity + 1)]
        self.least = [self.NONE] * (2 * self.leaves)
        self.heaps[capacity] = [(0.0, s) for s in range(count)]
        self.renew(capacity)

    def renew(self, room: int) -> None:
        at = self.leaves + room
        self.least[at] = self.heaps[room][0] if self.heaps[room] else self.NONE
        while at > 1:
            at //= 2
            self.least[at] = min(self.least[2 * at], self.least[2 * at + 1])

    def cheapest(self, n: int) -> tuple[float, int] | None:
        """Cost and number of the cheapest sequence with room for n."""
        at, end, best = self.leaves + n, 2 * self.leaves, self.NONE
        while at < end:
            if at & 1:
                best = min(best, self.least[at])
                at += 1
            at, end = at // 2, end // 2
        return best if best[1] >= 0 else None

    def take(self, room: int) -> None:
        """Remove the cheapest sequence of a room."""
        heapq.heappop(self.heaps[room])
        self.renew(room)

    def add(self, room: int, cost: float, s: int) -> None:
        heapq.heappush(self.heaps[room], (cost, s))
        self.renew(room)


def assign(lengths: list[int], capacity: int, linear: float, quadratic: float) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Pieces (item, start, length, sequence, offset) and the number of sequences for items shorter than capacity."""
    total = sum(lengths)
    count = -(-total // capacity)
    used = [0] * count
    sequences = Sequences(capacity, count)  # full ones are not in it
    pieces = []

    for item in sorted(range(len(lengths)), key=lambda i: (-lengths[i], i)):
        start, n = 0, lengths[item]
        while start < n:
            cost, s = sequences.cheapest(n - start) or sequences.cheapest(1)
            room = capacity - used[s]
            part = min(n - start, room)
            sequences.take(room)
            pieces.append((item, start, part, s, used[s]))
            used[s] += part
            if part < room:
                sequences.add(room - part, cost + linear * part + quadratic * part * part, s)
            start += part
    return pieces, count


def pack_block(ids: list[np.ndarray], capacity: int, linear: float, quadratic: float) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Pieces (document, start, length, sequence, offset) of a block and its number of sequences."""
    pieces, rest, sequence = [], [], 0
    for d, a in enumerate(ids):
        whole = len(a) // capacity
        for k in range(whole):
            pieces.append((d, k * capacity, capacity, sequence, 0))
            sequence += 1
        if len(a) % capacity:
            rest.append((d, whole * capacity))
    packed, count = assign([len(ids[d]) - at for d, at in rest], capacity, linear, quadratic)
    pieces += [(rest[i][0], rest[i][1] + start, n, sequence + s, offset) for i, start, n, s, offset in packed]
    return pieces, sequence + count


def pack(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", capacity: int = 1024, linear: float = 1.0, quadratic: float = 1 / 1024, block_docs: int = 4096, block_tokens: int = 1 << 22, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a piece: the id, start, length, ids_crc32, doc_tokens, sequence_id, offset and ids (binary, little-endian)."""
    id_type = docs.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(tokenizer_file(tokenizer))
        first = TaskContext.get().partitionId() * SEQUENCES
        kept: list[tuple[object, np.ndarray]] = []
        tokens = 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal first, kept
            pieces, count = pack_block([a for _, a in kept], capacity, linear, quadratic)
            rows = [(kept[d][0], start, n, zlib.crc32(part := kept[d][1][start : start + n].astype("<u4").tobytes()), len(kept[d][1]), first + s, offset, part) for d, start, n, s, offset in pieces]
            first, kept = first + count, []
            columns = list(zip(*rows, strict=True))
            kinds = [id_kind, *[pa.int64()] * 6, pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=names)

        names = [id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"]
        for batch in batches:
            id_kind = batch.schema.field(0).type
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                kept.append((key, np.append(encode(text or ""), np.uint32(END_ID))))
                tokens += len(kept[-1][1])
                if len(kept) == block_docs or tokens >= block_tokens:
                    yield from flush()
                    tokens = 0
        if kept:
            yield from flush()

    return map_arrow(docs.select(tick(id_col), tick(text_col)), run, f"`{id_col}` {id_type}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary")
