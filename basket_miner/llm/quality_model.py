"""Quality classifier: averaged vectors of hashed words, character n-grams and word pairs, with a softmax.

Training runs in numpy by stochastic gradient descent over a bounded sample of labelled rows
(at most max_train rows, those of least hash, and of these the first max_train_bytes of text). Vectors are averaged before the softmax, so at scoring time the
model is one number a feature bucket: a fixed-size table that is broadcast whatever the corpus.

Defined cases: a null or empty text has no feature and scores by the bias alone; rows with a null id
or label are not learned from; without any label every score is 0.5; extra columns pass through unless
they bear the name of an added one.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..shipping import map_arrow
from .common import column_bytes, tick, without

#: A pair of equal words is one feature whatever the word.
SAME_PAIR = 1


@dataclass(frozen=True)
class Settings:
    buckets: int = 1 << 18
    dims: int = 12
    ngrams: tuple[int, ...] = (3, 4)
    epochs: int = 6
    rate: float = 0.5
    seed: int = 11
    max_train: int = 6000
    max_train_bytes: int = 64 << 20


def word_features(words: list[bytes], s: Settings) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of words; the buckets of their character n-grams (of bytes, with both ends marked); the word of each."""
    hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    raw = np.frombuffer(b"<" + b"><".join(words) + b">", np.uint8).astype(np.uint64)
    ends, owner = np.cumsum(sizes), np.repeat(np.arange(len(words)), sizes)
    ids, of = [], []
    for n in s.ngrams:
        count = len(raw) - n + 1
        if count <= 0:
            continue
        at = np.flatnonzero(np.arange(count) + n <= ends[owner[:count]])
        gram = np.full(len(at), n, np.uint64)
        for i in range(n):
            gram = gram << np.uint64(8) | raw[at + i]
        ids.append((mixed(gram) % np.uint64(s.buckets)).astype(np.int64))
        of.append(owner[at])
    return hashes, np.concatenate(ids) if ids else np.empty(0, np.int64), np.concatenate(of) if of else np.empty(0, np.int64)


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def word_buckets(hashes: np.ndarray, s: Settings) -> np.ndarray:
    return (hashes % np.uint64(s.buckets)).astype(np.int64)


def pair_buckets(h: np.ndarray, s: Settings) -> np.ndarray:
    """Buckets of neighbouring words."""
    a, b = h[:-1], h[1:]
    out = mixed(a * np.uint64(3) + b) % np.uint64(s.buckets)
    return np.where(a == b, np.uint64(SAME_PAIR), out).astype(np.int64)


def text_features(text: bytes | None, s: Settings) -> np.ndarray:
    """All feature buckets of a text."""
    words = (text or b"").split()
    if not words:
        return np.empty(0, np.int64)
    hashes, grams, _ = word_features(words, s)
    return np.concatenate([word_buckets(hashes, s), grams, pair_buckets(hashes, s)])


def train(rows: list[tuple[bytes, int]], s: Settings = Settings()) -> tuple[np.ndarray, float]:  # noqa: B008
    """The score table (a number a bucket) and the bias; the log-odds of label 1 are their mean over features, plus the bias."""
    if not rows:
        return np.zeros(s.buckets, np.float32), 0.0
    rng = np.random.default_rng(s.seed)
    data = [(*np.unique(text_features(t, s), return_counts=True), int(y)) for t, y in rows]
    data = [(ids, (n / max(1, n.sum())).astype(np.float32), y) for ids, n, y in data]
    vectors = (rng.random((s.buckets, s.dims), np.float32) - 0.5) / s.dims
    out, bias = np.zeros((2, s.dims), np.float32), np.zeros(2, np.float32)
    share = np.bincount([y for *_, y in data], minlength=2) / len(data)
    bias[:] = np.log(np.maximum(share, 1e-3))
    steps, done = s.epochs * len(data), 0
    for _ in range(s.epochs):
        for i in rng.permutation(len(data)):
            ids, weight, y = data[i]
            rate = s.rate * (1 - done / steps)
            done += 1
            hidden = weight @ vectors[ids] if len(ids) else np.zeros(s.dims, np.float32)
            z = out @ hidden + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[y] -= 1
            back = p @ out
            out -= rate * np.outer(p, hidden)
            bias -= rate * 0.1 * p
            if len(ids):
                vectors[ids] -= (rate * len(ids) ** 0.5) * np.outer(weight, back)
    return (vectors @ (out[1] - out[0])).astype(np.float32), float(bias[1] - bias[0])


class Scorer(dict):
    """Scores texts with a table; as a dict it numbers words, whose sums are made for many new words at once."""

    LIMIT, CHUNK = 400_000, 2_000_000

    def __init__(self, table: np.ndarray, bias: float, s: Settings) -> None:
        super().__init__()
        self.table, self.bias, self.s = table.astype(np.float64), bias, s
        self.new: list[bytes] = []
        self.sums, self.sizes, self.hashes = np.empty(0), np.empty(0), np.empty(0, np.uint64)

    def __missing__(self, word: bytes) -> int:
        self[word] = i = len(self)
        self.new.append(word)
        return i

    def learn_words(self) -> None:
        if self.new:
            hashes, grams, of = word_features(self.new, self.s)
            sums = self.table[word_buckets(hashes, self.s)] + np.bincount(of, self.table[grams], len(self.new))
            self.sums, self.sizes, self.hashes = np.append(self.sums, sums), np.append(self.sizes, 1.0 + np.bincount(of, minlength=len(self.new))), np.append(self.hashes, hashes)
            self.new = []

    def chunk(self, texts: list[bytes | None]) -> np.ndarray:
        if len(self) > self.LIMIT:
            self.clear()
            self.sums, self.sizes, self.hashes = self.sums[:0], self.sizes[:0], self.hashes[:0]
        numbers = []
        for t in texts:
            words = t.split() if t else []
            numbers.append(np.fromiter(map(self.__getitem__, words), np.int64, len(words)))
        self.learn_words()
        ends = np.cumsum([len(n) for n in numbers])
        at = np.concatenate(numbers)
        starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)

        def per_text(v: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
            """Sums of v over first to last; each depends on its own text only, whatever else is in the chunk."""
            out, some = np.zeros(len(first)), np.flatnonzero(last > first)
            if len(some):
                cuts = np.stack([first[some], last[some]], 1).ravel()
                out[some] = np.add.reduceat(np.append(v, 0.0), cuts)[::2]
            return out

        pairs = self.table[pair_buckets(self.hashes[at], self.s)] if len(at) > 1 else np.empty(0)
        sums = per_text(self.sums[at], starts, ends) + per_text(pairs, starts, np.maximum(ends - 1, starts))
        sizes = per_text(self.sizes[at], starts, ends) + np.maximum(ends - starts - 1, 0)
        z = self.bias + np.where(sizes > 0, sums / np.maximum(sizes, 1), 0.0)
        return 1 / (1 + np.exp(-np.clip(z, -60, 60)))

    def score(self, texts: list[bytes | None]) -> np.ndarray:
        """Scores in the order of texts, by chunks of bounded size."""
        out, held, n = [np.empty(0)], [], 0
        for t in texts:
            held.append(t)
            n += len(t or b"")
            if n > self.CHUNK:
                out.append(self.chunk(held))
                held, n = [], 0
        if held:
            out.append(self.chunk(held))
        return np.concatenate(out)


def held_out(key: Column, folds: int = 3, fold: int = 1) -> Column:
    """Whether crc32 of the key as text falls in the fold that is never learned from."""
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(folds)) == fold, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, s: Settings = Settings(), id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> tuple[np.ndarray, float]:  # noqa: B008
    """Train on at most s.max_train labelled rows and s.max_train_bytes of whole texts outside the held-out fold; fixed bounds, whatever the corpus."""
    marked = labels.filter(tick(label_col).isNotNull() & tick(id_col).isNotNull() & ~held_out(tick(id_col)))
    taken = marked.groupBy(tick(id_col).alias("_id")).agg(F.max(tick(label_col)).alias("_y")).orderBy(F.xxhash64(F.lit(s.seed), "_id"), "_id").limit(s.max_train)
    sample = docs.select(tick(id_col).alias("_id"), tick(text_col).alias("_t")).join(F.broadcast(taken), "_id").orderBy(F.xxhash64("_id"), "_id", "_t").limit(s.max_train)
    so_far = Window.orderBy(F.xxhash64("_id"), "_id", "_t").rowsBetween(Window.unboundedPreceding, 0)  # max_train rows
    rows = sample.withColumn("_n", F.sum(F.coalesce(F.octet_length("_t"), F.lit(0))).over(so_far)).filter(F.col("_n") <= s.max_train_bytes).select("_t", "_y").collect()
    return train([((r["_t"] or "").encode("utf-8", "surrogatepass"), int(r["_y"] > 0)) for r in rows], s)


def score(docs: DataFrame, table: np.ndarray, bias: float, s: Settings = Settings(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:  # noqa: B008
    """docs with held_out, score (0 to 1) and predicted."""
    own = without(docs.columns, "held_out", "score", "predicted")
    passed = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema if f.name in own)
    sent = docs.sparkSession.sparkContext.broadcast((table, bias))  # 4 bytes a bucket: fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(*sent.value, s)
        for batch in batches:
            found = pa.array(scorer.score(column_bytes(batch, text_col)), pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns, found], names=[*batch.schema.names, "score"])

    scored = map_arrow(docs.select(*map(tick, own)), run, f"{passed}, score double")
    return scored.select(*map(tick, own), held_out(tick(id_col)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
