"""What the operators share: the shared scratch folder, word hashes, packed exchanges, components."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..shipping import map_arrow

#: Five words and a similarity of 0.75, as a fraction of whole numbers.
SHINGLE_WORDS = 5
NEAR_NUM, NEAR_DEN = 3, 4
#: A join side of at most this many rows of fixed width may be broadcast (about 16 MB of longs).
BROADCAST_ROWS = 1_000_000
#: Edges that a task contracts in memory.
TASK_EDGES = 500_000
MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93))


_PATHS: dict[str, set[str]] = {}


# --- storage ---------------------------------------------------------------------------------

def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share, by spark.checkpoint.dir. Where none is set, a temporary one in
    local mode, where driver and executors are one machine; on a cluster an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set: it must name a folder that driver and executors share")
        found = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/llm/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_path = path
    stored_paths(spark).add(path)
    return out


def stored_paths(spark: SparkSession) -> set[str]:
    """What stored() wrote in this application and has not been deleted."""
    return _PATHS.setdefault(spark.sparkContext.applicationId, set())


def release(spark: SparkSession, keep: set[str]) -> None:
    """Delete all that stored() wrote but what is to be kept; for the end of a stage whose result is written."""
    for path in stored_paths(spark) - keep:
        _delete(spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)
    stored_paths(spark).discard(path)


def discard(df: DataFrame) -> None:
    """Delete what stored() wrote for df, once nothing reads it any more."""
    _delete(df.sparkSession, df.stored_path)


def bounded(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether df has at most so many rows."""
    return df.limit(rows + 1).count() <= rows


def small_or_not(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if a count proves it small; else as it is, for a shuffled join."""
    return F.broadcast(df) if bounded(df, rows) else df


def numbered_ids(df: DataFrame, id_col: str, name: str) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """df with id_col replaced by a long `name` in the order of the ids, and a function that puts the ids back.

    Whole-number ids are their own numbers. Others are sorted by ranges and numbered by partition and place.
    """
    kind = df.schema[id_col].dataType
    rest = [tick(c) for c in df.columns if c != id_col]
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return df.select(tick(id_col).cast("long").alias(name), *rest), lambda out: out.select(F.col(name).cast(kind).alias(id_col), *(tick(c) for c in out.columns if c != name))
    known = stored(df.select(id_col).filter(tick(id_col).isNotNull()).distinct().repartitionByRange(id_col).sortWithinPartitions(id_col).withColumn(name, F.monotonically_increasing_id()), "ids")
    return df.join(known, id_col, "left").select(name, *rest), lambda out: out.join(known, name, "left").select(id_col, *(tick(c) for c in out.columns if c != name))


def text_bytes(docs: DataFrame, text_col: str = "text") -> int:
    return int(docs.agg(F.sum(F.octet_length(text_col)).alias("n")).first()["n"] or 0)


def without(columns: Iterable[str], *names: str) -> list[str]:
    """Columns that do not clash with the names an operator adds."""
    low = {n.lower() for n in names}
    return [c for c in columns if c.lower() not in low]


def tick(name: str):
    return F.col(f"`{name}`")


# --- words -----------------------------------------------------------------------------------

#: Which bytes are space or \x09 to \x0D, and what is kept of eight bytes of which so many belong to a word.
SPACES = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
KEEP = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)
#: Bytes above which a word is hashed by itself.
LONG_WORD = 512


def words_of(text: str | bytes | None) -> list[bytes]:
    """ASCII-lower-cased words between runs of space and \x09-\x0D; that is what bytes.split() cuts at."""
    if not text:
        return []
    return (text if isinstance(text, bytes) else text.encode("utf-8", "surrogatepass")).lower().split()


def stirred(x: np.ndarray) -> np.ndarray:
    """A one-to-one mix of 64 bits."""
    x = (x ^ (x >> np.uint64(32))) * MIX[1]
    x = (x ^ (x >> np.uint64(29))) * MIX[0]
    return x ^ (x >> np.uint64(32))


def hashed_words(texts: list[bytes | None], lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words (as words_of cuts them) of all texts, and where each text's begin, with the end.

    A word is read eight bytes at a time, all words of the texts together; a step is one to one, so words of up
    to eight bytes and one length never meet.
    """
    raw = b"\n".join(t or b"" for t in texts)
    raw = raw.lower() if lower else raw
    edges = np.cumsum([0, *(len(t or b"") + 1 for t in texts)])
    padded = np.frombuffer(b" " + raw + b" " * 9, np.uint8)
    space = SPACES[padded[: len(raw) + 2]]
    turn = np.flatnonzero(space[1:] != space[:-1])
    starts, size = turn[::2], turn[1::2] - turn[::2]
    eight = np.ndarray((len(raw) + 2,), "<u8", padded, 1, (1,))
    h = stirred((eight[starts] & KEEP[np.minimum(size, 8)]) + size.astype(np.uint64) * MIX[0])
    more, at = np.flatnonzero((size > 8) & (size <= LONG_WORD)), 8
    while len(more):
        h[more] = stirred(h[more] * MIX[0] + (eight[starts[more] + at] & KEEP[np.minimum(size[more] - at, 8)]))
        at += 8
        more = more[size[more] > at]
    for i in np.flatnonzero(size > LONG_WORD).tolist():
        h[i] = xxhash.xxh3_64_intdigest(raw[starts[i] : starts[i] + size[i]])
    return h, np.searchsorted(starts, edges)


def word_hashes(words: list[bytes]) -> np.ndarray:
    """Hashes of words already cut, in their own case."""
    return hashed_words([b" ".join(words)], lower=False)[0]


def windows(a: np.ndarray, k: int) -> np.ndarray:
    """A well-mixed 64-bit hash of each run of k word hashes."""
    n = len(a) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    c = a[:n].copy()
    for i in range(1, k):
        c *= MIX[0]
        c += a[i : i + n]
    c ^= c >> np.uint64(29)
    c *= MIX[1]
    c ^= c >> np.uint64(32)
    return c


def shingle_sets(texts: list[bytes | None], k: int = SHINGLE_WORDS) -> Iterator[np.ndarray]:
    """Sorted distinct hashes of each text's k-word shingles; a shorter text is one shingle; no word, none."""
    a, bounds = hashed_words(texts)
    whole = windows(a, k)
    for low, high in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        n = high - low
        yield np.unique(whole[low : high - k + 1]) if n >= k else windows(a[low:high], n) + np.uint64(n) if n else whole[:0]


def column_bytes(batch, name: str) -> list[bytes | None]:
    """A string column of an Arrow batch as UTF-8 bytes."""
    import pyarrow as pa

    c = batch.column(batch.schema.get_field_index(name))
    return c.cast(pa.large_binary() if pa.types.is_large_string(c.type) else pa.binary()).to_pylist()


# --- components ------------------------------------------------------------------------------

def forest(batches: Iterator) -> Iterator:
    """Edges of one task contracted to (node, smallest node reachable by them)."""
    import pyarrow as pa

    parent: dict[int, int] = {}

    def find(x: int) -> int:
        top = x
        while parent.setdefault(top, top) != top:
            top = parent[top]
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = find(a), find(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
    tied = [(x, find(x)) for x in parent]
    tied = [(x, y) for x, y in tied if x != y]
    yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in tied], pa.int64()), pa.array([y for _, y in tied], pa.int64())], names=["a", "b"])


def components(edges: DataFrame, task_edges: int = TASK_EDGES) -> DataFrame:
    """Connected components of edges (a, b): (node, label), the label being the smallest node reachable.

    First each task contracts at most task_edges edges to a forest. If there is more than one task, two star
    contractions alternate until nothing changes; each keeps connectivity and shortens paths, so the number
    of rounds grows with the logarithm of the longest path. Every round is written to the shared folder.
    Nodes without an edge to another node are not returned.
    """
    def star(e: DataFrame, large: bool) -> DataFrame:
        both = e.select("a", "b").union(e.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else e
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        hung = both.join(low, "a")
        if large:  # larger neighbours hang on the smallest one
            out = hung.filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        else:  # a and its smaller neighbours hang on the smallest of them
            out = hung.select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
        return out.filter("a <> b").distinct()

    def mark(e: DataFrame):
        r = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
        return r["n"], r["s"]

    first = stored(edges.select(F.greatest("a", "b").cast("long").alias("a"), F.least("a", "b").cast("long").alias("b")).filter("a <> b").distinct(), "edges")
    tasks = max(1, -(-first.count() // task_edges))
    now = stored(map_arrow(first.coalesce(1) if tasks == 1 else first.repartition(tasks), forest, "a long, b long"), "edges")
    discard(first)
    was = mark(now)
    while was[0] and tasks > 1:
        old, now = now, stored(star(star(now, True), False), "edges")
        discard(old)
        new = mark(now)
        if new == was:
            break
        was = new
    return now.select(F.col("a").alias("node"), F.col("b").alias("label")).union(now.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())
