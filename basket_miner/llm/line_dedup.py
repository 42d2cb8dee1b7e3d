"""Line dedup: normalised lines are hashed, distinct documents per hash counted, common lines dropped.

Defined cases: a null or empty text is one empty line, which is never common; rows with one id are one
document in the count, and keep their own lines (id and text hash together name a row); a row without an id
counts for no line, but loses those that are common; a line that ends as white space only is never common; extra columns pass through, and a column that
bears the name of an added one is replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import small_or_not, stored, tick, without

#: Characters stripped at both ends of a line (fixed values): space and \x09 to \x0D.
STRIP = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(STRIP)), UPPER, LOWER)


def line_dedup(docs: DataFrame, min_docs: int = 10, min_chars: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with text_col replaced by the kept lines, plus n_lines and n_dropped (long).

    A line is dropped everywhere if its key has min_chars code points and occurs in min_docs
    distinct documents. Keys meet as 64-bit hashes, one a row and key, and are summed before the
    exchange, so a line found everywhere costs one row a task; only rows whose id has several rows
    are made distinct by id and key first. The text itself moves once, to meet the positions that
    its document loses.
    """
    text = tick(text_col)
    key = lambda line: F.when(F.char_length(line_key(line)) >= min_chars, F.xxhash64(line_key(line)))
    index = stored(docs.select(tick(id_col).alias("_id"), F.xxhash64(text).alias("_fp"), F.transform(lines_of(text), key).alias("_keys")), "line-keys")
    several = small_or_not(stored(index.groupBy("_id").count().filter("count > 1 and _id is not null").select("_id"), "several-rows"))
    single = lambda rows: rows.select("_id", F.explode(F.array_distinct("_keys")).alias("_key")).filter("_key is not null")
    held = single(index.filter("_id is not null").join(several, "_id", "left_anti")).select("_key").union(single(index.join(several, "_id", "left_semi")).distinct().select("_key"))
    common = stored(held.groupBy("_key").count().filter(F.col("count") >= min_docs).select("_key"), "common-lines")
    lost = (
        index.select("_id", "_fp", F.posexplode("_keys").alias("_pos", "_key")).join(small_or_not(common), "_key", "left_semi")
        .groupBy("_id", "_fp").agg(F.collect_set("_pos").alias("_lost"))
    )
    own = without(docs.columns, "n_lines", "n_dropped")
    left = docs.select(*map(tick, own), F.xxhash64(text).alias("_row_fp"))
    at = F.col("_id").eqNullSafe(tick(id_col)) & (F.col("_fp") == F.col("_row_fp"))
    lines = lines_of(text)
    gone = F.size(F.array_distinct("_lost")).cast("long")
    kept = F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), "_lost"), lambda p: F.get(lines, p)), "\n")
    return left.join(lost.hint("shuffle_hash"), at, "left").select(
        *[(F.when(F.col("_lost").isNull(), text).otherwise(kept).alias(c) if c == text_col else tick(c)) for c in own],
        F.size(lines).cast("long").alias("n_lines"), F.coalesce(F.when(F.col("_lost").isNotNull(), gone), F.lit(0).cast("long")).alias("n_dropped"),
    )
