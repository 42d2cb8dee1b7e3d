"""Column builders: subsets, buckets and containment, all native expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BAR = "|"


def as_col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def tail_after(items: Column, i: Column) -> Column:
    """The items behind place i (from 0)."""
    return F.slice(items, i + 2, F.greatest(F.size(items), F.lit(1)))


def k_subsets(items: Column | str, k: int) -> Column:
    """All k-subsets of a sorted array, as sorted arrays in lexical order."""
    items = as_col(items)
    if k == 1:
        return F.transform(items, lambda x: F.array(x))
    return F.flatten(F.transform(items, lambda x, i: F.transform(k_subsets(tail_after(items, i), k - 1), lambda s: F.concat(F.array(x), s))))


def bucket_of(itemset: Column | str, n_items: int, m: int, kind: str = "positional") -> Column:
    """The bucket of an itemset among m: ranks as digits to the base n_items, reduced at each step; or mixed bits."""
    itemset = as_col(itemset)
    if kind == "mixed":
        return F.pmod(F.xxhash64(itemset), F.lit(m).cast("long"))
    n, m_ = F.lit(n_items).cast("long"), F.lit(m).cast("long")
    return F.aggregate(itemset, F.lit(0).cast("long"), lambda acc, x: F.pmod(acc * n + x, m_))


def pair_bucket(x: Column, y: Column, n_items: int, m: int, kind: str = "positional") -> Column:
    if kind == "mixed":
        return bucket_of(F.array(x, y), n_items, m, kind)
    m_ = F.lit(m).cast("long")
    return F.pmod(F.pmod(x.cast("long"), m_) * n_items + y, m_)


def drop_one(itemset: Column | str) -> Column:
    """The subsets with one member less."""
    itemset = as_col(itemset)
    return F.transform(itemset, lambda x, i: F.filter(itemset, lambda y, j: i != j))


def contains_all(items: Column | str, itemset: Column | str) -> Column:
    return F.size(F.array_except(as_col(itemset), as_col(items))) == 0


def weak_trim_expr(items: Column | str, hits: Column | str, k: int) -> Column:
    """The items that occur in at least k of the hits."""
    items, hits = as_col(items), as_col(hits)
    return F.filter(items, lambda i: F.size(F.filter(hits, lambda h: F.array_contains(h, i))) >= k)


def covered_sets(hits: Column | str, items: Column | str, k: int) -> Column:
    """The (k+1)-sets over items all of whose k-subsets are hits; hits are in lexical order."""
    hits, items = as_col(hits), as_col(items)
    inside = F.filter(hits, lambda h: contains_all(items, h))
    same = lambda g, h: F.lit(True) if k == 1 else F.slice(g, 1, k - 1) == F.slice(h, 1, k - 1)
    grown = F.flatten(F.transform(inside, lambda h, i: F.transform(F.filter(tail_after(inside, i), lambda g: same(g, h)), lambda g: F.concat(h, F.slice(g, k, 1)))))
    return F.filter(grown, lambda x: F.forall(drop_one(x), lambda y: F.array_contains(hits, y)))


def joined(itemset: Column | str) -> Column:
    """An array of items as one string."""
    return F.array_join(F.transform(as_col(itemset), lambda x: x.cast("string")), BAR)
