"""Operations on counted sketches. Each keeps the k smallest of both hash sets, also hashes left with count zero."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bottomk import Sketch

#: How two multiplicities combine; a hash that one side lacks has multiplicity 0 there.
RULES = {
    "union": lambda x, y: x + y,
    "intersect": lambda x, y: F.least(x, y),
    "difference": lambda x, y: F.greatest(x - y, F.lit(0)),
    "product": lambda x, y: x * y,
}


def _size(a: Sketch, b: Sketch) -> int | None:
    known = [s.k for s in (a, b) if s.k is not None]
    return min(known) if known else None


def combine(a: Sketch, b: Sketch, rule: str) -> Sketch:
    """The smaller k holds for the result; sketches must be of the same salt and family."""
    if (a.salt, a.family) != (b.salt, b.family):
        raise ValueError("sketches of different salts or families have no hashes in common")
    x, y = (F.coalesce(F.col(c), F.lit(0)) for c in ("_x", "_y"))
    both = a.rows.select("h", F.col("mult").alias("_x")).join(b.rows.select("h", F.col("mult").alias("_y")), "h", "full")
    rows = both.select("h", RULES[rule](x, y).cast("bigint").alias("mult")).orderBy("h")
    k = _size(a, b)
    return a.like(rows.limit(k) if k else rows, k)


def union(a: Sketch, b: Sketch) -> Sketch:
    return combine(a, b, "union")


def intersect(a: Sketch, b: Sketch) -> Sketch:
    return combine(a, b, "intersect")


def difference(a: Sketch, b: Sketch) -> Sketch:
    return combine(a, b, "difference")


def product(a: Sketch, b: Sketch) -> Sketch:
    """Sketch of the join column of the equi-join; hashes that only one side has stay with count zero."""
    return combine(a, b, "product")


def _all(rule: str):
    return lambda sketches: reduce(lambda a, b: combine(a, b, rule), sketches)


union_all, intersect_all, product_all = _all("union"), _all("intersect"), _all("product")


def expr(tree) -> Sketch:
    """A nested expression: a sketch, or (rule, operand, operand, ...)."""
    return tree if isinstance(tree, Sketch) else reduce(lambda a, b: combine(a, b, tree[0]), map(expr, tree[1:]))


def combine_packed(a: Column, b: Column, k: int, rule: str) -> Column:
    """The same on packed entries, as array functions on one row: for tables with a sketch per row."""
    zero = lambda m: F.coalesce(m, F.lit(0))
    merged = F.map_zip_with(F.map_from_entries(a), F.map_from_entries(b), lambda _, x, y: RULES[rule](zero(x), zero(y)))
    entries = F.transform(F.map_entries(merged), lambda e: F.struct(e["key"].alias("h"), e["value"].cast("bigint").alias("mult")))
    return F.slice(F.array_sort(entries), 1, k)


def as_rows(s: Sketch, name: str) -> DataFrame:
    return s.rows.select(F.lit(name).alias("sketch_id"), "h", "mult")
