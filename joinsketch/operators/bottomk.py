"""Bottom-k sketches: the k smallest hashes of a multiset, with or without their multiplicities."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from joinsketch.functions.hashing import UNIT, hash_col

STRATEGIES = ("groupby", "threshold", "fold")


@dataclass(frozen=True)
class Sketch:
    """rows has columns h, mult (bigint); k is None where the size is whatever rows holds.

    complete tells whether it holds every distinct value of its multiset; where that is not known (None), a sketch of
    fewer than k rows does.
    """

    rows: DataFrame
    k: int | None
    salt: str = ""
    family: str = "md5_52"
    complete: bool | None = None

    def like(self, rows: DataFrame, k: int | None) -> Sketch:
        return Sketch(rows, k, self.salt, self.family)


def _hashes(df: DataFrame, cols, salt: str, family: str, nulls: str) -> DataFrame:
    h = hash_col(*([cols] if isinstance(cols, str | Column) else cols), salt=salt, family=family)
    hashed = df.select(h.alias("h"))
    if nulls == "keep":
        return hashed.select(F.coalesce("h", hash_col(F.lit("\0null"), salt=salt, family=family)).alias("h"))
    return hashed.filter(F.col("h").isNotNull())


def build_plain(df: DataFrame, cols, k: int, salt: str = "", family: str = "md5_52", nulls: str = "drop") -> DataFrame:
    """The k smallest distinct hashes (h)."""
    return _hashes(df, cols, salt, family, nulls).distinct().orderBy("h").limit(k)


def build(df: DataFrame, cols, k: int, salt: str = "", family: str = "md5_52", nulls: str = "drop", strategy: str = "groupby") -> Sketch:
    """Counted sketch of one column or a set of columns.

    groupby: partial counts, one exchange by hash, top-k. threshold: an approximate distinct count sets a limit far
    above the k-th hash, and only hashes below it are counted and shuffled; falls back if too few were. fold: every
    task keeps its own k smallest with counts and sends no more than these (a hash of the global bottom k is in the
    bottom k of each task that sees it, so its counts stay complete). Equal results.
    """
    hashed = _hashes(df, cols, salt, family, nulls)
    counted = lambda d: d.groupBy("h").agg(F.count(F.lit(1)).alias("mult")).orderBy("h").limit(k)
    if strategy == "groupby":
        rows = counted(hashed)
    elif strategy == "threshold":
        distinct = hashed.agg(F.approx_count_distinct("h", 0.05)).first()[0]
        limit = int(min(1.0, 2.0 * (k + 50) / max(distinct, 1)) * UNIT)
        rows = counted(hashed.filter(F.col("h") < limit))
        if limit < UNIT and rows.count() < k:
            rows = counted(hashed)
    elif strategy == "fold":
        rows = hashed.mapInArrow(_fold(k), "h bigint, mult bigint").groupBy("h").agg(F.sum("mult").alias("mult")).orderBy("h").limit(k)
    else:
        raise ValueError(f"strategy is one of {STRATEGIES}")
    return Sketch(rows, k, salt, family)


def local(spark: SparkSession, rows: list, k: int, salt: str, family: str) -> Sketch:
    """A sketch of the k smallest of up to k + 1 rows (h, mult): one more tells that it is not complete."""
    kept = sorted((r["h"], r["mult"]) for r in rows)
    return Sketch(spark.createDataFrame(kept[:k], "h bigint, mult bigint"), k, salt, family, len(kept) <= k)


def measured(df: DataFrame, cols, k: int, salt: str = "", family: str = "md5_52") -> Sketch:
    """build(), computed at once, at most k + 1 rows on the driver, and known to be complete or not, also at just k values."""
    return local(df.sparkSession, build(df, cols, k + 1, salt, family).rows.collect(), k, salt, family)


def measured_pair(df: DataFrame, a, b, k: int, salt_a: str, salt_b: str, family: str = "md5_52") -> tuple[Sketch, Sketch]:
    """measured() of two columns, or sets of columns, in one scan."""
    sides = [(0, a, salt_a), (1, b, salt_b)]
    h = [F.struct(F.lit(i).alias("side"), hash_col(*([c] if isinstance(c, str | Column) else c), salt=salt, family=family).alias("h")) for i, c, salt in sides]
    counted = df.select(F.inline(F.array(*h))).filter("h IS NOT NULL").groupBy("side", "h").agg(F.count(F.lit(1)).alias("mult"))
    rank = F.row_number().over(Window.partitionBy("side").orderBy("h"))
    rows = counted.withColumn("_rank", rank).filter(F.col("_rank") <= k + 1).collect()
    return tuple(local(df.sparkSession, [r for r in rows if r["side"] == i], k, salt, family) for i, _, salt in sides)


def _fold(k: int):
    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        kept, count = np.empty(0, np.int64), np.empty(0, np.int64)
        for batch in batches:
            new = batch.column(0).to_numpy(zero_copy_only=False)
            if len(kept) == k:
                new = new[new <= kept[-1]]
            values, at = np.unique(np.concatenate([kept, new]), return_inverse=True)
            total = np.zeros(len(values), np.int64)
            np.add.at(total, at, np.concatenate([count, np.ones(len(new), np.int64)]))
            kept, count = values[:k], total[:k]
        yield pa.RecordBatch.from_arrays([pa.array(kept), pa.array(count)], ["h", "mult"])

    return run


def build_ratio(df: DataFrame, cols, ratio: float, **options) -> Sketch:
    """Sketch that tracks the given share of the distinct values."""
    hashed = _hashes(df, cols, options.get("salt", ""), options.get("family", "md5_52"), options.get("nulls", "drop"))
    k = max(1, round(ratio * hashed.distinct().count()))
    return build(df, cols, k, **options)


def build_by(df: DataFrame, by: list[str], cols, k: int, salt: str = "", family: str = "md5_52") -> DataFrame:
    """One sketch per group: (by..., h, mult). The window is cut to k rows per group before and after its exchange."""
    h = hash_col(*([cols] if isinstance(cols, str | Column) else cols), salt=salt, family=family)
    counted = df.select(*by, h.alias("h")).filter("h IS NOT NULL").groupBy(*by, "h").agg(F.count(F.lit(1)).alias("mult"))
    rank = F.row_number().over(Window.partitionBy(*by).orderBy("h"))
    return counted.withColumn("_rank", rank).filter(F.col("_rank") <= k).drop("_rank")


def pack(s: Sketch) -> DataFrame:
    """One row: struct<k, entries array<struct<h, mult>>>, bounded by k."""
    entries = F.array_sort(F.collect_list(F.struct("h", "mult")))
    return s.rows.agg(F.struct(F.lit(s.k).cast("int").alias("k"), entries.alias("entries")).alias("sketch"))


def unpack(df: DataFrame, column: str = "sketch") -> DataFrame:
    return df.select(F.inline(f"{column}.entries"))


def plan_k(rows: float, distinct_a: float, distinct_b: float, tracked: float) -> int:
    """Size at which two sketches of a fact table's keys track about that many pairs of it."""
    return max(2, round((tracked * distinct_a * distinct_b / max(rows, 1)) ** 0.5))
