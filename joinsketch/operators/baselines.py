"""What sketches are compared with: independence estimates from catalogue statistics, exact counts, samples, built-in sketches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from joinsketch.functions.hashing import UNIT, hash_col


def predicate_share(dim: DataFrame, predicate: Column) -> DataFrame:
    """Exact selectivity."""
    return dim.agg(F.avg(predicate.cast("int")).alias("share"))


def uniform_share(dim: DataFrame, column: str, op: str, value) -> DataFrame:
    """Selectivity by the textbook: position between minimum and maximum, 1/d for =, 1 - 1/d for <>."""
    c = F.col(column)
    if op in ("=", "<>"):
        one = 1 / F.countDistinct(c)
        return dim.agg((one if op == "=" else 1 - one).alias("share"))
    low, high = F.min(c), F.max(c)
    below = F.least(F.greatest((F.lit(value) - low) / F.nullif(high - low, F.lit(0)), F.lit(0.0)), F.lit(1.0))
    return dim.agg((below if op == "<" else 1 - below).alias("share"))


def histogram_share(dim: DataFrame, column: str, op: str, value, buckets: int = 100) -> DataFrame:
    """Selectivity of a range from an equi-depth histogram: full buckets below, and a linear part of the one hit."""
    bounds = F.percentile(F.col(column), F.lit([i / buckets for i in range(buckets + 1)]))
    row = dim.agg(bounds.alias("b"))
    part = F.transform(
        F.sequence(F.lit(0), F.lit(buckets - 1)),
        lambda i: F.when(F.get("b", i + 1) <= value, 1.0).when(F.get("b", i) >= value, 0.0).otherwise((value - F.get("b", i)) / F.nullif(F.get("b", i + 1) - F.get("b", i), F.lit(0.0))),
    )
    below = F.aggregate(part, F.lit(0.0), lambda a, x: a + x) / buckets
    return row.select((below if op == "<" else 1 - below).alias("share"))


def catalogue(fact: DataFrame, a: str, b: str, d1: DataFrame, k1: str, d2: DataFrame, k2: str) -> dict[str, int]:
    """Row and distinct counts that an optimiser's catalogue holds: six numbers per star."""
    f = fact.agg(F.count(F.lit(1)).alias("n"), F.countDistinct(a).alias("da"), F.countDistinct(b).alias("db")).first()
    x = d1.agg(F.count(F.lit(1)).alias("n"), F.countDistinct(k1).alias("d")).first()
    y = d2.agg(F.count(F.lit(1)).alias("n"), F.countDistinct(k2).alias("d")).first()
    return {"f": f["n"], "fa": f["da"], "fb": f["db"], "d1": x["n"], "k1": x["d"], "d2": y["n"], "k2": y["d"]}


def independence(stats: dict[str, int], share_1: Column | float, share_2: Column | float) -> Column:
    """Shares of the predicates times the cross product over the larger distinct count of each join key."""
    lit = lambda v: v if isinstance(v, Column) else F.lit(float(v))
    cross = float(stats["f"]) * stats["d1"] * stats["d2"]
    return lit(share_1) * lit(share_2) * F.lit(cross) / F.lit(float(max(stats["fa"], stats["k1"]))) / F.lit(float(max(stats["fb"], stats["k2"])))


def exact_star(fact: DataFrame, a: str, b: str, d1: DataFrame, k1: str, d2: DataFrame, k2: str) -> DataFrame:
    joined = fact.join(d1, F.col(a) == F.col(k1)).join(d2, F.col(b) == F.col(k2))
    return joined.agg(F.count(F.lit(1)).alias("true_size"))


def exact_two_way(left: DataFrame, lk: str, right: DataFrame, rk: str) -> DataFrame:
    """Join size from counts per key: a many-to-many join is never written out."""
    x = left.groupBy(F.col(lk).alias("k")).agg(F.count(F.lit(1)).alias("x"))
    y = right.groupBy(F.col(rk).alias("k")).agg(F.count(F.lit(1)).alias("y"))
    return x.join(y, "k").agg(F.coalesce(F.sum(F.col("x") * F.col("y")), F.lit(0)).cast("bigint").alias("true_size"))


def bernoulli(fact: DataFrame, rate: float, seed: int, a: str, b: str, d1: DataFrame, k1: str, d2: DataFrame, k2: str) -> DataFrame:
    """Join of a row sample of the fact, scaled by the rate."""
    return exact_star(fact.sample(rate, seed), a, b, d1, k1, d2, k2).select((F.col("true_size") / rate).alias("size_estimate"))


def hash_sample(left: DataFrame, lk: str, right: DataFrame, rk: str, rate: float, salt: str = "") -> DataFrame:
    """Correlated sample: rows of both sides whose key hashes below the rate join fully; scaled by the rate."""
    low = lambda df, k: df.filter(hash_col(k, salt=salt) < int(rate * UNIT))
    return exact_two_way(low(left, lk), lk, low(right, rk), rk).select("true_size", (F.col("true_size") / rate).alias("size_estimate"))


def hll(df: DataFrame, column: str, lg_k: int = 12) -> DataFrame:
    return df.agg(F.hll_sketch_estimate(F.hll_sketch_agg(column, F.lit(lg_k))).alias("distinct_estimate"))


def theta_intersection(left: DataFrame, lk: str, right: DataFrame, rk: str, lg_k: int = 12) -> DataFrame:
    """Distinct values in common by Spark's own theta sketches."""
    x = left.agg(F.theta_sketch_agg(F.col(lk).cast("bigint"), lg_k).alias("x"))
    y = right.agg(F.theta_sketch_agg(F.col(rk).cast("bigint"), lg_k).alias("y"))
    return x.crossJoin(y).select(F.theta_sketch_estimate(F.theta_intersection("x", "y")).alias("distinct_estimate"))


def optimiser_rows(spark: SparkSession, df: DataFrame) -> int | None:
    """The optimiser's own estimate of a frame's rows, if its tables carry statistics."""
    rows = df._jdf.queryExecution().optimizedPlan().stats().rowCount()
    return int(str(rows.get())) if rows.isDefined() else None
