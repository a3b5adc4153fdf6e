"""Accuracy and space measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joinsketch.operators.pairgrid import Grid


def q_error(estimate: Column, truth: Column, floor: float | None = None) -> Column:
    """Larger of estimate over truth and truth over estimate; an estimate of zero gives infinity, or counts as floor."""
    e = F.greatest(estimate, F.lit(floor)) if floor is not None else estimate
    wrong = F.when((e <= 0) | (truth <= 0), F.lit(float("inf"))).otherwise(F.greatest(e / truth, truth / e))
    return F.when(estimate.isNull() | truth.isNull(), None).when((e <= 0) & (truth <= 0), F.lit(1.0)).otherwise(wrong)


def box(df: DataFrame, by: list[str], q: str = "q_error") -> DataFrame:
    """Box-plot numbers per group: quartiles, 95th percentile, whiskers within 1.5 times the box, outliers."""
    p = lambda x: F.percentile(q, F.lit(x))
    quart = df.groupBy(*by).agg(F.count(q).alias("queries"), p(0.25).alias("q1"), p(0.5).alias("q_median"), p(0.75).alias("q3"), p(0.95).alias("q_p95"), F.max(q).alias("q_max"))
    low, high = F.col("q1") - 1.5 * (F.col("q3") - F.col("q1")), F.col("q3") + 1.5 * (F.col("q3") - F.col("q1"))
    inside = (F.col(q) >= low) & (F.col(q) <= high)
    whiskers = df.join(F.broadcast(quart.select(*by, "q1", "q3")), by).groupBy(*by).agg(
        F.min(F.when(inside, F.col(q))).alias("whisker_low"), F.max(F.when(inside, F.col(q))).alias("whisker_high"), F.count_if(~inside).alias("outliers")
    )
    return quart.join(whiskers, by)


def scatter(df: DataFrame, by: list[str], estimate: str = "size_estimate", truth: str = "true_size") -> DataFrame:
    """How observed and estimated sizes go together per group."""
    ratio = F.log2(F.when(F.col(estimate) > 0, F.col(estimate)) / F.col(truth))
    return df.groupBy(*by).agg(F.count(F.lit(1)).alias("queries"), F.corr(F.col(estimate).cast("double"), F.col(truth).cast("double")).alias("correlation"), F.avg(ratio).alias("mean_log2_ratio"), F.stddev_samp(ratio).alias("sd_log2_ratio"))


def ratio_to_truth(estimate: Column, truth: Column) -> Column:
    return estimate / truth


def expected_inserts(x: float, y: float, rows: int) -> float:
    return x * y * rows


def grid_size(grid: Grid, fact_rows: int, bytes_each: int = 4) -> DataFrame:
    """One row: entries (pairs or used tiles), their bytes, and these relative to a fact table of two such columns."""
    size = F.count(F.lit(1)) * 2 * bytes_each
    return grid.rows.agg(F.count(F.lit(1)).alias("entries"), size.cast("bigint").alias("bytes"), (size / F.lit(2.0 * bytes_each * max(fact_rows, 1))).alias("relative_size"))


def bias(df: DataFrame, estimate: str, truth: float) -> DataFrame:
    """Mean error over repeated salts, with its standard error."""
    e = F.col(estimate)
    return df.agg(F.count(F.lit(1)).alias("runs"), F.avg(e).alias("mean_estimate"), (F.avg(e) - truth).alias("bias"), (F.stddev_samp(e) / F.sqrt(F.count(F.lit(1)))).alias("standard_error"))


def false_positives(tiled_pairs: DataFrame, lossless_pairs: DataFrame) -> DataFrame:
    extra = tiled_pairs.select("ha", "hb").join(lossless_pairs.select("ha", "hb"), ["ha", "hb"], "left_anti")
    return extra.agg(F.count(F.lit(1)).alias("false_positives"))
