"""Estimates from sketches, each a lazy one-row frame.

With n hashes kept, the largest at place top of the unit interval, p of them with a positive count, M the sum of
counts: p/n * (n-1)/top distinct values, M/n * (n-1)/top rows. rule='formula' applies that always; rule='exact'
takes p and M themselves from a sketch that holds all distinct values.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joinsketch.operators.bottomk import Sketch, build_plain
from joinsketch.operators.setops import product

from .hashing import unit


def stats(s: Sketch) -> DataFrame:
    """One row: n, p, top, m."""
    return s.rows.agg(
        F.count(F.lit(1)).alias("n"), F.count_if(F.col("mult") > 0).alias("p"), F.max(unit("h")).alias("top"), F.coalesce(F.sum("mult"), F.lit(0)).cast("bigint").alias("m"),
    )


def scale_up(count: Column, n: Column, top: Column) -> Column:
    return F.when(n == 0, F.lit(0.0)).otherwise(count / n * (n - 1) / top)


def _estimate(s: Sketch, count: str, rule: str, name: str) -> DataFrame:
    n, value = F.col("n"), F.col(count)
    guess = scale_up(value, n, F.col("top"))
    if rule == "exact":
        whole = F.lit(s.complete) if s.complete is not None else (n < s.k) if s.k is not None else F.lit(False)
        guess = F.when(whole, value.cast("double")).when(n == 1, value / F.col("top")).otherwise(guess)
    elif rule != "formula":
        raise ValueError("rule is 'formula' or 'exact'")
    return stats(s).select(guess.alias(name))


def distinct(s: Sketch, rule: str = "formula") -> DataFrame:
    return _estimate(s, "p", rule, "distinct_estimate")


def cardinality(s: Sketch, rule: str = "formula") -> DataFrame:
    return _estimate(s, "m", rule, "cardinality_estimate")


def tracked_ratio(s: Sketch, rule: str = "formula") -> DataFrame:
    """Share of the distinct values that the sketch holds: p over the distinct estimate; null without support, 1 of a
    complete sketch by the exact rule."""
    guess = _estimate(s, "p", rule, "d").crossJoin(stats(s))
    return guess.select(F.when(F.col("d") > 0, F.col("p") / F.col("d")).alias("tracked_ratio"))


def distinct_plain(hashes: DataFrame, k: int) -> DataFrame:
    """From hashes alone: k over the largest, or the number kept if there are fewer than k."""
    n, top = F.count(F.lit(1)), F.max(unit("h"))
    return hashes.agg(F.when(n < k, n.cast("double")).otherwise(k / top).alias("distinct_estimate"))


def distinct_small(df: DataFrame, col: str, k: int) -> DataFrame:
    """Exact number of distinct values: that of the hashes kept if fewer than k were, else of the values themselves,
    since a full sketch holds no more than an estimate."""
    kept = build_plain(df, col, k).agg(F.count(F.lit(1)).alias("n"))
    values = df.agg(F.countDistinct(col).alias("d"))
    return kept.crossJoin(values).select(F.when(F.col("n") < k, F.col("n")).otherwise(F.col("d")).cast("double").alias("distinct_estimate"))


def join_size(a: Sketch, b: Sketch, rule: str = "formula") -> DataFrame:
    """Size of the equi-join on the sketched columns."""
    return cardinality(product(a, b), rule)


def value(frame: DataFrame) -> float:
    return frame.first()[0]
