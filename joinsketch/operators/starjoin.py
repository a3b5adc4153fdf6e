"""Star-join sizes: products of the sketches, translation through the grid, scaling by the tracked ratio."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from joinsketch.functions.estimators import scale_up, stats
from joinsketch.functions.hashing import hash_col, unit

from .bottomk import Sketch, measured_pair
from .pairgrid import Grid, build_lossless, build_tiled, limits, tiles_of
from .setops import product
from .translate import check_limits, seen_pairs, translate, weight

#: Fewer tracked pairs than this make an estimate uncertain.
LOW_SUPPORT = 30


@dataclass(frozen=True)
class FactSynopsis:
    """What is computed once per fact table: sketches of its two keys and a grid."""

    a: Sketch
    b: Sketch
    grid: Grid


def summarise(fact: DataFrame, a: str, b: str, k: int, salt_a: str = "a|", salt_b: str = "b|", tiles: int | None = None, bits: int = 32, clip: bool = True, family: str = "md5_52", probes: int = 1) -> FactSynopsis:
    """Sketches and a lossless grid of fact(a, b), or a tiled one with tiles x tiles tiles: two scans of the fact.

    The sketches are computed here; the grid is lazy: save the synopsis, or cache it, to scan once for many estimates.
    """
    sa, sb = measured_pair(fact, a, b, k, salt_a, salt_b, family)
    la, lb = limits(sa, sb)
    if tiles is None:
        grid = build_lossless(fact, a, b, la if clip else None, lb if clip else None, salt_a, salt_b, family)
    else:
        grid = build_tiled(fact, a, b, la, lb, tiles, tiles, salt_a, salt_b, family, bits, probes)
    return FactSynopsis(sa, sb, grid)


def with_tiles(lossless: FactSynopsis, tiles: int, bits: int = 32, probes: int = 1) -> FactSynopsis:
    """The synopsis with a tiled grid, made from the lossless one's pairs."""
    g = lossless.grid
    return FactSynopsis(lossless.a, lossless.b, tiles_of(g.rows, g.limit_a, g.limit_b, tiles, tiles, bits, probes))


def scaled_size(s: Sketch, ratio: Column | float) -> DataFrame:
    """Cardinality of a translated sketch over the share of its partners that are tracked."""
    return stats(s).select((scale_up(F.col("m"), F.col("n"), F.col("top")) / (ratio if isinstance(ratio, Column) else F.lit(ratio))).alias("size_estimate"))


def anchored_size(s: Sketch, before: Sketch, ratio: float) -> DataFrame:
    """The same scaled by size and largest hash of the sketch before translation; keeps what one tracked hash says."""
    old = stats(before).select(F.col("n").alias("n0"), F.col("top").alias("top0"))
    return stats(s).crossJoin(old).select((scale_up(F.col("m"), F.col("n0"), F.col("top0")) / ratio).alias("size_estimate"))


def inverse_ratio(n: Column, top: Column, whole: Column) -> Column:
    """One over the tracked ratio of n hashes up to top: 1 where all are tracked, 1 / top where there is a single one."""
    return F.when(whole, F.lit(1.0)).when(n == 1, 1 / top).otherwise((n - 1) / (n * top))


def star_formula(w: Column, na: Column, top_a: Column, nb: Column, top_b: Column, whole_a: Column, whole_b: Column) -> Column:
    """Cardinality of output a over the tracked ratio of output b: the same from either side."""
    return F.when(na > 0, w * inverse_ratio(na, top_a, whole_a) * inverse_ratio(nb, top_b, whole_b)).otherwise(F.lit(0.0))


def status(pairs: Column) -> Column:
    return F.when(pairs == 0, "empty").when(pairs < LOW_SUPPORT, "low_support").otherwise("ok")


def whole(fact: Sketch, dim: Sketch) -> DataFrame:
    """One row, whole: whether the product of both sketches tracks every key that both sides have."""
    n = lambda s: s.rows.agg(F.count(F.lit(1)).alias("n"))
    known = F.lit(True)
    frame = fact.rows.select("h").unionByName(dim.rows.select("h")).distinct().agg(F.count(F.lit(1)).alias("union"))
    for i, s in enumerate((fact, dim)):
        if s.complete is None:
            frame = frame.crossJoin(n(s).withColumnRenamed("n", f"n{i}"))
            known = known & (F.col(f"n{i}") < s.k)
        else:
            known = known & F.lit(s.complete)
    return frame.select((known & (F.col("union") <= min(fact.k, dim.k))).alias("whole"))


def estimate_star(fact: FactSynopsis, d1: Sketch, d2: Sketch, weights: str = "pairs", fallback: DataFrame | None = None, check: bool = True) -> DataFrame:
    """One row: size_estimate, tracked_pairs, status. d1 and d2 are sketches of the filtered dimensions' keys.

    A side whose keys are all tracked counts as such, whatever few of them the translation leaves. Where no pair is
    tracked, the one-row frame fallback(size_estimate), say the independence estimate, takes the estimate's place and
    status is 'fallback'. check raises if the grid discarded hashes that the products hold.
    """
    p1, p2 = product(fact.a, d1), product(fact.b, d2)
    if check:
        check_limits(fact.grid, p1, p2)
    out = translate(fact.grid, p1, p2, weights)
    flags = whole(fact.a, d1).withColumnRenamed("whole", "whole_a").crossJoin(whole(fact.b, d2).withColumnRenamed("whole", "whole_b"))
    found = _result(out.pairs, [], flags)
    if fallback is None:
        return found
    both = found.crossJoin(fallback.select(F.col("size_estimate").alias("_other")))
    return or_else(both, F.col("_other")).drop("_other")


def or_else(found: DataFrame, other: Column) -> DataFrame:
    """found with the estimate `other` and status 'fallback' in rows that track no pair."""
    none = F.coalesce(F.col("tracked_pairs"), F.lit(0)) == 0
    return found.withColumn("size_estimate", F.when(none, other).otherwise(F.col("size_estimate"))).withColumn("status", F.when(none, "fallback").otherwise(F.col("status")))


def _result(pairs: DataFrame, by: list[str], flags: DataFrame | None = None) -> DataFrame:
    """flags is one row with whole_a and whole_b; without it they are columns of pairs."""
    found = pairs.groupBy(*by).agg(
        F.coalesce(F.sum("w"), F.lit(0)).cast("bigint").alias("w"), F.count(F.lit(1)).alias("tracked_pairs"), F.countDistinct("ha").alias("na"),
        F.max(unit("ha")).alias("top_a"), F.countDistinct("hb").alias("nb"), F.max(unit("hb")).alias("top_b"),
        *([] if flags is not None else [F.max("whole_a").alias("whole_a"), F.max("whole_b").alias("whole_b")]),
    )
    found = found if flags is None else found.crossJoin(flags)
    size = F.coalesce(star_formula(*[F.col(c) for c in ("w", "na", "top_a", "nb", "top_b", "whole_a", "whole_b")]), F.lit(0.0))
    return found.select(*by, size.alias("size_estimate"), "tracked_pairs", status(F.col("tracked_pairs")).alias("status"))


def dimension_products(fact_side: Sketch, dim: DataFrame, key: str, cuts: DataFrame, cut: str, keep: Column) -> DataFrame:
    """(cut, h, mult, whole): for each cut the product of the fact's sketch with the sketch of the rows of dim that keep()
    holds for, and whether it tracks all keys that both have.

    All cuts in one job: cuts is the small table of predicate parameters, dim rows meet the cuts they pass.
    """
    k = fact_side.k
    hashed = dim.join(F.broadcast(cuts), keep).groupBy(cut, hash_col(key, salt=fact_side.salt, family=fact_side.family).alias("h")).agg(F.count(F.lit(1)).alias("y"))
    ranked = hashed.filter("h IS NOT NULL").withColumn("r", F.row_number().over(Window.partitionBy(cut).orderBy("h"))).filter(F.col("r") <= k + 1)
    both = cuts.select(cut).crossJoin(F.broadcast(fact_side.rows.select("h", F.col("mult").alias("x")))).join(ranked, [cut, "h"], "full")
    mult = (F.coalesce("x", F.lit(0)) * F.coalesce("y", F.lit(0))).cast("bigint")
    # r counts the dimension's hashes, of which the last one, if it is the (k + 1)-th, only tells that there are more
    placed = both.select(cut, "h", mult.alias("mult"), "r", F.row_number().over(Window.partitionBy(cut).orderBy("h")).alias("place"))
    total = Window.partitionBy(cut)
    complete = fact_side.complete if fact_side.complete is not None else False
    flagged = placed.withColumn("whole", F.lit(complete) & (F.coalesce(F.max("r").over(total), F.lit(0)) <= k) & (F.count(F.lit(1)).over(total) <= k))
    return flagged.filter((F.col("place") <= k) & (F.coalesce("r", F.lit(0)) <= k)).drop("place", "r")


def estimate_many(fact: FactSynopsis, j1: DataFrame, j2: DataFrame, by_1: str, by_2: str, weights: str = "pairs") -> DataFrame:
    """(by_1, by_2, size_estimate, tracked_pairs, status) for all combinations that track a pair, in one job."""
    pairs = seen_pairs(fact.grid, j1, j2, [by_1, F.col("whole").alias("whole_a")], [by_2, F.col("whole").alias("whole_b")])
    return _result(pairs.select(by_1, by_2, "whole_a", "whole_b", "ha", "hb", weight(weights).alias("w")), [by_1, by_2])


def unscaled(s: Sketch) -> DataFrame:
    return scaled_size(s, 1.0)


def chain(first: FactSynopsis, second: FactSynopsis, weights: str = "pairs") -> DataFrame:
    """Extension: size of a chain of two relations that share their middle key, through both grids.

    first has keys (x, m) and second (m, y) with the same salt for m. Pairs of the first grid meet pairs of the
    second on the middle hash; each of the three keys is scaled by its own tracked ratio.
    """
    w = weight(weights)
    one = first.grid.rows.select("ha", F.col("hb").alias("hm"), F.col("cnt").alias("c1"))
    two = second.grid.rows.select(F.col("ha").alias("hm"), F.col("hb").alias("hz"), F.col("cnt").alias("c2"))
    met = one.join(two, "hm").withColumn("w", F.col("c1") * F.col("c2") if weights != "pairs" else w)
    n = lambda c: F.countDistinct(c)
    a = met.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("w"), *[f(c).alias(f"{p}{i}") for i, c in enumerate(("ha", "hm", "hz")) for p, f in (("n", n), ("t", lambda c: F.max(unit(c))))])
    every = [bool(first.a.complete), bool(first.b.complete and second.a.complete), bool(second.b.complete)]
    ratio = lambda i: inverse_ratio(F.col(f"n{i}"), F.col(f"t{i}"), F.lit(every[i]))
    return a.select(F.when(F.col("n0") > 0, F.col("w") * ratio(0) * ratio(1) * ratio(2)).otherwise(F.lit(0.0)).alias("size_estimate"))
