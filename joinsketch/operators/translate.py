"""Translation: the combinations of hashes of two sketches that a grid has seen.

The outputs count partners: a hash's new multiplicity is the number of hashes of the other side it was seen with, and
hashes without partner are gone, so that an output's size is its number of rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bottomk import Sketch
from .pairgrid import Grid, mask_of, tile_of

WEIGHTS = ("pairs", "counts", "products")


@dataclass(frozen=True)
class Translated:
    """pairs: (ha, hb, w) that passed; a and b: the output sketches; grid: what they were translated through."""

    pairs: DataFrame
    a: Sketch
    b: Sketch
    grid: Grid


def _covers(grid: Grid, mask: str, h: str):
    need = mask_of(F.col(h), grid.bits, grid.probes)
    return F.col(mask).bitwiseAND(need) == need


def seen_pairs(grid: Grid, a: DataFrame, b: DataFrame, by_a: list = (), by_b: list = ()) -> DataFrame:
    """Pairs of positive hashes that the grid has seen, with da and db, their multiplicities, and cnt of a lossless grid.

    a (by_a..., h, mult) and b (by_b..., h, mult) may hold many sketches at once. The grid is joined with one side
    and then the other, on hashes or on tile numbers: work follows the pairs found, not the product of the sizes.
    """
    a = a.filter("mult > 0").select(*by_a, F.col("h").alias("ha"), F.col("mult").alias("da"))
    b = b.filter("mult > 0").select(*by_b, F.col("h").alias("hb"), F.col("mult").alias("db"))
    keep = [*a.drop("ha", "da").columns, *b.drop("hb", "db").columns, "ha", "hb", "da", "db"]
    if grid.m is None:
        return grid.rows.join(a, "ha").join(b, "hb").select(*keep, "cnt")
    a = a.filter(F.col("ha") <= grid.limit_a).withColumn("row", tile_of(F.col("ha"), grid.limit_a, grid.m))
    b = b.filter(F.col("hb") <= grid.limit_b).withColumn("col", tile_of(F.col("hb"), grid.limit_b, grid.n))
    half = grid.rows.join(a, "row").filter(_covers(grid, "bloom_a", "ha"))
    return half.join(b, "col").filter(_covers(grid, "bloom_b", "hb")).select(*keep, F.lit(1).cast("bigint").alias("cnt"))


def weight(weights: str):
    """What a passing pair adds: 1; how often the relation holds it; that times both input multiplicities."""
    if weights not in WEIGHTS:
        raise ValueError(f"weights is one of {WEIGHTS}")
    if weights == "pairs":
        return F.lit(1).cast("bigint")
    return F.col("cnt") if weights == "counts" else F.col("cnt") * F.col("da") * F.col("db")


def check_limits(grid: Grid, a: Sketch, b: Sketch) -> None:
    """Raises if a sketch holds hashes that the grid discarded."""
    for s, limit in ((a, grid.limit_a), (b, grid.limit_b)):
        top = s.rows.filter("mult > 0").agg(F.max("h")).first()[0]
        if limit is not None and top is not None and top > limit:
            raise ValueError("the sketch holds positive hashes above the grid's limit")


def translate(grid: Grid, a: Sketch, b: Sketch, weights: str = "pairs") -> Translated:
    pairs = seen_pairs(grid, a.rows, b.rows).select("ha", "hb", weight(weights).alias("w"))
    side = lambda s, c: s.like(pairs.groupBy(F.col(c).alias("h")).agg(F.sum("w").cast("bigint").alias("mult")), None)
    return Translated(pairs, side(a, "ha"), side(b, "hb"), grid)


def translate_nested(grid: Grid, a: Sketch, b: Sketch) -> DataFrame:
    """(ha, hb) by testing every combination of both sketches: k x k rows, to check translate() with."""
    pos = lambda s, c: s.rows.filter("mult > 0").select(F.col("h").alias(c))
    every = pos(a, "ha").crossJoin(pos(b, "hb"))
    if grid.m is None:
        return every.join(grid.rows.select("ha", "hb"), ["ha", "hb"], "left_semi")
    every = every.filter((F.col("ha") <= grid.limit_a) & (F.col("hb") <= grid.limit_b))
    placed = every.withColumn("row", tile_of(F.col("ha"), grid.limit_a, grid.m)).withColumn("col", tile_of(F.col("hb"), grid.limit_b, grid.n))
    return placed.join(grid.rows, ["row", "col"]).filter(_covers(grid, "bloom_a", "ha") & _covers(grid, "bloom_b", "hb")).select("ha", "hb")
