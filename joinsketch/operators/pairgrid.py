"""Pair grids: which combinations of two hashes occur together in a relation.

A lossless grid is the set of hash pairs; a tiled grid cuts the space of pairs up to the largest kept hashes into
m x n tiles of equal width and stores two small Bloom masks per used tile. Pairs that no sketch can ask for are
discarded during the scan.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joinsketch.functions.hashing import hash_col

from .bottomk import Sketch


@dataclass(frozen=True)
class Grid:
    """rows: (ha, hb, cnt), or with tiles (row, col, bloom_a, bloom_b)."""

    rows: DataFrame
    limit_a: int | None
    limit_b: int | None
    m: int | None = None
    n: int | None = None
    bits: int = 32
    probes: int = 1


def limits(a: Sketch, b: Sketch) -> tuple[int, int]:
    """Largest hashes of both sketches, 0 of an empty one: two numbers, so that the optimiser sees constants."""
    row = a.rows.agg(F.max("h").alias("la")).crossJoin(b.rows.agg(F.max("h").alias("lb"))).first()
    return row["la"] or 0, row["lb"] or 0


def hash_pairs(df: DataFrame, a, b, salt_a: str, salt_b: str, family: str = "md5_52") -> DataFrame:
    cols = lambda c: [c] if isinstance(c, str | Column) else c
    pairs = df.select(hash_col(*cols(a), salt=salt_a, family=family).alias("ha"), hash_col(*cols(b), salt=salt_b, family=family).alias("hb"))
    return pairs.filter("ha IS NOT NULL AND hb IS NOT NULL")


def clip(pairs: DataFrame, limit_a: int | None, limit_b: int | None) -> DataFrame:
    """Pairs with both hashes within the limits; None keeps all."""
    if limit_a is not None:
        pairs = pairs.filter(F.col("ha") <= limit_a)
    return pairs if limit_b is None else pairs.filter(F.col("hb") <= limit_b)


def build_lossless(df: DataFrame, a, b, limit_a: int | None, limit_b: int | None, salt_a: str = "", salt_b: str = "", family: str = "md5_52") -> Grid:
    """Set of hash pairs; cnt, how often each occurs, serves the counting extension only."""
    pairs = clip(hash_pairs(df, a, b, salt_a, salt_b, family), limit_a, limit_b)
    return Grid(pairs.groupBy("ha", "hb").agg(F.count(F.lit(1)).alias("cnt")), limit_a, limit_b)


def _div(x: Column, y: int) -> Column:
    """Whole-number quotient."""
    return F.call_function("div", x, F.lit(y).cast("bigint"))


def tile_of(h: Column, limit: int, tiles: int) -> Column:
    """Tile of a hash: equal widths over 0 .. limit."""
    return F.least(F.lit(tiles - 1).cast("bigint"), _div(h * F.lit(tiles).cast("bigint"), max(limit, 1)))


def mask_of(h: Column, bits: int, probes: int) -> Column:
    """Bits that a hash sets in a Bloom mask: its remainder, then steps by the next digits."""
    out = None
    for i in range(probes):
        place = F.pmod(h + i * (1 + (_div(h, bits) % (bits - 1))) if i else h, F.lit(bits)).cast("int")
        bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), place)
        out = bit if out is None else out.bitwiseOR(bit)
    return out


def build_tiled(df: DataFrame, a, b, limit_a: int, limit_b: int, m: int, n: int, salt_a: str = "", salt_b: str = "", family: str = "md5_52", bits: int = 32, probes: int = 1) -> Grid:
    return tiles_of(clip(hash_pairs(df, a, b, salt_a, salt_b, family), limit_a, limit_b), limit_a, limit_b, m, n, bits, probes)


def tiles_of(pairs: DataFrame, limit_a: int, limit_b: int, m: int, n: int, bits: int = 32, probes: int = 1) -> Grid:
    """Tiled grid of hash pairs (ha, hb) within the limits: also of a lossless grid's, without reading the relation again."""
    if not 2 <= bits <= 62:
        raise ValueError("masks hold 2 to 62 bits")
    if max(m, n) > 2048:
        raise ValueError("a hash times more than 2048 tiles leaves 64 bits")
    tiles = pairs.groupBy(tile_of(F.col("ha"), limit_a, m).alias("row"), tile_of(F.col("hb"), limit_b, n).alias("col"))
    rows = tiles.agg(F.bit_or(mask_of(F.col("ha"), bits, probes)).alias("bloom_a"), F.bit_or(mask_of(F.col("hb"), bits, probes)).alias("bloom_b"))
    return Grid(rows, limit_a, limit_b, m, n, bits, probes)


def merge(x: Grid, y: Grid) -> Grid:
    """Grid of both relations' rows, built with equal limits and shape."""
    if (x.limit_a, x.limit_b, x.m, x.n, x.bits, x.probes) != (y.limit_a, y.limit_b, y.m, y.n, y.bits, y.probes):
        raise ValueError("grids of different limits or shapes")
    both = x.rows.unionByName(y.rows)
    if x.m is None:
        rows = both.groupBy("ha", "hb").agg(F.sum("cnt").alias("cnt"))
    else:
        rows = both.groupBy("row", "col").agg(F.bit_or("bloom_a").alias("bloom_a"), F.bit_or("bloom_b").alias("bloom_b"))
    return Grid(rows, x.limit_a, x.limit_b, x.m, x.n, x.bits, x.probes)


def plan_tiles(k: int) -> int:
    """Tiles per side at which masks stay sparse: as many as hashes."""
    return min(2048, max(10, k))
