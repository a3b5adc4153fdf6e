"""Experiment workloads on the given tables: facts, dimensions, predicate parameters, and all estimators on them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from joinsketch.functions.metrics import q_error
from joinsketch.operators import baselines, starjoin
from joinsketch.sources.catalog import saved
from joinsketch.sources.tables import band, scratch, table

ESTIMATORS = ("lossless", "tiled", "counting", "independence", "uniform")
#: Those that estimate how many distinct key pairs join, not how many rows.
EXISTENCE = ("lossless", "tiled")


@dataclass(frozen=True)
class Star:
    """fact gives (a, b), d1 (a, x), d2 (b, y); cuts are predicate parameters, sql the same in DuckDB's SQL."""

    k: int
    tiles: int
    fact: Callable[[SparkSession, str], DataFrame]
    d1: Callable[[SparkSession, str], DataFrame]
    d2: Callable[[SparkSession, str], DataFrame]
    cuts: Callable[[SparkSession, str], tuple[list, list]]
    keep1: Callable[[Column, Column], Column]
    keep2: Callable[[Column, Column], Column]
    sql: dict[str, str]


def keys_of(name: str, key: str, attr: str | None = None, out: tuple[str, str] = ("a", "x"), where: str | None = None):
    def read(spark: SparkSession, sf: str) -> DataFrame:
        df = table(spark, sf, name)
        df = df.filter(where) if where else df
        return df.select(F.col(key).alias(out[0]), F.col(attr or key).alias(out[1]))

    return read


def paper_size_fact(spark: SparkSession, sf: str) -> DataFrame:
    """Band over 1000 x 2000 keys, about a million pairs, every pair once; both foreign keys are rarer at the ends."""
    left, right = table(spark, sf, "customer").filter("c_custkey < 1000"), table(spark, sf, "part").filter("p_partkey < 2000")
    return band(left, "c_custkey", right, "p_partkey", 2, 585)


def lineitem_pairs(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "lineitem").select(F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b"))


def lineitem_band(spark: SparkSession, sf: str) -> DataFrame:
    """Rows of lineitem whose part and supplier lie at like places of their key ranges: correlated real keys."""
    p, s = table(spark, sf, "part").count(), table(spark, sf, "supplier").count()
    return lineitem_pairs(spark, sf).filter(F.abs(F.col("a") * s - F.col("b") * p) * 10000 <= 2929 * p * s)


def customer_parts(spark: SparkSession, sf: str) -> DataFrame:
    orders = table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    lines = table(spark, sf, "lineitem").select("l_orderkey", "l_partkey")
    return lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_custkey").alias("a"), F.col("l_partkey").alias("b"))


def tenths(name1: str, name2: str):
    def cuts(spark: SparkSession, sf: str) -> tuple[list, list]:
        n1, n2 = table(spark, sf, name1).count(), table(spark, sf, name2).count()
        return [i * n1 // 10 for i in range(1, 11)], [i * n2 // 10 for i in range(10)]

    return cuts


def fixed(c1: list, c2: list):
    return lambda spark, sf: (c1, c2)


LESS, LEAST, OTHER, SAME = (lambda x, c: x < c), (lambda x, c: x >= c), (lambda x, c: x != c), (lambda x, c: x == c)
_tenths = lambda n, t, lo, hi: f"SELECT i * (SELECT count(*) FROM {t}) // 10 AS c{n} FROM range({lo}, {hi}) t(i)"
_values = lambda n, v: f"SELECT unnest({v!r}) AS c{n}"
_lineitem = "SELECT l_partkey AS a, l_suppkey AS b FROM lineitem"
_band = _lineitem + " WHERE 10000 * abs(l_partkey * (SELECT count(*) FROM supplier) - l_suppkey * (SELECT count(*) FROM part)) <= 2929::BIGINT * (SELECT count(*) FROM part) * (SELECT count(*) FROM supplier)"
_part, _supplier = "SELECT p_partkey AS a, p_partkey AS x FROM part", "SELECT s_suppkey AS b, s_suppkey AS y FROM supplier"
_customer_parts = "SELECT o_custkey AS a, l_partkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey"
BY_KEYS = {"cut1": _tenths(1, "part", 1, 11), "cut2": _tenths(2, "supplier", 0, 10), "cond1": "x < c1", "cond2": "y >= c2"}


def _customers(k: int, tiles: int) -> Star:
    c1, c2 = [-500, 0, 2000, 4000, 6000, 8000, 10000], [5, 10, 20, 30, 40, 51]
    return Star(
        k, tiles, customer_parts, keys_of("customer", "c_custkey", "c_acctbal"), keys_of("part", "p_partkey", "p_size", ("b", "y")), fixed(c1, c2), LESS, LESS,
        {"fact": _customer_parts, "d1": "SELECT c_custkey AS a, c_acctbal AS x FROM customer", "d2": "SELECT p_partkey AS b, p_size AS y FROM part", "cut1": _values(1, c1), "cut2": _values(2, c2), "cond1": "x < c1", "cond2": "y < c2"},
    )


_C1, _C2 = list(range(100, 1001, 100)), list(range(0, 1801, 200))
STARS: dict[str, Star] = {
    "ex2_paper_size": Star(
        100, 100, paper_size_fact, keys_of("customer", "c_custkey", where="c_custkey < 1000"), keys_of("part", "p_partkey", None, ("b", "y"), "p_partkey < 2000"), fixed(_C1, _C2), LESS, LEAST,
        {"fact": "SELECT c_custkey AS a, p_partkey AS b FROM customer, part WHERE c_custkey < 1000 AND p_partkey < 2000 AND abs(2 * c_custkey - p_partkey) <= 585",
         "d1": "SELECT c_custkey AS a, c_custkey AS x FROM customer WHERE c_custkey < 1000", "d2": "SELECT p_partkey AS b, p_partkey AS y FROM part WHERE p_partkey < 2000",
         "cut1": _values(1, _C1), "cut2": _values(2, _C2), "cond1": "x < c1", "cond2": "y >= c2"},
    ),
    "star_part_supp": Star(100, 100, lineitem_pairs, keys_of("part", "p_partkey"), keys_of("supplier", "s_suppkey", None, ("b", "y")), tenths("part", "supplier"), LESS, LEAST, {"fact": _lineitem, "d1": _part, "d2": _supplier, **BY_KEYS}),
    "star_band": Star(100, 100, lineitem_band, keys_of("part", "p_partkey"), keys_of("supplier", "s_suppkey", None, ("b", "y")), tenths("part", "supplier"), LESS, LEAST, {"fact": _band, "d1": _part, "d2": _supplier, **BY_KEYS}),
    "star_attr_preds": Star(
        100, 100, lineitem_pairs, keys_of("part", "p_partkey", "p_size"), keys_of("supplier", "s_suppkey", "s_nationkey", ("b", "y")), fixed([5, 15, 25, 51], [0, 3, 7, 12]), LESS, OTHER,
        {"fact": _lineitem, "d1": "SELECT p_partkey AS a, p_size AS x FROM part", "d2": "SELECT s_suppkey AS b, s_nationkey AS y FROM supplier", "cut1": _values(1, [5, 15, 25, 51]), "cut2": _values(2, [0, 3, 7, 12]), "cond1": "x < c1", "cond2": "y <> c2"},
    ),
    "star_string_pred": Star(
        100, 100, lineitem_pairs, keys_of("part", "p_partkey", "p_brand"), keys_of("supplier", "s_suppkey", None, ("b", "y")), lambda s, d: (["Brand#2", "Brand#5", "Brand#11"], tenths("part", "supplier")(s, d)[1]), OTHER, LEAST,
        {"fact": _lineitem, "d1": "SELECT p_partkey AS a, p_brand AS x FROM part", "d2": _supplier, "cut1": _values(1, ["Brand#2", "Brand#5", "Brand#11"]), "cut2": BY_KEYS["cut2"], "cond1": "x <> c1", "cond2": "y >= c2"},
    ),
    "star_cust_part": _customers(100, 100),
    "star_cust_part_k400": _customers(400, 100),
    "star_cust_part_fine": _customers(400, 400),
}


def true_sizes(w: Star, spark: SparkSession, sf: str, c1: list, c2: list) -> DataFrame:
    """(c1, c2, true_size, true_pairs) of the non-empty combinations, in rows and in distinct key pairs: one join, counted by which predicates a pair passes."""
    marks = lambda x, keep, cuts: F.concat(*[keep(F.col(x), F.lit(c)).cast("int").cast("string") for c in cuts])
    d1 = w.d1(spark, sf).select("a", marks("x", w.keep1, c1).alias("m1"))
    d2 = w.d2(spark, sf).select("b", marks("y", w.keep2, c2).alias("m2"))
    pairs = w.fact(spark, sf).groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))
    counted = pairs.join(d1, "a").join(d2, "b").groupBy("m1", "m2").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("p"))
    passed = lambda m, cuts: F.filter(F.transform(F.array(*map(F.lit, cuts)), lambda c, i: F.when(F.substring(m, i + 1, F.lit(1)) == "1", c)), lambda c: c.isNotNull())
    each = counted.select(F.explode(passed(F.col("m1"), c1)).alias("c1"), "m2", "n", "p").select("c1", F.explode(passed(F.col("m2"), c2)).alias("c2"), "n", "p")
    return each.groupBy("c1", "c2").agg(F.sum("n").cast("bigint").alias("true_size"), F.sum("p").cast("bigint").alias("true_pairs"))


def textbook(dim: DataFrame, column: str, keep, cuts: DataFrame, cut: str, name: str) -> DataFrame:
    """(cut, name): share of each cut by position between minimum and maximum, or one over the distinct count."""
    if keep is OTHER:
        return cuts.crossJoin(dim.agg((1 - 1 / F.countDistinct(column)).alias(name)))
    low, high = F.col("low"), F.col("high")
    below = F.least(F.greatest((F.col(cut) - low).cast("double") / (high - low), F.lit(0.0)), F.lit(1.0))
    return cuts.crossJoin(dim.agg(F.min(column).alias("low"), F.max(column).alias("high"))).select(cut, (below if keep is LESS else 1 - below).alias(name))


def estimates(w: Star, spark: SparkSession, sf: str) -> DataFrame:
    """(c1, c2, sel1, true_size, true_pairs, estimator, size_estimate, tracked_pairs, status, q_error) for non-empty combinations.

    The synopses of the fact are computed once, in two scans, saved and read by each estimator; every combination of
    predicates is a row of one job per estimator. Where a synopsis tracks no pair, the independence estimate stands in.
    The existence estimators are judged against distinct key pairs, the others against rows.
    """
    c1, c2 = w.cuts(spark, sf)
    one = lambda name, v: spark.range(1).select(F.explode(F.array(*map(F.lit, v))).alias(name))
    fact, d1, d2 = w.fact(spark, sf), w.d1(spark, sf), w.d2(spark, sf)
    plain = saved(starjoin.summarise(fact, "a", "b", w.k), scratch(spark))
    tiled = saved(starjoin.with_tiles(plain, w.tiles), scratch(spark))
    j1 = starjoin.dimension_products(plain.a, d1, "a", one("c1", c1), "c1", w.keep1(F.col("x"), F.col("c1")))
    j2 = starjoin.dimension_products(plain.b, d2, "b", one("c2", c2), "c2", w.keep2(F.col("y"), F.col("c2")))
    many = lambda f, weights: starjoin.estimate_many(f, j1, j2, "c1", "c2", weights)
    share = lambda d, cuts, c, keep, name: d.crossJoin(F.broadcast(one(c, cuts))).groupBy(c).agg(F.avg(keep.cast("int")).alias(name))
    s1, s2 = share(d1, c1, "c1", w.keep1(F.col("x"), F.col("c1")), "sel1"), share(d2, c2, "c2", w.keep2(F.col("y"), F.col("c2")), "sel2")
    stats = baselines.catalogue(fact, "a", "b", d1, "a", d2, "b")
    known = lambda x: x.select("c1", "c2", baselines.independence(stats, F.col("sel1"), F.col("sel2")).alias("size_estimate"), F.lit(None).cast("bigint").alias("tracked_pairs"), F.lit("ok").alias("status"))
    flat = known(s1.crossJoin(s2))
    uniform = known(textbook(d1, "x", w.keep1, one("c1", c1), "c1", "sel1").crossJoin(textbook(d2, "y", w.keep2, one("c2", c2), "c2", "sel2")))
    each = {"lossless": many(plain, "pairs"), "tiled": many(tiled, "pairs"), "counting": many(plain, "counts"), "independence": flat, "uniform": uniform}
    found = None
    for name, df in each.items():
        df = df.withColumn("estimator", F.lit(name))
        found = df if found is None else found.unionByName(df)
    truth = true_sizes(w, spark, sf, c1, c2).join(s1, "c1").select("c1", "c2", F.round("sel1", 6).alias("sel1"), "true_size", "true_pairs", F.explode(F.array(*map(F.lit, ESTIMATORS))).alias("estimator"))
    rows = truth.join(found, ["c1", "c2", "estimator"], "left").join(flat.select("c1", "c2", F.col("size_estimate").alias("other")), ["c1", "c2"])
    synoptic = F.col("estimator").isin("independence", "uniform")
    rows = rows.filter(synoptic).unionByName(starjoin.or_else(rows.filter(~synoptic), F.col("other")))
    rows = rows.select(
        "c1", "c2", "sel1", "true_size", "true_pairs", "estimator", F.round("size_estimate", 6).alias("size_estimate"),
        F.coalesce("tracked_pairs", F.lit(0)).cast("bigint").alias("tracked_pairs"), "status",
    )
    truth_of = F.when(F.col("estimator").isin(*EXISTENCE), F.col("true_pairs")).otherwise(F.col("true_size"))
    return rows.withColumn("q_error", F.round(q_error(F.col("size_estimate"), truth_of), 6))
