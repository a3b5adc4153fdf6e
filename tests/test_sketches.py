"""Worked examples, algebra and edge cases of sketches and estimators."""

import pytest
from pyspark.sql import functions as F

from joinsketch.functions import estimators as E
from joinsketch.functions.hashing import UNIT, hash_col
from joinsketch.operators import bottomk, setops
from joinsketch.operators.bottomk import Sketch
from joinsketch.plans.queries import QUERIES
from joinsketch.plans.sketch_queries import EXAMPLE_1, EXAMPLE_R, EXAMPLE_T, literal
from joinsketch.sources.tables import table


def rows(s):
    return sorted((r.h, r.mult) for r in s.rows.collect())


@pytest.fixture(scope="module")
def lines(spark, small):
    return table(spark, small, "lineitem").select("l_partkey", "l_returnflag").cache()


def test_worked_examples(spark):
    assert E.value(E.distinct(literal(spark, EXAMPLE_1))) == pytest.approx(150)
    joined = setops.product(literal(spark, EXAMPLE_R), literal(spark, EXAMPLE_T))
    assert [m for _, m in rows(joined)] == [30, 50, 0, 40]
    assert E.value(E.cardinality(joined)) == pytest.approx(6000)


def test_zero_counts_stay_and_rules(spark):
    a, b = literal(spark, [(0.1, 3), (0.2, 5)]), literal(spark, [(0.1, 4), (0.15, 1)])
    assert [m for _, m in rows(setops.union(a, b))] == [7, 1]
    assert [m for _, m in rows(setops.intersect(a, b))] == [3, 0]
    assert [m for _, m in rows(setops.difference(a, b))] == [0, 0]


def test_strategies_agree(spark, lines):
    want = rows(bottomk.build(lines, "l_partkey", 30))
    for strategy in ("threshold", "fold"):
        assert rows(bottomk.build(lines.repartition(5), "l_partkey", 30, strategy=strategy)) == want


def test_sketch_of_union_is_union_of_sketches(lines):
    part = lambda *f: bottomk.build(lines.filter(F.col("l_returnflag").isin(*f)), "l_partkey", 40)
    assert rows(setops.union(part("A"), part("N"))) == rows(part("A", "N"))
    assert rows(setops.union(part("A"), part("N"))) == rows(setops.union(part("N"), part("A")))


def test_complete_sketches_give_exact_joins(spark, small):
    a, b = bottomk.build(table(spark, small, "supplier"), "s_nationkey", 100), bottomk.build(table(spark, small, "customer"), "c_nationkey", 100)
    truth = table(spark, small, "supplier").join(table(spark, small, "customer"), F.col("s_nationkey") == F.col("c_nationkey")).count()
    assert E.value(E.join_size(a, b, "exact")) == truth


def test_packed_combination(spark, lines):
    a, b = (bottomk.build(lines.filter(F.col("l_returnflag") == f), "l_partkey", 20) for f in "AN")
    packed = bottomk.pack(a).select(F.col("sketch.entries").alias("a")).crossJoin(bottomk.pack(b).select(F.col("sketch.entries").alias("b")))
    got = packed.select(F.inline(setops.combine_packed(F.col("a"), F.col("b"), 20, "product"))).collect()
    assert sorted((r.h, r.mult) for r in got) == rows(setops.product(a, b))


@pytest.mark.parametrize("n", [0, 1, 3, 4, 5])
def test_sizes_around_k(spark, n):
    df = spark.createDataFrame([(i,) for i in range(n)] * 2, "x bigint")
    s = bottomk.build(df, "x", 4)
    assert s.rows.count() == min(n, 4)
    exact = E.value(E.distinct(s, "exact"))
    assert exact == n if n < 4 else exact > 0


def test_nulls_and_composites(spark):
    df = spark.createDataFrame([("a", "bc"), ("ab", "c"), (None, "c"), ("é" * 3, "x")], "p string, q string")
    assert bottomk.build(df, ["p", "q"], 10).rows.count() == 3
    assert bottomk.build(df, "p", 10, nulls="keep").rows.count() == 4
    assert df.select(hash_col("p", "q").alias("h")).filter("h >= 0").count() == 3


def test_different_salts_do_not_mix(spark):
    df = spark.range(10)
    with pytest.raises(ValueError):
        setops.union(bottomk.build(df, "id", 4, salt="a|"), bottomk.build(df, "id", 4, salt="b|"))


def test_fast_family_estimates(spark):
    s = bottomk.build(spark.range(20000), "id", 400, family="xx64")
    assert E.value(E.distinct(s)) == pytest.approx(20000, rel=0.2)
    assert s.rows.filter((F.col("h") < 0) | (F.col("h") >= UNIT)).count() == 0


def test_empty_sketch(spark):
    s = Sketch(spark.createDataFrame([], "h bigint, mult bigint"), 4)
    assert E.value(E.distinct(s)) == 0 and E.value(E.cardinality(s)) == 0 and E.value(E.tracked_ratio(s)) is None


def test_plain_count_is_exact_at_any_size(spark, tmp_path):
    """Below, at and above the 4000 hashes of the query's sketch; nulls and repeated keys do not count."""
    for n in (0, 7, 3999, 4000, 9000):
        spark.range(n).select(F.col("id").alias("s_suppkey")).unionAll(spark.sql("SELECT NULL UNION ALL SELECT id FROM range(5) WHERE id < %d" % n)).write.parquet(f"{tmp_path}/{n}/supplier.parquet")
        assert E.value(QUERIES["distinct_plain_small"](spark, f"{tmp_path}/{n}")) == n
