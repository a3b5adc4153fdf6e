"""Grids, translation, lemmas, and the order of the methods on the second experiment."""

import pytest
from pyspark.sql import functions as F

from joinsketch.functions import metrics
from joinsketch.operators import bottomk, pairgrid, setops, starjoin, translate
from joinsketch.plans.queries import QUERIES
from joinsketch.plans.sketch_queries import YS, lemma, one_to_one, thousand
from joinsketch.plans.workloads import STARS, estimates
from joinsketch.sources.tables import table


@pytest.fixture(scope="module")
def star(spark, small):
    fact = STARS["star_band"].fact(spark, small).cache()
    syn = starjoin.summarise(fact, "a", "b", 50)
    return fact, syn


def pairs(df):
    return sorted((r.ha, r.hb) for r in df.select("ha", "hb").collect())


def test_lossless_is_exact_and_tiled_covers_it(spark, star):
    fact, syn = star
    la, lb = syn.grid.limit_a, syn.grid.limit_b
    true = pairgrid.clip(pairgrid.hash_pairs(fact, "a", "b", "a|", "b|"), la, lb).distinct()
    assert pairs(syn.grid.rows) == pairs(true)
    exact = translate.translate(syn.grid, syn.a, syn.b)
    for n in (10, 50, 400):
        grid = pairgrid.build_tiled(fact, "a", "b", la, lb, n, n, "a|", "b|")
        got = set(pairs(translate.translate(grid, syn.a, syn.b).pairs))
        assert got >= set(pairs(exact.pairs))
        assert got == set(pairs(translate.translate_nested(grid, syn.a, syn.b)))
    assert pairs(exact.pairs) == pairs(translate.translate_nested(syn.grid, syn.a, syn.b))


def test_merge_equals_whole(spark, star):
    fact, syn = star
    args = ("a", "b", syn.grid.limit_a, syn.grid.limit_b)
    halves = [fact.filter(F.col("a") % 2 == i) for i in (0, 1)]
    whole = pairgrid.build_tiled(fact, *args, 20, 20, "a|", "b|").rows
    merged = pairgrid.merge(*[pairgrid.build_tiled(h, *args, 20, 20, "a|", "b|") for h in halves]).rows
    assert sorted(map(tuple, whole.collect())) == sorted(map(tuple, merged.collect()))


def test_full_side_passes_unchanged(spark, small):
    sa, _, out = lemma(spark, small, 1.0)
    assert sorted(r.h for r in out.a.rows.collect()) == sorted(r.h for r in sa.rows.collect())


def test_first_experiment(spark, small):
    rows = one_to_one(thousand(spark, small), "a", "b", 0.3, YS, "a|", "b|", 1000).collect()
    assert len(rows) == 10
    for r in rows:
        assert abs(r.inserts - r.expected_inserts) <= 4 * r.expected_inserts**0.5
        if r.y >= 0.3:
            assert r.c_a_scaled == pytest.approx(1000, rel=0.3) and r.c_b_scaled == pytest.approx(1000, rel=0.3)


def test_shared_hash_breaks_the_identity_and_salts_cure_it(spark, small):
    df = thousand(spark, small)
    shared = one_to_one(df, "a", "a", 0.3, [0.1], "", "", 1000).first()
    salted = one_to_one(df, "a", "a", 0.3, [0.1], "a|", "b|", 1000).first()
    assert shared.c_a_scaled > 5000 and salted.c_a_scaled < 2500


def test_order_of_the_methods():
    """On the second experiment with its fixed salts: lossless before tiled before independence on selective queries."""
    from pyspark.sql import SparkSession

    spark = SparkSession.getActiveSession()
    rows = estimates(STARS["ex2_paper_size"], spark, "/root/testdata/sf0.01").cache()
    assert rows.filter("estimator = 'lossless'").count() == 79
    median = {r.estimator: r.q_median for r in metrics.box(rows.filter("sel1 < 0.5"), ["estimator"]).collect()}
    assert median["lossless"] < median["tiled"] < median["independence"]
    tail = {r.estimator: r.q_p95 for r in metrics.box(rows, ["estimator"]).collect()}
    assert tail["lossless"] < tail["tiled"] < tail["independence"]


def test_both_sides_give_the_same_estimate(star):
    _, syn = star
    one = starjoin.estimate_star(syn, syn.a, syn.b).first()
    out = translate.translate(syn.grid, setops.product(syn.a, syn.a), setops.product(syn.b, syn.b))
    n = out.pairs.count()
    assert one.tracked_pairs == n and one.size_estimate > 0


@pytest.mark.parametrize("name,where", [("star_complete_side", "l_suppkey < 3"), ("star_point_predicate", "l_suppkey = 5")])
def test_narrow_sides_are_near_the_truth(spark, name, where):
    """A side whose keys are all tracked is not scaled, also where a predicate leaves one key of it: within a tenth of the distinct pairs."""
    sf = "/root/testdata/sf0.01"
    true = table(spark, sf, "lineitem").filter(where).select("l_partkey", "l_suppkey").distinct().count()
    row = QUERIES[name](spark, sf).first()
    assert row.status == "ok" and row.size_estimate == pytest.approx(true, rel=0.1)


def test_saved_synopsis_reads_no_fact(spark, small, star, tmp_path):
    from joinsketch.sources import catalog

    _, syn = star
    catalog.save_synopsis(syn, str(tmp_path / "s"))
    got = catalog.load_synopsis(spark, str(tmp_path / "s"))
    assert (got.a.k, got.a.salt, got.a.complete, got.grid.limit_a) == (syn.a.k, syn.a.salt, syn.a.complete, syn.grid.limit_a)
    online = starjoin.estimate_star(got, syn.a, syn.b)
    assert "lineitem" not in online._jdf.queryExecution().executedPlan().toString()
    assert tuple(online.first()) == tuple(starjoin.estimate_star(syn, syn.a, syn.b).first())


def test_complete_at_just_k(spark):
    df = spark.createDataFrame([(i % 4,) for i in range(12)], "x bigint")
    assert bottomk.measured(df, "x", 4).complete and not bottomk.measured(df, "x", 3).complete


@pytest.mark.parametrize("tiles", [None, 10])
def test_empty_fact(spark, tmp_path, tiles):
    from joinsketch.sources import catalog

    fact = spark.createDataFrame([], "a bigint, b bigint")
    syn = starjoin.summarise(fact, "a", "b", 10, tiles=tiles)
    catalog.save_synopsis(syn, str(tmp_path / "e"))
    loaded = catalog.load_synopsis(spark, str(tmp_path / "e"))
    assert loaded.grid.m == tiles and loaded.grid.rows.count() == 0
    other = spark.createDataFrame([(7.0,)], "size_estimate double")
    dim = bottomk.measured(spark.range(3), "id", 10, salt="a|")
    row = starjoin.estimate_star(loaded, dim, bottomk.measured(spark.range(3), "id", 10, salt="b|"), fallback=other).first()
    assert (row.size_estimate, row.status) == (7.0, "fallback")


def test_guards(spark, star):
    _, syn = star
    nothing = bottomk.build(spark.createDataFrame([], "x bigint"), "x", 50, salt="a|")
    row = starjoin.estimate_star(syn, nothing, syn.b).first()
    assert row.size_estimate == 0 and row.status == "empty"
    wide = bottomk.build(spark.range(5000), "id", 4000, salt="a|")
    with pytest.raises(ValueError):
        translate.check_limits(syn.grid, wide, syn.b)
    with pytest.raises(ValueError):
        pairgrid.build_tiled(spark.range(1).select(F.col("id").alias("a"), F.col("id").alias("b")), "a", "b", 1, 1, 4096, 10)


def test_first_experiment_through_tiles(spark, small):
    """Scaled estimates stay near the truth of 1000 at every ratio, unscaled ones fall with it; masks pass few pairs too many."""
    rows = sorted(QUERIES["ex1_tiled_grid"](spark, small).collect(), key=lambda r: r["y"])
    assert [r["y"] for r in rows] == sorted(YS)
    for r in rows:
        expected = 300 * r["y"]
        assert abs(r["inserts"] - expected) <= 4 * expected**0.5 and r["inserts"] <= r["passed"] <= 1.25 * r["inserts"]
        assert 750 <= r["c_a_scaled"] <= 1300 and 750 <= r["c_b_scaled"] <= 1300
    assert all(x["c_a"] < y["c_a"] for x, y in zip(rows, rows[1:]))


def test_translation_is_unbiased(spark, small):
    for r in QUERIES["bias_translation"](spark, small).collect():
        assert abs(r["bias"]) <= 3 * r["standard_error"]
