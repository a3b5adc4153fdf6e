"""Physical plans: pushed filters, pruned columns, no Python in hot paths; oracles; entry."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from joinsketch.operators import bottomk, starjoin
from joinsketch.plans import advisor
from joinsketch.plans.queries import ORACLES, QUERIES
from joinsketch.plans.workloads import STARS
from joinsketch.sources.tables import table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOME = [
    "hash_composite", "sketch_build", "sketch_intersect3", "sketch_product_packed", "est_all_columns", "join2_nation_mn", "ex1_thousand", "bias_translation", "grid_tiled", "translate_tiled", "star_lossless", "star_complete_side", "star_point_predicate", "star_fallback", "star_from_saved", "op_save_load_grid", "op_bucketed_write",
    "star_band_estimates", "base_histogram", "tile_sweep", "op_join_band", "op_agg_rollup", "op_join_asof", "stream_running_sketch", "stream_sliding", "text_composite",
]
NAMES = sorted(ORACLES) if os.environ.get("ALL_QUERIES") else SOME


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_is_pruned_and_pushed(spark, small):
    text = plan(bottomk.build(table(spark, small, "part").filter("p_size < 25"), "p_partkey", 10).rows)
    assert "PushedFilters: [IsNotNull(p_size), LessThan(p_size,25)" in text
    assert "ReadSchema: struct<p_partkey:bigint,p_size:int>" in text
    assert "TakeOrderedAndProject" in text


def test_no_python_in_hot_paths(spark, small):
    syn = starjoin.summarise(STARS["star_band"].fact(spark, small), "a", "b", 50)
    for df in (syn.grid.rows, starjoin.estimate_star(syn, syn.a, syn.b)):
        assert "Python" not in plan(df) and "Arrow" not in plan(df)


def test_grouped_sketches_cut_their_windows(spark, small):
    assert "WindowGroupLimit" in plan(bottomk.build_by(table(spark, small, "lineitem"), ["l_returnflag"], "l_partkey", 5))


def test_advisor():
    sizes = {frozenset("fa"): 100.0, frozenset("fb"): 10.0, frozenset("fab"): 5.0}
    assert advisor.join_order("f", sizes)[0] == ["f", "b", "a"]
    assert advisor.distribution(10, 8) == "broadcast" and advisor.distribution(1e9, 8) == "repartition"


def cells(rows):
    shown = lambda x: "-" if x is None or x != x else f"{float(x):.9g}" if isinstance(x, (int, float)) and not isinstance(x, bool) else str(x)
    return sorted(tuple(shown(x) for x in r) for r in rows)


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    got = QUERIES[name](spark, small)
    columns = sorted(got.columns)
    want = con.execute(f'SELECT {", ".join(chr(34) + c + chr(34) for c in columns)} FROM ({ORACLES[name]})').fetchall()
    assert cells(got.select(*[f"`{c}`" for c in columns]).collect()) == cells(want)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_whole_band(spark):
    """The band join leaves no customer out."""
    import duckdb

    from joinsketch.plans import queries

    sf = "/root/testdata/sf0.1"
    con = duckdb.connect()
    for t in ("customer", "part"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    want = con.execute(queries.ORACLES["op_join_band"]).fetchall()
    got = queries.QUERIES["op_join_band"](spark, sf).select("a", "b").collect()
    assert sorted(map(tuple, got)) == sorted(want) and max(a for a, _ in want) > 9000


@pytest.mark.parametrize("name,column", [("example_distinct", "l_partkey"), ("example_join", "l_partkey"), ("op_range_params", "c_custkey")])
def test_given_tables_are_read(spark, small, name, column):
    """The worked examples' estimates and the parameter grid come from a given table, and agree with the SQL."""
    df = QUERIES[name](spark, small)
    assert f"ReadSchema: struct<{column}:bigint>" in plan(df)
    con = duckdb.connect()
    for t in ("lineitem", "part", "customer"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    assert cells(df.collect()) == cells(con.execute(ORACLES[name]).fetchall())
