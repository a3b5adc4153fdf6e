"""Hashes, sketches, their operations and estimates, two-way joins, and the first experiment."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from joinsketch.functions import estimators as E
from joinsketch.functions import metrics
from joinsketch.functions.hashing import BITS, UNIT, hash_col, unit
from joinsketch.operators import baselines, bottomk, pairgrid, setops, starjoin, translate
from joinsketch.operators.bottomk import Sketch
from joinsketch.sources.tables import table

from . import oracle as O
from .registry import query


def r6(df):
    """Doubles to 6 places."""
    return df.select(*[F.round(c, 6).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


# --- hashes -----------------------------------------------------------------------------------------------------
query("hash_int", f"SELECT p_partkey, {O.hashed('p_partkey')} AS h FROM part")(lambda s, d: table(s, d, "part").select("p_partkey", hash_col("p_partkey").alias("h")))
query("hash_string", f"SELECT c_name, {O.hashed('c_name')} AS h FROM customer")(lambda s, d: table(s, d, "customer").select("c_name", hash_col("c_name").alias("h")))
query("hash_salted", f"SELECT c_custkey, {O.hashed('c_custkey', 'a|')} AS ha, {O.hashed('c_custkey', 'b|')} AS hb FROM customer")(
    lambda s, d: table(s, d, "customer").select("c_custkey", hash_col("c_custkey", salt="a|").alias("ha"), hash_col("c_custkey", salt="b|").alias("hb"))
)
query("hash_composite", f"SELECT doc_id, {O.hashed(O.composite('lang', 'source'))} AS h FROM documents")(lambda s, d: table(s, d, "documents").select("doc_id", hash_col("lang", "source").alias("h")))


@query("hash_fast")
def hash_fast(s, d):
    return table(s, d, "customer").select("c_custkey", hash_col("c_custkey", family="xx64").alias("h"))


# --- building ---------------------------------------------------------------------------------------------------
SK = {k: O.sketch("lineitem", "l_partkey", k) for k in (25, 100, 400)}
query("bottomk_plain", f"SELECT h FROM {SK[100]}")(lambda s, d: bottomk.build_plain(table(s, d, "lineitem"), "l_partkey", 100))
query("sketch_build", f"SELECT * FROM {SK[100]}")(lambda s, d: bottomk.build(table(s, d, "lineitem"), "l_partkey", 100).rows)
query("sketch_threshold", f"SELECT * FROM {SK[100]}")(lambda s, d: bottomk.build(table(s, d, "lineitem"), "l_partkey", 100, strategy="threshold").rows)
query("sketch_fold", f"SELECT * FROM {SK[100]}")(lambda s, d: bottomk.build(table(s, d, "lineitem"), "l_partkey", 100, strategy="fold").rows)
query("sketch_filtered_dim", f"SELECT * FROM {O.sketch('part', 'p_partkey', 100, where='p_size < 25')}")(lambda s, d: bottomk.build(table(s, d, "part").filter("p_size < 25"), "p_partkey", 100).rows)
query("sketch_ratio", f"SELECT h, mult FROM (SELECT *, row_number() OVER (ORDER BY h) AS r FROM {O.sketch('orders', 'o_custkey', 10**9)}) WHERE r <= round(0.1 * (SELECT count(DISTINCT o_custkey) FROM orders))")(
    lambda s, d: bottomk.build_ratio(table(s, d, "orders"), "o_custkey", 0.1).rows
)
query("sketch_packed", f"SELECT h, mult, 100 AS k FROM {SK[100]}")(
    lambda s, d: bottomk.pack(bottomk.build(table(s, d, "lineitem"), "l_partkey", 100)).select("sketch.k", F.inline("sketch.entries")).select("h", "mult", "k")
)


def _grouped(name, source, by, key, k=50, by_sql=None, df=None):
    inner = f"SELECT {by_sql or by} AS {by}, {O.hashed(key)} AS h, count(*)::BIGINT AS mult FROM {source} WHERE {key} IS NOT NULL GROUP BY 1, 2"
    sql = f"SELECT {by}, h, mult FROM ({inner}) QUALIFY row_number() OVER (PARTITION BY {by} ORDER BY h) <= {k}"
    query(name, sql)(lambda s, d: bottomk.build_by(df(s, d) if df else table(s, d, source), [by], key, k))


_grouped("sketch_by_flag", "lineitem", "l_returnflag", "l_partkey")
_grouped("sketch_by_priority", "orders", "o_orderpriority", "o_custkey")
_grouped("sketch_by_lang", "documents", "lang", "doc_id")
_grouped("sketch_by_month", "orders", "month", "o_custkey", by_sql="strftime(o_orderdate, '%Y-%m')", df=lambda s, d: table(s, d, "orders").withColumn("month", F.date_format("o_orderdate", "yyyy-MM")))


# --- set operations ---------------------------------------------------------------------------------------------
def flag(s, d, f, k=100):
    return bottomk.build(table(s, d, "lineitem").filter(F.col("l_returnflag") == f), "l_partkey", k)


_flag = lambda f, k=100: O.sketch("lineitem", "l_partkey", k, where=f"l_returnflag = '{f}'")
for _rule in ("union", "intersect", "difference"):
    query(f"sketch_{_rule}", f"SELECT * FROM {O.combine(_flag('A'), _flag('N'), 100, _rule)}")(lambda s, d, r=_rule: setops.combine(flag(s, d, "A"), flag(s, d, "N"), r).rows)
query("sketch_intersect3", f"SELECT * FROM {O.combine(O.combine(_flag('A'), _flag('N'), 100, 'intersect'), _flag('R'), 100, 'intersect')}")(lambda s, d: setops.intersect_all([flag(s, d, f) for f in "ANR"]).rows)
query("sketch_expression", f"SELECT * FROM {O.combine(O.combine(_flag('A'), _flag('N'), 100, 'union'), _flag('R'), 100, 'difference')}")(
    lambda s, d: setops.expr(("difference", ("union", flag(s, d, "A"), flag(s, d, "N")), flag(s, d, "R"))).rows
)
query("sketch_mixed_k", f"SELECT * FROM {O.combine(_flag('A'), _flag('N', 40), 40, 'union')}")(lambda s, d: setops.union(flag(s, d, "A"), flag(s, d, "N", 40)).rows)
query("sketch_complete_union", f"SELECT * FROM {O.combine(O.sketch('customer', 'c_nationkey', 100), O.sketch('supplier', 's_nationkey', 100), 100, 'union')}")(
    lambda s, d: setops.union(bottomk.build(table(s, d, "customer"), "c_nationkey", 100), bottomk.build(table(s, d, "supplier"), "s_nationkey", 100)).rows
)
_prod = O.combine(SK[100], O.sketch("part", "p_partkey", 100), 100, "product")
query("sketch_product", f"SELECT * FROM {_prod}")(lambda s, d: setops.product(bottomk.build(table(s, d, "lineitem"), "l_partkey", 100), bottomk.build(table(s, d, "part"), "p_partkey", 100)).rows)
_nations = [("nation", "n_nationkey"), ("supplier", "s_nationkey"), ("customer", "c_nationkey")]
query("sketch_product_chain", "SELECT * FROM " + O.combine(O.combine(*[O.sketch(t, c, 20) for t, c in _nations[:2]], 20, "product"), O.sketch(*_nations[2], 20), 20, "product"))(
    lambda s, d: setops.product_all([bottomk.build(table(s, d, t), c, 20) for t, c in _nations]).rows
)


@query("sketch_product_packed", f"SELECT * FROM {_prod}")
def sketch_product_packed(s, d):
    packed = [bottomk.pack(bottomk.build(table(s, d, t), c, 100)) for t, c in (("lineitem", "l_partkey"), ("part", "p_partkey"))]
    both = packed[0].select(F.col("sketch.entries").alias("a")).crossJoin(packed[1].select(F.col("sketch.entries").alias("b")))
    return both.select(F.inline(setops.combine_packed(F.col("a"), F.col("b"), 100, "product")))


_U = O.combine(_flag("A"), _flag("N"), 100, "intersect")


@query("setop_distinct_vs_exact", f"""SELECT 'intersect' AS op, round({O.scale_up('p')}, 6) AS distinct_estimate, (SELECT count(*) FROM (SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A' INTERSECT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'N')) AS truth FROM {O.stats(_U)}
UNION ALL SELECT 'union', round({O.scale_up('p')}, 6), (SELECT count(DISTINCT l_partkey) FROM lineitem WHERE l_returnflag IN ('A', 'N')) FROM {O.stats(O.combine(_flag('A'), _flag('N'), 100, 'union'))}""")  # fmt: skip
def setop_distinct_vs_exact(s, d):
    keys = lambda f: table(s, d, "lineitem").filter(F.col("l_returnflag") == f).select("l_partkey")
    truth = {"intersect": keys("A").intersect(keys("N")), "union": keys("A").union(keys("N")).distinct()}
    rows = [
        r6(E.distinct(setops.combine(flag(s, d, "A"), flag(s, d, "N"), op))).crossJoin(t.agg(F.count(F.lit(1)).alias("truth"))).select(F.lit(op).alias("op"), "distinct_estimate", "truth")
        for op, t in truth.items()
    ]
    return rows[0].unionByName(rows[1])


# --- estimates --------------------------------------------------------------------------------------------------
def part_sketch(s, d, k=100):
    return bottomk.build(table(s, d, "lineitem"), "l_partkey", k)


query("est_distinct", O.estimate(SK[100], "p", "distinct_estimate"))(lambda s, d: r6(E.distinct(part_sketch(s, d))))
query("est_cardinality", O.estimate(SK[100], "m", "cardinality_estimate"))(lambda s, d: r6(E.cardinality(part_sketch(s, d))))
query("est_tracked_ratio", f"SELECT round(p / ({O.scale_up('p')}), 6) AS tracked_ratio FROM {O.stats(SK[100])}")(lambda s, d: r6(E.tracked_ratio(part_sketch(s, d))))
query("distinct_plain", f"SELECT round(100 / max((h + 1) / {O.UNIT}), 6) AS distinct_estimate FROM {SK[100]}")(lambda s, d: r6(E.distinct_plain(bottomk.build_plain(table(s, d, "lineitem"), "l_partkey", 100), 100)))
query("distinct_plain_small", "SELECT count(DISTINCT s_suppkey)::DOUBLE AS distinct_estimate FROM supplier")(lambda s, d: E.distinct_small(table(s, d, "supplier"), "s_suppkey", 4000))
query("est_exact_rule", "SELECT count(DISTINCT l_returnflag)::DOUBLE AS distinct_estimate, count(*)::DOUBLE AS cardinality_estimate FROM lineitem")(
    lambda s, d: E.distinct(bottomk.build(table(s, d, "lineitem"), "l_returnflag", 100), "exact").crossJoin(E.cardinality(bottomk.build(table(s, d, "lineitem"), "l_returnflag", 100), "exact"))
)
COLUMNS = [("lineitem", "l_partkey"), ("lineitem", "l_orderkey"), ("orders", "o_custkey"), ("customer", "c_name"), ("events", "user_id"), ("documents", "text"), ("part", "p_brand")]


@query("est_all_columns", " UNION ALL ".join(f"SELECT '{t}.{c}' AS key, round({O.scale_up('p')}, 6) AS distinct_estimate, (SELECT count(DISTINCT {c}) FROM {t}) AS truth FROM {O.stats(O.sketch(t, c, 200))}" for t, c in COLUMNS))
def est_all_columns(s, d):
    out = None
    for t, c in COLUMNS:
        df = table(s, d, t)
        row = r6(E.distinct(bottomk.build(df, c, 200))).crossJoin(df.agg(F.countDistinct(c).alias("truth"))).select(F.lit(f"{t}.{c}").alias("key"), "distinct_estimate", "truth")
        out = row if out is None else out.unionByName(row)
    return out


def literal(s, rows):
    """A sketch of given places in the unit interval and counts."""
    return Sketch(s.createDataFrame([(round(u * UNIT) - 1, c) for u, c in rows], "h bigint, mult bigint"), len(rows))


# The two worked examples: places and counts are fixed values, as are the results 150 and 6000 (tests/test_sketches.py).
EXAMPLE_1 = [(0.0002, 30), (0.003, 50), (0.008, 0), (0.015, 40)]
EXAMPLE_R, EXAMPLE_T = [(0.0002, 3), (0.003, 5), (0.015, 4), (0.05, 8)], [(0.0002, 10), (0.003, 10), (0.008, 10), (0.015, 10)]


def example_sides(s, d):
    """Two sketches of four hashes, as in the examples; a part that the filter drops leaves a hash with count zero."""
    return bottomk.build(table(s, d, "lineitem"), "l_partkey", 4), bottomk.build(table(s, d, "part").filter("p_size < 25"), "p_partkey", 4)


_EX = O.combine(O.sketch("lineitem", "l_partkey", 4), O.sketch("part", "p_partkey", 4, where="p_size < 25"), 4, "product")
query("example_distinct", O.estimate(_EX, "p", "distinct_estimate"))(lambda s, d: r6(E.distinct(setops.product(*example_sides(s, d)))))
query("example_join", O.estimate(_EX, "m", "cardinality_estimate"))(lambda s, d: r6(E.join_size(*example_sides(s, d))))

# --- two-way joins ----------------------------------------------------------------------------------------------
PAIRS = {
    "join2_part": ("lineitem", "l_partkey", "part", "p_partkey", 100),
    "join2_supplier": ("lineitem", "l_suppkey", "supplier", "s_suppkey", 50),
    "join2_orders": ("lineitem", "l_orderkey", "orders", "o_orderkey", 400),
    "join2_customer": ("orders", "o_custkey", "customer", "c_custkey", 200),
    "join2_labels": ("labels", "doc_id", "documents", "doc_id", 100),
    "join2_nation_mn": ("supplier", "s_nationkey", "customer", "c_nationkey", 20),
}


def two_way(s, d, lt, lk, rt, rk, k, where=None):
    left, right = table(s, d, lt), table(s, d, rt)
    left = left.filter(where) if where else left
    guess = E.join_size(bottomk.build(left, lk, k), bottomk.build(right, rk, k)).withColumnRenamed("cardinality_estimate", "size_estimate")
    row = guess.crossJoin(baselines.exact_two_way(left, lk, right, rk))
    return r6(row.select("size_estimate", "true_size", metrics.q_error(F.col("size_estimate"), F.col("true_size")).alias("q_error")))


def two_way_sql(lt, lk, rt, rk, k, where="TRUE"):
    e = O.scale_up("m")
    truth = f"(SELECT sum(x * y)::BIGINT FROM (SELECT {lk} AS k, count(*) AS x FROM {lt} WHERE {where} GROUP BY 1) JOIN (SELECT {rk} AS k, count(*) AS y FROM {rt} GROUP BY 1) USING (k))"
    return f"SELECT round(e, 6) AS size_estimate, t AS true_size, round(greatest(e / t, t / e), 6) AS q_error FROM (SELECT {e} AS e, {truth} AS t FROM {O.stats(O.combine(O.sketch(lt, lk, k, where=where), O.sketch(rt, rk, k), k, 'product'))})"


for _n, _p in PAIRS.items():
    query(_n, two_way_sql(*_p))(lambda s, d, p=_p: two_way(s, d, *p))
query("join2_filtered", two_way_sql("lineitem", "l_partkey", "part", "p_partkey", 100, "l_returnflag = 'R'"))(lambda s, d: two_way(s, d, "lineitem", "l_partkey", "part", "p_partkey", 100, "l_returnflag = 'R'"))


# --- the first experiment: a one-to-one relation ------------------------------------------------------------------
#: Ranges of hashes whose ranks are counted apart.
RANGES = 4096


def one_to_one(df, a, b, x, ys, salt_a, salt_b, rows):
    """Per y: translated cardinalities of both sides, scaled and not, and grid inserts; one pass over the relation.

    Sketches of all ratios are prefixes of one order of hashes, so the relation's pairs with their ranks serve all.
    """
    pairs = df.select(hash_col(a, salt=salt_a).alias("ha"), hash_col(b, salt=salt_b).alias("hb"))
    ka = max(1, round(x * rows))
    la = pairs.select("ha").distinct().orderBy("ha").limit(ka).agg(F.max("ha").alias("la"))
    cuts = df.sparkSession.createDataFrame([(y, max(1, round(y * rows))) for y in ys], "y double, kb int")
    # ranks by ranges of hashes: only the counts of the ranges, RANGES rows at most, are ordered in one task
    ranges = pairs.select("hb").distinct().withColumn("range", F.floor(unit("hb") * RANGES))
    before = ranges.groupBy("range").agg(F.count(F.lit(1)).alias("n")).select("range", (F.sum("n").over(Window.orderBy("range")) - F.col("n")).alias("before"))
    within = F.row_number().over(Window.partitionBy("range").orderBy("hb"))
    ranked = ranges.join(F.broadcast(before), "range").select("hb", (F.col("before") + within).alias("r"))
    lb = cuts.join(ranked, F.col("r") == F.col("kb")).select("y", F.col("hb").alias("lb"))
    kept = pairs.crossJoin(F.broadcast(la)).filter("ha <= la").join(F.broadcast(lb), F.col("hb") <= F.col("lb")).select("y", "ha", "hb").distinct()
    got = kept.groupBy("y").agg(F.count(F.lit(1)).alias("inserts"), F.countDistinct("ha").alias("na"), F.max(unit("ha")).alias("ta"), F.countDistinct("hb").alias("nb"), F.max(unit("hb")).alias("tb"))
    side = lambda s: E.scale_up(F.col("inserts"), F.col(f"n{s}"), F.col(f"t{s}"))
    return r6(got.select("y", side("a").alias("c_a"), (side("a") / F.col("y")).alias("c_a_scaled"), side("b").alias("c_b"), (side("b") / F.lit(x)).alias("c_b_scaled"), "inserts", (F.lit(float(x * rows)) * F.col("y")).alias("expected_inserts")))


def one_to_one_sql(source, a, b, x, ys, salt_a, salt_b, rows):
    side = lambda s: f"inserts::DOUBLE / n{s} * (n{s} - 1) / t{s}"
    values = ", ".join(f"({y}::DOUBLE)" for y in ys)
    return f"""WITH p AS MATERIALIZED (SELECT {O.hashed(a, salt_a)} AS ha, {O.hashed(b, salt_b)} AS hb FROM {source}), n AS (SELECT {rows} AS rows),
la AS (SELECT max(ha) AS la FROM (SELECT DISTINCT ha FROM p ORDER BY ha LIMIT (SELECT round({x} * rows)::INT FROM n))),
rb AS (SELECT hb, row_number() OVER (ORDER BY hb) AS r FROM (SELECT DISTINCT hb FROM p)), ys(y) AS (VALUES {values}),
kept AS (SELECT DISTINCT y, ha, p.hb FROM p, la, n, ys JOIN rb ON r = round(y * rows)::INT WHERE ha <= la AND p.hb <= rb.hb),
g AS (SELECT y, count(*) AS inserts, count(DISTINCT ha) AS na, max((ha + 1) / {O.UNIT}) AS ta, count(DISTINCT hb) AS nb, max((hb + 1) / {O.UNIT}) AS tb FROM kept GROUP BY 1)
SELECT y, round({side('a')}, 6) AS c_a, round({side('a')} / y, 6) AS c_a_scaled, round({side('b')}, 6) AS c_b, round({side('b')} / {x}, 6) AS c_b_scaled, inserts, round({x} * rows * y, 6) AS expected_inserts FROM g, n"""


YS = [1.0, 0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2, 0.1]


def bijection(s, d):
    return table(s, d, "customer")


def thousand(s, d):
    return table(s, d, "orders").filter("o_orderkey < 1000").select(F.col("o_orderkey").alias("a"), (F.col("o_orderkey") * 7 + 13).alias("b"))


_THOUSAND = "(SELECT o_orderkey AS a, o_orderkey * 7 + 13 AS b FROM orders WHERE o_orderkey < 1000)"
query("ex1_bijection", one_to_one_sql("customer", "c_custkey", "c_name", 0.3, YS, "a|", "b|", "(SELECT count(*) FROM customer)"))(
    lambda s, d: one_to_one(bijection(s, d), "c_custkey", "c_name", 0.3, YS, "a|", "b|", bijection(s, d).count())
)
query("ex1_thousand", one_to_one_sql(_THOUSAND, "a", "b", 0.3, YS, "a|", "b|", "1000"))(lambda s, d: one_to_one(thousand(s, d), "a", "b", 0.3, YS, "a|", "b|", 1000))
query("ex1_identity_shared_hash", one_to_one_sql(_THOUSAND, "a", "a", 0.3, YS, "", "", "1000"))(lambda s, d: one_to_one(thousand(s, d), "a", "a", 0.3, YS, "", "", 1000))
query("ex1_identity_salted", one_to_one_sql(_THOUSAND, "a", "a", 0.3, YS, "a|", "b|", "1000"))(lambda s, d: one_to_one(thousand(s, d), "a", "a", 0.3, YS, "a|", "b|", 1000))


def lemma(s, d, y, tiles=None):
    df = thousand(s, d)
    sa, sb = bottomk.build(df, "a", 300, salt="a|"), bottomk.build(df, "b", round(1000 * y), salt="b|")
    la, lb = pairgrid.limits(sa, sb)
    grid = pairgrid.build_tiled(df, "a", "b", la, lb, tiles, tiles, "a|", "b|") if tiles else pairgrid.build_lossless(df, "a", "b", la, lb, "a|", "b|")
    return sa, sb, translate.translate(grid, sa, sb)


TILES = 1000
_tile = lambda h, limit: O.tile(h, limit, TILES)


@query("ex1_tiled_grid", f"""WITH th AS MATERIALIZED (SELECT {O.hashed('a', 'a|')} AS ha, {O.hashed('b', 'b|')} AS hb FROM {_THOUSAND}), ys(y) AS (VALUES {', '.join(f'({y}::DOUBLE)' for y in YS)}),
sa AS MATERIALIZED (SELECT DISTINCT ha FROM th ORDER BY ha LIMIT 300), rb AS MATERIALIZED (SELECT hb, row_number() OVER (ORDER BY hb) AS r FROM (SELECT DISTINCT hb FROM th)),
sb AS MATERIALIZED (SELECT y, hb FROM ys JOIN rb ON r <= round(1000 * y)::INT), lim AS MATERIALIZED (SELECT y, (SELECT max(ha) FROM sa) AS la, max(hb) AS lb FROM sb GROUP BY 1),
grid AS MATERIALIZED (SELECT DISTINCT y, la, lb, ha, hb FROM th, lim WHERE ha <= la AND hb <= lb),
tiles AS MATERIALIZED (SELECT y, {_tile('ha', 'la')} AS tr, {_tile('hb', 'lb')} AS tc, bit_or({O.mask('ha', 32)}) AS ma, bit_or({O.mask('hb', 32)}) AS mb FROM grid GROUP BY 1, 2, 3),
side_a AS (SELECT y, ha, {_tile('ha', 'la')} AS tr FROM sa, lim), side_b AS (SELECT y, hb, {_tile('hb', 'lb')} AS tc FROM sb JOIN lim USING (y)),
p AS (SELECT y, ha, hb FROM tiles JOIN side_a USING (y, tr) JOIN side_b USING (y, tc) WHERE ma & {O.mask('ha', 32)} <> 0 AND mb & {O.mask('hb', 32)} <> 0),
g AS (SELECT y, count(*) AS m, count(DISTINCT ha) AS na, max((ha + 1) / {O.UNIT}) AS ta, count(DISTINCT hb) AS nb, max((hb + 1) / {O.UNIT}) AS tb FROM p GROUP BY 1),
c AS (SELECT y, m::DOUBLE / na * (na - 1) / ta AS c_a, m::DOUBLE / nb * (nb - 1) / tb AS c_b, m AS passed FROM g)
SELECT y, round(c_a, 6) AS c_a, round(c_a / y, 6) AS c_a_scaled, round(c_b, 6) AS c_b, round(c_b / 0.3, 6) AS c_b_scaled, inserts, used_tiles, passed
FROM c JOIN (SELECT y, count(*) AS inserts FROM grid GROUP BY 1) USING (y) JOIN (SELECT y, count(*) AS used_tiles FROM tiles GROUP BY 1) USING (y)""")  # fmt: skip
def ex1_tiled_grid(s, d):
    """The first experiment by the engine itself: sketches, a grid of as many tiles a side as keys, translation."""
    rows = [tiled_row(s, d, y) for y in YS]
    found = rows[0]
    for more in rows[1:]:
        found = found.unionByName(more)
    return r6(found)


def tiled_row(s, d, y):
    sa, sb, out = lemma(s, d, y, TILES)
    la, lb = out.grid.limit_a, out.grid.limit_b
    pairs = pairgrid.clip(pairgrid.hash_pairs(thousand(s, d), "a", "b", "a|", "b|"), la, lb).distinct()
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    sides = starjoin.unscaled(out.a).withColumnRenamed("size_estimate", "c_a").crossJoin(starjoin.unscaled(out.b).withColumnRenamed("size_estimate", "c_b"))
    row = sides.crossJoin(count(pairs, "inserts")).crossJoin(count(out.grid.rows, "used_tiles")).crossJoin(count(out.pairs, "passed"))
    return row.select(F.lit(y).alias("y"), "c_a", (F.col("c_a") / y).alias("c_a_scaled"), "c_b", (F.col("c_b") / 0.3).alias("c_b_scaled"), "inserts", "used_tiles", "passed")


_TH = lambda y: f"""th AS MATERIALIZED (SELECT {O.hashed('a', 'a|')} AS ha, {O.hashed('b', 'b|')} AS hb FROM {_THOUSAND}),
k AS MATERIALIZED (SELECT ha, hb FROM th WHERE ha <= (SELECT max(ha) FROM (SELECT ha FROM th ORDER BY ha LIMIT 300)) AND hb <= (SELECT max(hb) FROM (SELECT hb FROM th ORDER BY hb LIMIT {round(1000 * y)})))"""  # noqa: E731
query("lemma_full_side", f"WITH {_TH(1.0)} SELECT ha AS h, count(*)::BIGINT AS mult FROM k GROUP BY 1")(lambda s, d: lemma(s, d, 1.0)[2].a.rows)
_c = lambda side: f"(SELECT count(*)::DOUBLE / count(DISTINCT h{side}) * (count(DISTINCT h{side}) - 1) / max((h{side} + 1) / {O.UNIT}) FROM k)"
query("lemma_partial_side", f"WITH {_TH(0.4)} SELECT round({_c('a')} / 0.4, 6) AS size_estimate")(lambda s, d: r6(starjoin.scaled_size(lemma(s, d, 0.4)[2].a, 0.4)))
query("lemma_symmetric", f"WITH {_TH(0.4)} SELECT round({_c('b')} / 0.3, 6) AS size_estimate")(lambda s, d: r6(starjoin.scaled_size(lemma(s, d, 0.4)[2].b, 0.3)))
query("lemma_unscaled", f"WITH {_TH(0.4)} SELECT round({_c('a')}, 6) AS c_a, round({_c('b')}, 6) AS c_b")(
    lambda s, d: (lambda t: r6(starjoin.unscaled(t.a).withColumnRenamed("size_estimate", "c_a").crossJoin(starjoin.unscaled(t.b).withColumnRenamed("size_estimate", "c_b"))))(lemma(s, d, 0.4)[2])
)
query("ext_lemma_mean", f"WITH {_TH(0.4)} SELECT round(({_c('a')} / 0.4 + {_c('b')} / 0.3) / 2, 6) AS mean_estimate, round(sqrt({_c('a')} / 0.4 * ({_c('b')} / 0.3)), 6) AS geometric_estimate")(
    lambda s, d: (
        lambda t: r6(starjoin.scaled_size(t.a, 0.4).withColumnRenamed("size_estimate", "x").crossJoin(starjoin.scaled_size(t.b, 0.3).withColumnRenamed("size_estimate", "z")).select(((F.col("x") + F.col("z")) / 2).alias("mean_estimate"), F.sqrt(F.col("x") * F.col("z")).alias("geometric_estimate")))
    )(lemma(s, d, 0.4)[2])
)
query("ext_scale_anchored", f"WITH {_TH(0.4)}, t AS (SELECT max((ha + 1) / {O.UNIT}) AS top FROM (SELECT ha FROM th ORDER BY ha LIMIT 300)) SELECT round((SELECT count(*) FROM k)::DOUBLE / 300 * 299 / top / 0.4, 6) AS size_estimate FROM t")(
    lambda s, d: (lambda x: r6(starjoin.anchored_size(x[2].a, x[0], 0.4)))(lemma(s, d, 0.4))
)


# --- unbiasedness: one job over many salts ------------------------------------------------------------------------
RUNS, RUN_K = 200, 60


@query("bias_mc", f"""WITH r AS (SELECT i FROM range(0, {RUNS}) t(i)), h AS (SELECT i, CAST('0x' || substr(md5(i || '#' || o_custkey), 1, 13) AS BIGINT) AS h, count(*) AS mult FROM orders, r GROUP BY 1, 2),
s AS (SELECT * FROM h QUALIFY row_number() OVER (PARTITION BY i ORDER BY h) <= {RUN_K}),
e AS (SELECT i, sum(mult)::DOUBLE / count(*) * (count(*) - 1) / max((h + 1) / {O.UNIT}) AS e FROM s GROUP BY 1)
SELECT count(*) AS runs, round(avg(e), 4) AS mean_estimate, round(avg(e) - (SELECT count(*) FROM orders), 4) AS bias, round(stddev_samp(e) / sqrt(count(*)), 4) AS standard_error FROM e""")  # fmt: skip
def bias_mc(s, d):
    """Cardinality estimates of orders by customer under many salts; keys are counted before the salts multiply them."""
    orders = table(s, d, "orders")
    keys = orders.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("mult"))
    runs = keys.select("mult", "o_custkey", F.explode(F.sequence(F.lit(0), F.lit(RUNS - 1))).alias("i"))
    h = F.conv(F.substring(F.md5(F.concat(F.col("i").cast("string"), F.lit("#"), F.col("o_custkey").cast("string"))), 1, BITS // 4), 16, 10).cast("bigint")
    ranked = runs.select("i", h.alias("h"), "mult").withColumn("r", F.row_number().over(Window.partitionBy("i").orderBy("h"))).filter(F.col("r") <= RUN_K)
    each = ranked.groupBy("i").agg(E.scale_up(F.sum("mult"), F.count(F.lit(1)), F.max(unit("h"))).alias("estimate"))
    found = metrics.bias(each, "estimate", float(orders.count()))
    return found.select("runs", *[F.round(c, 4).alias(c) for c in ("mean_estimate", "bias", "standard_error")])


_key = lambda side: f"CAST('0x' || substr(md5(i || '{side}' || a), 1, 13) AS BIGINT)"


@query("bias_translation", f"""WITH h AS (SELECT i, {_key('a')} AS ha, {_key('b')} AS hb FROM {_THOUSAND}, range(0, {RUNS}) t(i)),
r AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY ha) AS ra, row_number() OVER (PARTITION BY i ORDER BY hb) AS rb FROM h),
e AS (SELECT i, count(*)::DOUBLE AS m, max((ha + 1) / {O.UNIT}) AS ta, max((hb + 1) / {O.UNIT}) AS tb FROM r WHERE ra <= 300 AND rb <= 400 GROUP BY 1),
c AS (SELECT 'a' AS side, (m - 1) / ta / 0.4 AS e FROM e UNION ALL SELECT 'b', (m - 1) / tb / 0.3 FROM e)
SELECT side, count(*) AS runs, round(avg(e), 4) AS mean_estimate, round(avg(e) - 1000, 4) AS bias, round(stddev_samp(e) / sqrt(count(*)), 4) AS standard_error FROM c GROUP BY 1""")  # fmt: skip
def bias_translation(s, d):
    """Scaled cardinalities of both sides of a one-to-one relation's lossless grid under many salts; the truth is 1000."""
    runs = thousand(s, d).select("a", F.explode(F.sequence(F.lit(0), F.lit(RUNS - 1))).alias("i"))
    h = lambda side: F.conv(F.substring(F.md5(F.concat(F.col("i").cast("string"), F.lit(side), F.col("a").cast("string"))), 1, BITS // 4), 16, 10).cast("bigint")
    place = lambda c: F.row_number().over(Window.partitionBy("i").orderBy(c))
    kept = runs.select("i", h("a").alias("ha"), h("b").alias("hb")).withColumn("ra", place("ha")).withColumn("rb", place("hb")).filter("ra <= 300 AND rb <= 400")
    each = kept.groupBy("i").agg(F.count(F.lit(1)).alias("m"), F.max(unit("ha")).alias("ta"), F.max(unit("hb")).alias("tb"))
    side = lambda c, top, ratio: each.select(F.lit(c).alias("side"), (E.scale_up(F.col("m"), F.col("m"), F.col(top)) / ratio).alias("estimate"))
    found = [metrics.bias(side(*x), "estimate", 1000.0).select(F.lit(x[0]).alias("side"), "runs", *[F.round(c, 4).alias(c) for c in ("mean_estimate", "bias", "standard_error")]) for x in (("a", "ta", 0.4), ("b", "tb", 0.3))]
    return found[0].unionByName(found[1])


# --- distinct counts by k -----------------------------------------------------------------------------------------
@query("k_sweep", " UNION ALL ".join(f"SELECT {k} AS k, round({O.scale_up('p')}, 6) AS distinct_estimate, round({O.scale_up('m')}, 6) AS cardinality_estimate FROM {O.stats(O.sketch('lineitem', 'l_partkey', k))}" for k in (25, 50, 100, 200, 400)))
def k_sweep(s, d):
    """All sizes are prefixes of the largest sketch: one scan."""
    rows = part_sketch(s, d, 400).rows.withColumn("r", F.row_number().over(Window.orderBy("h")))
    ks = s.range(1).select(F.explode(F.array(*map(F.lit, (25, 50, 100, 200, 400)))).alias("k"))
    some = ks.join(rows, F.col("r") <= F.col("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("mult") > 0).alias("p"), F.max(unit("h")).alias("top"), F.sum("mult").alias("m"))
    return r6(some.select("k", E.scale_up(F.col("p"), F.col("n"), F.col("top")).alias("distinct_estimate"), E.scale_up(F.col("m"), F.col("n"), F.col("top")).alias("cardinality_estimate")))


@query("plain_vs_counted", f"SELECT round(100 / top, 6) AS plain, round({O.scale_up('p')}, 6) AS counted, (SELECT count(DISTINCT l_partkey) FROM lineitem) AS truth FROM {O.stats(SK[100])}")
def plain_vs_counted(s, d):
    plain = E.distinct_plain(bottomk.build_plain(table(s, d, "lineitem"), "l_partkey", 100), 100).withColumnRenamed("distinct_estimate", "plain")
    counted = E.distinct(part_sketch(s, d)).withColumnRenamed("distinct_estimate", "counted")
    return r6(plain.crossJoin(counted).crossJoin(table(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("truth"))))
