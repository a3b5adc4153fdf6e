"""Grids, translation, sweeps over their parameters, space measures, baselines, and the advisor."""

from __future__ import annotations

from pyspark.sql import functions as F

from joinsketch.functions import estimators as E
from joinsketch.functions import metrics
from joinsketch.functions.hashing import hash_col
from joinsketch.operators import baselines as B
from joinsketch.operators import bottomk, pairgrid, setops, starjoin, translate
from joinsketch.sources.catalog import load_synopsis, save_synopsis
from joinsketch.sources.tables import scratch, table

from . import oracle as O
from .advisor import distribution, join_order
from .registry import query
from .sketch_queries import r6
from .workloads import STARS, customer_parts, lineitem_pairs

W = STARS["star_band"]


def fact(s, d):
    return W.fact(s, d)


def synopsis(s, d, k=100, tiles=None, **o):
    return starjoin.summarise(fact(s, d), "a", "b", k, tiles=tiles, **o)


def base(k=100, source=None):
    """CTEs f, s1, s2, lim, hp, grid of the correlated star."""
    return f"""f AS MATERIALIZED ({source or W.sql['fact']}), s1 AS MATERIALIZED (SELECT * FROM {O.sketch('f', 'a', k, 'a|')}), s2 AS MATERIALIZED (SELECT * FROM {O.sketch('f', 'b', k, 'b|')}),
lim AS MATERIALIZED (SELECT (SELECT max(h) FROM s1) AS la, (SELECT max(h) FROM s2) AS lb), hp AS (SELECT {O.hashed('a', 'a|')} AS ha, {O.hashed('b', 'b|')} AS hb FROM f),
grid AS MATERIALIZED (SELECT ha, hb, count(*) AS cnt FROM hp, lim WHERE ha <= la AND hb <= lb GROUP BY 1, 2)"""


def tiles_sql(n, bits=32, name="tiles", limit="lim"):
    return f"{name} AS MATERIALIZED (SELECT {O.tile('ha', 'la', n)} AS \"row\", {O.tile('hb', 'lb', n)} AS col, bit_or({O.mask('ha', bits)}) AS bloom_a, bit_or({O.mask('hb', bits)}) AS bloom_b FROM grid, {limit} GROUP BY 1, 2)"


query("grid_limits", f"WITH {base()} SELECT la, lb FROM lim")(lambda s, d: s.createDataFrame([pairgrid.limits(bottomk.build(fact(s, d), "a", 100, salt="a|"), bottomk.build(fact(s, d), "b", 100, salt="b|"))], "la bigint, lb bigint"))
query("grid_lossless", f"WITH {base()} SELECT ha, hb FROM grid")(lambda s, d: synopsis(s, d).grid.rows.select("ha", "hb"))
query("ext_grid_counts", f"WITH {base()} SELECT ha, hb, cnt FROM grid")(lambda s, d: synopsis(s, d).grid.rows)
query("grid_tiled", f"WITH {base()}, {tiles_sql(100)} SELECT * FROM tiles")(lambda s, d: synopsis(s, d, tiles=100).grid.rows)
query("grid_fine_tiles", f"WITH {base()}, {tiles_sql(1000)} SELECT * FROM tiles")(lambda s, d: synopsis(s, d, tiles=1000).grid.rows)
query("grid_nolimit", f"WITH {base()} SELECT count(*) AS pairs, (SELECT count(*) FROM grid) AS clipped_pairs FROM (SELECT DISTINCT ha, hb FROM hp)")(
    lambda s, d: synopsis(s, d, clip=False).grid.rows.agg(F.count(F.lit(1)).alias("pairs")).crossJoin(synopsis(s, d).grid.rows.agg(F.count(F.lit(1)).alias("clipped_pairs")))
)


@query("grid_merge", f"WITH {base()}, {tiles_sql(100)} SELECT * FROM tiles")
def grid_merge(s, d):
    """Tiles of two halves of the relation, merged."""
    f = fact(s, d)
    la, lb = pairgrid.limits(bottomk.build(f, "a", 100, salt="a|"), bottomk.build(f, "b", 100, salt="b|"))
    half = lambda i: pairgrid.build_tiled(f.filter(F.col("a") % 2 == i), "a", "b", la, lb, 100, 100, "a|", "b|")
    return pairgrid.merge(half(0), half(1)).rows


def sizes(s, d, name, grid, rows):
    return metrics.grid_size(grid, rows).select(F.lit(name).alias("grid"), "entries", "bytes", F.round("relative_size", 9).alias("relative_size"))


def space(w):
    def run(s, d):
        f = w.fact(s, d)
        rows = f.count()
        plain, tiled = starjoin.summarise(f, "a", "b", w.k), starjoin.summarise(f, "a", "b", w.k, tiles=w.tiles)
        return sizes(s, d, "lossless", plain.grid, rows).unionByName(sizes(s, d, "tiled", tiled.grid, rows))

    return run


def space_sql(w):
    one = lambda n, t: f"SELECT '{n}' AS grid, count(*) AS entries, count(*) * 8 AS bytes, round(count(*) * 8 / (8.0 * (SELECT count(*) FROM f)), 9) AS relative_size FROM {t}"
    return f"WITH {base(w.k, w.sql['fact'])}, {tiles_sql(w.tiles)} {one('lossless', 'grid')} UNION ALL {one('tiled', 'tiles')}"


for _n in ("ex2_paper_size", "star_band", "star_cust_part"):
    query(f"space_{_n}", space_sql(STARS[_n]))(space(STARS[_n]))


# --- translation: half of the parts meet the upper half of the suppliers -------------------------------------------
def products(s, d, k=100, rule="product"):
    d1 = table(s, d, "part").filter("p_size < 25")
    d2 = table(s, d, "supplier").filter("s_nationkey >= 5")
    syn = synopsis(s, d, k)
    mul = lambda f, df, key, salt: setops.combine(f, bottomk.build(df, key, k, salt=salt), rule)
    return syn, mul(syn.a, d1, "p_partkey", "a|"), mul(syn.b, d2, "s_suppkey", "b|")


def products_sql(k=100, rule="product", where1="p_size < 25", where2="s_nationkey >= 5"):
    p1 = O.combine("s1", O.sketch("part", "p_partkey", k, "a|", where1), k, rule)
    p2 = O.combine("s2", O.sketch("supplier", "s_suppkey", k, "b|", where2), k, rule)
    fits = lambda s, key, salt, table, where, col: f"(SELECT count(DISTINCT {col}) FROM f) <= {k} AND (SELECT count(*) FROM {O.sketch(table, key, k + 1, salt, where)}) <= {k} AND (SELECT count(*) FROM (SELECT h FROM {s} UNION SELECT h FROM {O.sketch(table, key, k, salt, where)})) <= {k}"
    flags = f"flags AS MATERIALIZED (SELECT {fits('s1', 'p_partkey', 'a|', 'part', where1, 'a')} AS wa, {fits('s2', 's_suppkey', 'b|', 'supplier', where2, 'b')} AS wb)"
    return f"{flags}, p1 AS MATERIALIZED (SELECT * FROM {p1}), p2 AS MATERIALIZED (SELECT * FROM {p2}), met AS MATERIALIZED (SELECT ha, hb, cnt, p1.mult AS da, p2.mult AS db FROM grid JOIN p1 ON p1.h = ha AND p1.mult > 0 JOIN p2 ON p2.h = hb AND p2.mult > 0)"


def both_sides(t):
    return t.a.rows.select(F.lit("a").alias("side"), "h", "mult").unionByName(t.b.rows.select(F.lit("b").alias("side"), "h", "mult"))


def both_sql(pairs, w="1"):
    return f"SELECT 'a' AS side, ha AS h, sum({w})::BIGINT AS mult FROM {pairs} GROUP BY 2 UNION ALL SELECT 'b', hb, sum({w})::BIGINT FROM {pairs} GROUP BY 2"


query("translate_lossless", f"WITH {base()}, {products_sql()} {both_sql('met')}")(lambda s, d: both_sides(translate.translate(*(lambda p: (p[0].grid, p[1], p[2]))(products(s, d)))))
query("translate_intersect_inputs", f"WITH {base()}, {products_sql(rule='intersect')} {both_sql('met')}")(lambda s, d: both_sides(translate.translate(*(lambda p: (p[0].grid, p[1], p[2]))(products(s, d, rule="intersect")))))
for _w, _e in (("counts", "cnt"), ("products", "cnt * da * db")):
    query(f"ext_translate_{_w}", f"WITH {base()}, {products_sql()} {both_sql('met', _e)}")(lambda s, d, w=_w: both_sides(translate.translate(*(lambda p: (p[0].grid, p[1], p[2]))(products(s, d)), w)))
query("translate_nested", f"WITH {base()}, {products_sql()} SELECT ha, hb FROM met")(lambda s, d: translate.translate_nested(*(lambda p: (p[0].grid, p[1], p[2]))(products(s, d))))


def tiled_grid(s, d, syn, n, bits=32):
    return pairgrid.build_tiled(fact(s, d), "a", "b", syn.grid.limit_a, syn.grid.limit_b, n, n, "a|", "b|", bits=bits)


def tiled_pairs_sql(n, bits=32, tiles="tiles"):
    return f"""(SELECT p1.h AS ha, p2.h AS hb FROM p1, p2, lim, {tiles} t WHERE p1.mult > 0 AND p2.mult > 0 AND p1.h <= la AND p2.h <= lb AND t."row" = {O.tile('p1.h', 'la', n)} AND t.col = {O.tile('p2.h', 'lb', n)}
  AND bloom_a & {O.mask('p1.h', bits)} <> 0 AND bloom_b & {O.mask('p2.h', bits)} <> 0)"""


@query("translate_tiled", f"WITH {base()}, {tiles_sql(100)}, {products_sql()}, tp AS MATERIALIZED (SELECT * FROM {tiled_pairs_sql(100)}) {both_sql('tp')}")
def translate_tiled(s, d):
    syn, p1, p2 = products(s, d)
    return both_sides(translate.translate(tiled_grid(s, d, syn, 100), p1, p2))


@query("translate_tiled_nested", f"WITH {base()}, {tiles_sql(100)}, {products_sql()} SELECT * FROM {tiled_pairs_sql(100)}")
def translate_tiled_nested(s, d):
    syn, p1, p2 = products(s, d)
    return translate.translate_nested(tiled_grid(s, d, syn, 100), p1, p2)


def sweep(name, values, n_of, bits_of):
    """False positives and tiles used for several tile counts or mask sizes."""
    ctes = ", ".join(tiles_sql(n_of(v), bits_of(v), f"t{v}") for v in values)
    rows = " UNION ALL ".join(f"SELECT {v} AS {name}, (SELECT count(*) FROM t{v}) AS used_tiles, (SELECT count(*) FROM {tiled_pairs_sql(n_of(v), bits_of(v), f't{v}')}) AS passed, (SELECT count(*) FROM met) AS true_pairs" for v in values)

    def run(s, d):
        syn, p1, p2 = products(s, d)
        true = translate.translate(syn.grid, p1, p2).pairs.agg(F.count(F.lit(1)).alias("true_pairs"))
        out = None
        for v in values:
            grid = tiled_grid(s, d, syn, n_of(v), bits_of(v))
            used = grid.rows.agg(F.count(F.lit(1)).alias("used_tiles"))
            passed = translate.translate(grid, p1, p2).pairs.agg(F.count(F.lit(1)).alias("passed"))
            row = used.crossJoin(passed).crossJoin(true).select(F.lit(v).alias(name), "used_tiles", "passed", "true_pairs")
            out = row if out is None else out.unionByName(row)
        return out

    query(f"{name}_sweep", f"WITH {base()}, {ctes}, {products_sql()} {rows}")(run)


sweep("tile", (10, 50, 100, 200, 400), lambda v: v, lambda v: 32)
sweep("bloom", (8, 16, 32, 62), lambda v: 100, lambda v: v)


@query("false_positives", f"WITH {base()}, {tiles_sql(100)}, {products_sql()} SELECT count(*) AS false_positives FROM (SELECT * FROM {tiled_pairs_sql(100)} EXCEPT SELECT ha, hb FROM met)")
def false_positives(s, d):
    syn, p1, p2 = products(s, d)
    return metrics.false_positives(translate.translate(tiled_grid(s, d, syn, 100), p1, p2).pairs, translate.translate(syn.grid, p1, p2).pairs)


# --- one star query ---------------------------------------------------------------------------------------------
def result_sql(pairs, w="1"):
    return f"""SELECT round(CASE WHEN na > 0 THEN w * ({O.inverse_ratio('a')}) * ({O.inverse_ratio('b')}) ELSE 0.0 END, 6) AS size_estimate, tracked_pairs, CASE WHEN tracked_pairs = 0 THEN 'empty' WHEN tracked_pairs < 30 THEN 'low_support' ELSE 'ok' END AS status
FROM (SELECT coalesce(sum({w}), 0)::BIGINT AS w, count(*) AS tracked_pairs, count(DISTINCT ha) AS na, max((ha + 1) / {O.UNIT}) AS ta, count(DISTINCT hb) AS nb, max((hb + 1) / {O.UNIT}) AS tb FROM {pairs}), flags"""


def dims(s, d, k=100, where1="p_size < 25", where2="s_nationkey >= 5"):
    return bottomk.measured(table(s, d, "part").filter(where1), "p_partkey", k, salt="a|"), bottomk.measured(table(s, d, "supplier").filter(where2), "s_suppkey", k, salt="b|")


query("star_lossless", f"WITH {base()}, {products_sql()} {result_sql('met')}")(lambda s, d: r6(starjoin.estimate_star(synopsis(s, d), *dims(s, d))))
query("ext_star_counts", f"WITH {base()}, {products_sql()} {result_sql('met', 'cnt')}")(lambda s, d: r6(starjoin.estimate_star(synopsis(s, d), *dims(s, d), "counts")))
query("star_tiled", f"WITH {base()}, {tiles_sql(100)}, {products_sql()}, tp AS MATERIALIZED (SELECT * FROM {tiled_pairs_sql(100)}) {result_sql('tp')}")(lambda s, d: r6(starjoin.estimate_star(synopsis(s, d, tiles=100), *dims(s, d))))
query("star_status", f"WITH {base(10)}, {products_sql(10)} {result_sql('met')}")(lambda s, d: r6(starjoin.estimate_star(synopsis(s, d, 10), *dims(s, d, 10))))
# Narrow sides whose keys are all tracked, a single key, and predicates of which no pair is tracked; the fact is the whole of lineitem.
_NARROW = {"star_complete_side": (400, "TRUE", "s_suppkey < 3"), "star_point_predicate": (400, "TRUE", "s_suppkey = 5"), "star_both_narrow": (400, "p_partkey < 200", "s_suppkey < 20")}
for _n, (_k, _w1, _w2) in _NARROW.items():
    query(_n, f"WITH {base(_k, STARS['star_part_supp'].sql['fact'])}, {products_sql(_k, where1=_w1, where2=_w2)} {result_sql('met')}")(
        lambda s, d, k=_k, w1=_w1, w2=_w2: r6(starjoin.estimate_star(starjoin.summarise(lineitem_pairs(s, d), "a", "b", k), *dims(s, d, k, w1, w2)))
    )


@query("star_from_saved", f"WITH {base()}, {products_sql()} {result_sql('met')}")
def star_from_saved(s, d):
    """Offline: the synopsis of the fact is computed and saved. Online: it is loaded, and the dimensions' sketches are made on the fly."""
    path = scratch(s)
    save_synopsis(synopsis(s, d), path)
    return r6(starjoin.estimate_star(load_synopsis(s, path), *dims(s, d)))


_FB = ("p_partkey = 7", "s_suppkey >= 5")


@query("star_fallback", f"""WITH {base()}, {products_sql(where1=_FB[0], where2=_FB[1])}, e AS ({result_sql('met')}),
z AS (SELECT (SELECT avg(({_FB[0]})::INT) FROM part) * (SELECT avg(({_FB[1]})::INT) FROM supplier) * (SELECT count(*) FROM f)::DOUBLE * (SELECT count(*) FROM part) * (SELECT count(*) FROM supplier)
 / greatest((SELECT count(DISTINCT a) FROM f), (SELECT count(DISTINCT p_partkey) FROM part)) / greatest((SELECT count(DISTINCT b) FROM f), (SELECT count(DISTINCT s_suppkey) FROM supplier)) AS other)
SELECT round(CASE WHEN tracked_pairs = 0 THEN other ELSE size_estimate END, 6) AS size_estimate, tracked_pairs, CASE WHEN tracked_pairs = 0 THEN 'fallback' ELSE status END AS status FROM e, z""")
def star_fallback(s, d):
    """Where no pair is tracked the independence estimate takes over, and says so."""
    part, supplier = table(s, d, "part"), table(s, d, "supplier")
    stats = B.catalogue(fact(s, d), "a", "b", part, "p_partkey", supplier, "s_suppkey")
    shares = B.predicate_share(part, F.expr(_FB[0])).withColumnRenamed("share", "x").crossJoin(B.predicate_share(supplier, F.expr(_FB[1])).withColumnRenamed("share", "z"))
    other = shares.select(B.independence(stats, F.col("x"), F.col("z")).alias("size_estimate"))
    return r6(starjoin.estimate_star(synopsis(s, d), *dims(s, d, 100, *_FB), fallback=other))


_EXACT = f"WITH f AS ({W.sql['fact']}) SELECT count(*) AS true_size FROM f JOIN part ON a = p_partkey JOIN supplier ON b = s_suppkey WHERE p_size < 25 AND s_nationkey >= 5"
_filtered = lambda s, d: (table(s, d, "part").filter("p_size < 25").select("p_partkey"), table(s, d, "supplier").filter("s_nationkey >= 5").select("s_suppkey"))
query("base_exact", _EXACT)(lambda s, d: (lambda x: B.exact_star(fact(s, d), "a", "b", x[0], "p_partkey", x[1], "s_suppkey"))(_filtered(s, d)))
query("base_bernoulli")(lambda s, d: (lambda x: B.bernoulli(fact(s, d), 0.1, 7, "a", "b", x[0], "p_partkey", x[1], "s_suppkey"))(_filtered(s, d)))

_MID = "SELECT o_custkey AS a, o_orderkey AS b FROM orders"
_CH = f"""x1 AS MATERIALIZED (SELECT * FROM {O.sketch('orders', 'o_custkey', 400, 'c|')}), x2 AS MATERIALIZED (SELECT * FROM {O.sketch('orders', 'o_orderkey', 4000, 'o|')}),
y1 AS MATERIALIZED (SELECT * FROM {O.sketch('lineitem', 'l_orderkey', 4000, 'o|')}), y2 AS MATERIALIZED (SELECT * FROM {O.sketch('lineitem', 'l_partkey', 400, 'p|')}),
g1 AS (SELECT {O.hashed('o_custkey', 'c|')} AS ha, {O.hashed('o_orderkey', 'o|')} AS hm, count(*) AS c1 FROM orders WHERE {O.hashed('o_custkey', 'c|')} <= (SELECT max(h) FROM x1) AND {O.hashed('o_orderkey', 'o|')} <= (SELECT max(h) FROM x2) GROUP BY 1, 2),
g2 AS (SELECT {O.hashed('l_orderkey', 'o|')} AS hm, {O.hashed('l_partkey', 'p|')} AS hz, count(*) AS c2 FROM lineitem WHERE {O.hashed('l_orderkey', 'o|')} <= (SELECT max(h) FROM y1) AND {O.hashed('l_partkey', 'p|')} <= (SELECT max(h) FROM y2) GROUP BY 1, 2),
m AS (SELECT coalesce(sum(c1 * c2), 0)::BIGINT AS w, count(DISTINCT ha) AS n0, max((ha + 1) / {O.UNIT}) AS t0, count(DISTINCT hm) AS n1, max((hm + 1) / {O.UNIT}) AS t1, count(DISTINCT hz) AS n2, max((hz + 1) / {O.UNIT}) AS t2 FROM g1 JOIN g2 USING (hm))"""


@query("ext_chain4", f"""WITH {_CH} SELECT round(CASE WHEN n0 > 0 THEN w * ({O.inverse_ratio('0')}) * ({O.inverse_ratio('1')}) * ({O.inverse_ratio('2')}) ELSE 0.0 END, 6) AS size_estimate, (SELECT count(*) FROM lineitem JOIN orders ON l_orderkey = o_orderkey) AS true_size
FROM m, (SELECT (SELECT count(DISTINCT o_custkey) FROM orders) <= 400 AS w0, (SELECT count(DISTINCT o_orderkey) FROM orders) <= 4000 AND (SELECT count(DISTINCT l_orderkey) FROM lineitem) <= 4000 AS w1, (SELECT count(DISTINCT l_partkey) FROM lineitem) <= 400 AS w2)""")
def ext_chain4(s, d):
    """part - lineitem - orders - customer: two grids that share the order key."""
    orders, lines = table(s, d, "orders").select("o_custkey", "o_orderkey"), table(s, d, "lineitem").select("l_orderkey", "l_partkey")

    def syn(df, a, b, ka, kb, salt_a, salt_b):
        sa, sb = bottomk.measured(df, a, ka, salt=salt_a), bottomk.measured(df, b, kb, salt=salt_b)
        return starjoin.FactSynopsis(sa, sb, pairgrid.build_lossless(df, a, b, *pairgrid.limits(sa, sb), salt_a, salt_b))

    size = starjoin.chain(syn(orders, "o_custkey", "o_orderkey", 400, 4000, "c|", "o|"), syn(lines, "l_orderkey", "l_partkey", 4000, 400, "o|", "p|"), "counts")
    return r6(size).crossJoin(B.exact_two_way(lines, "l_orderkey", orders, "o_orderkey"))


# --- baselines --------------------------------------------------------------------------------------------------
def independence(s, d, share1, share2):
    stats = B.catalogue(fact(s, d), "a", "b", table(s, d, "part"), "p_partkey", table(s, d, "supplier"), "s_suppkey")
    both = share1.withColumnRenamed("share", "x").crossJoin(share2.withColumnRenamed("share", "z"))
    return r6(both.select(F.col("x").alias("share_1"), F.col("z").alias("share_2"), B.independence(stats, F.col("x"), F.col("z")).alias("size_estimate")))


def independence_sql(share1, share2):
    return f"""WITH f AS MATERIALIZED ({W.sql['fact']}), z AS (SELECT (SELECT count(*) FROM f)::DOUBLE * (SELECT count(*) FROM part) * (SELECT count(*) FROM supplier) AS cr,
greatest((SELECT count(DISTINCT a) FROM f), (SELECT count(DISTINCT p_partkey) FROM part))::DOUBLE AS da, greatest((SELECT count(DISTINCT b) FROM f), (SELECT count(DISTINCT s_suppkey) FROM supplier))::DOUBLE AS db),
s AS (SELECT ({share1}) AS x, ({share2}) AS y) SELECT round(x, 6) AS share_1, round(y, 6) AS share_2, round(x * y * cr / da / db, 6) AS size_estimate FROM s, z"""


query("base_independence", independence_sql("SELECT avg((p_size < 25)::INT) FROM part", "SELECT avg((s_nationkey >= 5)::INT) FROM supplier"))(
    lambda s, d: independence(s, d, B.predicate_share(table(s, d, "part"), F.col("p_size") < 25), B.predicate_share(table(s, d, "supplier"), F.col("s_nationkey") >= 5))
)
query("base_uniform", independence_sql("SELECT (25 - min(p_size)) / (max(p_size) - min(p_size))::DOUBLE FROM part", "SELECT 1 - 1 / count(DISTINCT s_nationkey)::DOUBLE FROM supplier"))(
    lambda s, d: independence(s, d, B.uniform_share(table(s, d, "part"), "p_size", "<", 25), B.uniform_share(table(s, d, "supplier"), "s_nationkey", "<>", 5))
)
_bounds = "quantile_cont(p_retailprice, [" + ", ".join(str(i / 100) for i in range(101)) + "])"
_hist = f"SELECT list_sum(list_transform(range(1, 101), lambda i: CASE WHEN b[i + 1] <= 1200.0 THEN 1.0::DOUBLE WHEN b[i] >= 1200.0 THEN 0.0 ELSE (1200.0 - b[i]) / (b[i + 1] - b[i]) END)) / 100 FROM (SELECT {_bounds} AS b FROM part)"
query("base_histogram", independence_sql(_hist, "SELECT avg((s_nationkey >= 5)::INT) FROM supplier"))(
    lambda s, d: independence(s, d, B.histogram_share(table(s, d, "part"), "p_retailprice", "<", 1200.0), B.predicate_share(table(s, d, "supplier"), F.col("s_nationkey") >= 5))
)


@query("base_cbo")
def base_cbo(s, d):
    """The optimiser's own row estimate of the star, from analysed tables; the tables are dropped again."""
    names = {"fact": fact(s, d), "part": table(s, d, "part"), "supplier": table(s, d, "supplier")}
    old = s.conf.get("spark.sql.cbo.enabled")
    try:
        for n, df in names.items():
            s.sql(f"DROP TABLE IF EXISTS joinsketch_cbo_{n}")
            df.write.mode("overwrite").saveAsTable(f"joinsketch_cbo_{n}")
            s.sql(f"ANALYZE TABLE joinsketch_cbo_{n} COMPUTE STATISTICS FOR ALL COLUMNS")
        s.conf.set("spark.sql.cbo.enabled", "true")
        joined = s.sql("SELECT a, b FROM joinsketch_cbo_fact JOIN joinsketch_cbo_part ON a = p_partkey JOIN joinsketch_cbo_supplier ON b = s_suppkey WHERE p_size < 25 AND s_nationkey >= 5")
        rows = B.optimiser_rows(s, joined)
    finally:
        s.conf.set("spark.sql.cbo.enabled", old)
        for n in names:
            s.sql(f"DROP TABLE IF EXISTS joinsketch_cbo_{n}")
    return s.createDataFrame([(rows,)], "size_estimate bigint")


_hs = lambda t, k: f"(SELECT {k} AS k, count(*) AS n FROM {t} WHERE {O.hashed(k)} < {int(0.2 * 2**52)} GROUP BY 1)"
query("base_hash_sample", f"SELECT sum(x.n * y.n)::BIGINT AS true_size, round(sum(x.n * y.n) / 0.2, 6) AS size_estimate FROM {_hs('orders', 'o_custkey')} x JOIN {_hs('customer', 'c_custkey')} y USING (k)")(
    lambda s, d: r6(B.hash_sample(table(s, d, "orders"), "o_custkey", table(s, d, "customer"), "c_custkey", 0.2))
)
query("base_hll")(lambda s, d: B.hll(table(s, d, "lineitem"), "l_partkey"))
query("base_theta")(lambda s, d: B.theta_intersection(table(s, d, "orders"), "o_custkey", table(s, d, "customer"), "c_custkey"))


# --- what estimates are for -------------------------------------------------------------------------------------
def advised(s, d):
    lines = table(s, d, "lineitem")
    size = lambda t, k, where, lk: E.value(E.join_size(bottomk.build(lines, lk, 100), bottomk.build(table(s, d, t).filter(where), k, 100)))
    one, two = size("part", "p_partkey", "p_size < 5", "l_partkey"), size("supplier", "s_suppkey", "s_nationkey >= 5", "l_suppkey")
    return one, two


@query("advisor_order", f"""SELECT CASE WHEN (SELECT {O.scale_up('m')} FROM {O.stats(O.combine(O.sketch('lineitem', 'l_partkey', 100), O.sketch('part', 'p_partkey', 100, where='p_size < 5'), 100, 'product'))})
<= (SELECT {O.scale_up('m')} FROM {O.stats(O.combine(O.sketch('lineitem', 'l_suppkey', 100), O.sketch('supplier', 's_suppkey', 100, where='s_nationkey >= 5'), 100, 'product'))}) THEN 'lineitem,part,supplier' ELSE 'lineitem,supplier,part' END AS join_order""")  # fmt: skip
def advisor_order(s, d):
    one, two = advised(s, d)
    order, _ = join_order("lineitem", {frozenset(["lineitem", "part"]): one, frozenset(["lineitem", "supplier"]): two, frozenset(["lineitem", "part", "supplier"]): 0.0})
    return s.createDataFrame([(",".join(order),)], "join_order string")


@query("advisor_distribution")
def advisor_distribution(s, d):
    one, two = advised(s, d)
    return s.createDataFrame([(n, v, distribution(v, 16, 1 << 20)) for n, v in (("lineitem-part", one), ("lineitem-supplier", two))], "side string, rows double, advice string")


@query("duplicate_factor", f"""WITH pr AS (SELECT {O.composite('l_partkey', 'l_suppkey')} AS p FROM lineitem), s AS (SELECT * FROM {O.stats(O.sketch('pr', 'p', 400))})
SELECT round(({O.scale_up('m')}) / ({O.scale_up('p')}), 6) AS duplicate_factor FROM s""")  # fmt: skip
def duplicate_factor(s, d):
    """Extension: rows per distinct key pair, from a sketch of the attribute set."""
    sk = bottomk.build(table(s, d, "lineitem"), ["l_partkey", "l_suppkey"], 400)
    return r6(E.cardinality(sk).crossJoin(E.distinct(sk)).select((F.col("cardinality_estimate") / F.col("distinct_estimate")).alias("duplicate_factor")))
