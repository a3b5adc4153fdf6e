"""Operators, sources and functions that users of the methods meet, each as a query with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from joinsketch.functions import udfs
from joinsketch.functions.hashing import UNIT, hash_col, unit
from joinsketch.operators import bottomk
from joinsketch.sources.catalog import load_grid, load_sketch, save_grid, save_sketch
from joinsketch.sources.tables import band, scratch, table

from . import oracle as O
from .grid_queries import base, synopsis
from .registry import query
from .sketch_queries import SK, part_sketch, r6

def sql(name, text, duck=None):
    """The same statement for Spark SQL over views of the tables, and for DuckDB."""

    def run(s, d):
        for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "labels", "benchmark"):
            if t in text:
                table(s, d, t).createOrReplaceTempView(t)
        return s.sql(text)

    query(name, duck or text)(run)


def t(name):
    return lambda s, d: table(s, d, name)


# --- sources and sinks ------------------------------------------------------------------------------------------
query("op_scan_prune", "SELECT l_partkey, l_suppkey FROM lineitem WHERE l_quantity > 45")(lambda s, d: table(s, d, "lineitem").filter("l_quantity > 45").select("l_partkey", "l_suppkey"))
for _f in ("csv", "json", "orc"):

    def _trip(s, d, f=_f):
        path = scratch(s)
        df = table(s, d, "nation")
        df.write.format(f).option("header", True).save(path)
        return s.read.format(f).schema(df.schema).option("header", True).load(path)

    query(f"op_{_f}_roundtrip", "SELECT * FROM nation")(_trip)


@query("op_text_roundtrip", "SELECT r_name AS value FROM region")
def op_text_roundtrip(s, d):
    path = scratch(s)
    table(s, d, "region").select("r_name").write.text(path)
    return s.read.text(path)


@query("op_save_load_sketch", f"SELECT * FROM {SK[100]}")
def op_save_load_sketch(s, d):
    path = scratch(s)
    save_sketch(part_sketch(s, d), path)
    return load_sketch(s, path).rows


@query("op_save_load_grid", f"WITH {base()} SELECT ha, hb, cnt FROM grid")
def op_save_load_grid(s, d):
    """The grid of the correlated star, saved and loaded."""
    path = scratch(s)
    save_grid(synopsis(s, d).grid, path)
    return load_grid(s, path).rows


@query("op_bucketed_write", "SELECT o_custkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def op_bucketed_write(s, d):
    """Two tables bucketed by their join key: the join and the count after it move no rows."""
    one, two = (f"js_{uuid.uuid4().hex}" for _ in range(2))
    try:
        table(s, d, "orders").select("o_custkey").write.bucketBy(8, "o_custkey").sortBy("o_custkey").option("path", scratch(s)).saveAsTable(one)
        table(s, d, "customer").select("c_custkey").write.bucketBy(8, "c_custkey").sortBy("c_custkey").option("path", scratch(s)).saveAsTable(two)
        joined = s.table(one).hint("merge").join(s.table(two), F.col("o_custkey") == F.col("c_custkey"))
        return s.createDataFrame(joined.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).toArrow())
    finally:
        for n in (one, two):
            s.sql(f"DROP TABLE IF EXISTS {n}")


@query("op_partitioned_write", "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY 1")
def op_partitioned_write(s, d):
    path = scratch(s)
    table(s, d, "orders").select("o_orderkey", "o_orderpriority").write.partitionBy("o_orderpriority").parquet(path)
    return s.read.parquet(path).filter("o_orderpriority = '1-URGENT'").groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("op_range_params", "SELECT i * a // 10 AS c1, j * b // 10 AS c2 FROM (SELECT max(c_custkey) AS a FROM customer), (SELECT max(p_partkey) AS b FROM part), range(1, 11) x(i), range(0, 10) y(j)")
def op_range_params(s, d):
    """Ten by ten parameters of a star workload: tenths of the ranges of two dimensions' keys."""
    ends = table(s, d, "customer").agg(F.max("c_custkey").alias("a")).crossJoin(table(s, d, "part").agg(F.max("p_partkey").alias("b")))
    some = ends.select("a", "b", F.explode(F.sequence(F.lit(1), F.lit(10))).alias("i")).select("*", F.explode(F.sequence(F.lit(0), F.lit(9))).alias("j"))
    return some.selectExpr("i * a div 10 AS c1", "j * b div 10 AS c2")


# --- projection and filters -------------------------------------------------------------------------------------
query("op_project_hash", f"SELECT p_partkey, round(({O.hashed('p_partkey')} + 1) / {O.UNIT}, 12) AS u FROM part")(lambda s, d: table(s, d, "part").select("p_partkey", F.round(unit(hash_col("p_partkey")), 12).alias("u")))
sql("op_filter_range", "SELECT p_partkey FROM part WHERE p_partkey < 100 AND p_size BETWEEN 5 AND 20")
sql("op_filter_string", "SELECT p_partkey FROM part WHERE p_brand <> 'Brand#2' AND p_name LIKE '%1%' AND p_brand IN ('Brand#1', 'Brand#3', 'Brand#5')")
sql("op_filter_rlike", "SELECT s_suppkey FROM supplier WHERE s_name RLIKE '[05]$'", "SELECT s_suppkey FROM supplier WHERE regexp_matches(s_name, '[05]$')")
sql("op_filter_null", "SELECT count(*) AS n, count(nullif(p_size, 10)) AS some FROM part WHERE NOT (nullif(p_size, 10) <=> 11)", "SELECT count(*) AS n, count(nullif(p_size, 10)) AS some FROM part WHERE nullif(p_size, 10) IS DISTINCT FROM 11")
sql("op_filter_bool", "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS size FROM part WHERE NOT (p_size = 3 OR p_brand = 'Brand#1')")

# --- joins ------------------------------------------------------------------------------------------------------
_PS = "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1"


def brands(hint):
    def run(s, d):
        part = table(s, d, "part").select("p_partkey", "p_brand")
        part = part.hint(hint) if hint else part
        return table(s, d, "lineitem").select("l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))

    return run


for _n, _h in (("broadcast", "broadcast"), ("merge", "merge"), ("shuffle_hash", "shuffle_hash")):
    query(f"op_join_{_n}", _PS)(brands(_h))
sql("op_join_left", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
query("op_join_full_sketch", f"SELECT coalesce(a.h, b.h) AS h, coalesce(a.mult, 0) AS x, coalesce(b.mult, 0) AS y FROM {SK[25]} a FULL JOIN {O.sketch('part', 'p_partkey', 25, where='p_size < 25')} b ON a.h = b.h")(
    lambda s, d: part_sketch(s, d, 25).rows.withColumnRenamed("mult", "x").join(bottomk.build(table(s, d, "part").filter("p_size < 25"), "p_partkey", 25).rows.withColumnRenamed("mult", "y"), "h", "full").select("h", *[F.coalesce(c, F.lit(0)).alias(c) for c in "xy"])
)
query("op_join_semi", f"SELECT p_partkey FROM part WHERE {O.hashed('p_partkey')} IN (SELECT h FROM {SK[100]})")(lambda s, d: table(s, d, "part").select("p_partkey", hash_col("p_partkey").alias("h")).join(part_sketch(s, d).rows, "h", "left_semi").select("p_partkey"))
query("op_join_anti", f"SELECT count(*) AS n FROM part WHERE {O.hashed('p_partkey')} NOT IN (SELECT h FROM {SK[100]})")(
    lambda s, d: table(s, d, "part").select(hash_col("p_partkey").alias("h")).join(part_sketch(s, d).rows, "h", "left_anti").agg(F.count(F.lit(1)).alias("n"))
)
sql("op_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
query("op_join_band", "SELECT c_custkey AS a, p_partkey AS b FROM customer JOIN part ON p_partkey BETWEEN 2 * c_custkey - 3 AND 2 * c_custkey + 3")(
    lambda s, d: band(table(s, d, "customer"), "c_custkey", table(s, d, "part"), "p_partkey", 2, 3)
)
_EV = "event_id, user_id, ts"


@query("op_join_interval", "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY 1")
def op_join_interval(s, d):
    """Pairs within six hours: an equi-join on user and six-hour bucket, each event also in the next bucket."""
    e = table(s, d, "events").select("event_id", "user_id", F.expr("unix_micros(CAST(ts AS TIMESTAMP))").alias("us"))
    six = 6 * 3600 * 1_000_000
    left = e.select("event_id", "user_id", F.col("us").alias("u0"), F.explode(F.array(F.expr(f"us div {six}"), F.expr(f"us div {six} + 1"))).alias("b"))
    right = e.select("user_id", F.col("us").alias("u1"), F.expr(f"us div {six}").alias("b"))
    met = left.join(right, ["user_id", "b"]).filter((F.col("u1") > F.col("u0")) & (F.col("u1") <= F.col("u0") + six))
    return met.groupBy("event_id").agg(F.count(F.lit(1)).alias("n"))


@query("op_join_asof", "SELECT a.event_id, max(b.event_id) AS last_login FROM (SELECT * FROM events WHERE event_type <> 'view') a ASOF JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) b ON a.user_id = b.user_id AND a.ts >= b.ts GROUP BY 1")
def op_join_asof(s, d):
    """Last view at or before each other event of the user: union, then the last one of an ordered window."""
    e = table(s, d, "events").select("event_id", "user_id", "ts", (F.col("event_type") == "view").alias("is_view"))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("is_view").desc(), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = e.withColumn("last_login", F.last(F.when(F.col("is_view"), F.col("event_id")), True).over(w))
    return last.filter(~F.col("is_view") & F.col("last_login").isNotNull()).select("event_id", "last_login")


sql("op_join_star", "SELECT p_brand, s_nationkey, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey WHERE p_size < 5 GROUP BY 1, 2")
sql("op_join_snowflake", "SELECT r_name, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
sql("op_join_self", "SELECT a.n_name AS x, b.n_name AS y FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
sql("op_join_multikey", "SELECT count(*) AS n FROM lineitem a JOIN (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem WHERE l_returnflag = 'R') b ON a.l_partkey = b.l_partkey AND a.l_suppkey = b.l_suppkey")
sql("op_join_nullsafe", "SELECT count(*) AS n FROM (SELECT nullif(p_size, 10) AS x FROM part) a JOIN (SELECT DISTINCT nullif(p_size, 10) AS y FROM part) b ON x <=> y", "SELECT count(*) AS n FROM (SELECT nullif(p_size, 10) AS x FROM part) a JOIN (SELECT DISTINCT nullif(p_size, 10) AS y FROM part) b ON x IS NOT DISTINCT FROM y")
sql("op_join_lateral", "SELECT n_name, m FROM nation, LATERAL (SELECT max(s_acctbal) AS m FROM supplier WHERE s_nationkey = n_nationkey)")

# --- aggregation ------------------------------------------------------------------------------------------------
sql("op_agg_basic", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS q, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 6) AS mean, count_if(l_discount > 0.05) AS c FROM lineitem GROUP BY 1", "SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS q, min(l_quantity) AS lo, max(l_quantity) AS hi, round(avg(l_quantity), 6) AS mean, count_if(l_discount > 0.05)::BIGINT AS c FROM lineitem GROUP BY 1")
sql("op_agg_distinct", "SELECT count(DISTINCT l_partkey) AS p, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_partkey, l_suppkey) AS ps FROM lineitem", "SELECT count(DISTINCT l_partkey) AS p, count(DISTINCT l_suppkey) AS s, count(DISTINCT (l_partkey, l_suppkey)) AS ps FROM lineitem")
sql("op_agg_bit", "SELECT p_brand, bit_or(p_size) AS o, bit_and(p_size) AS a, bit_count(bit_or(p_size)) AS c FROM part GROUP BY 1", "SELECT p_brand, bit_or(p_size) AS o, bit_and(p_size) AS a, bit_count(bit_or(p_size))::INT AS c FROM part GROUP BY 1")
query("op_agg_pack", f"SELECT string_agg(h::VARCHAR, ',' ORDER BY h) AS hs FROM {SK[25]}")(lambda s, d: bottomk.pack(part_sketch(s, d, 25)).select(F.array_join(F.transform("sketch.entries", lambda e: e["h"].cast("string")), ",").alias("hs")))
_G = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY "
sql("op_agg_rollup", _G + "ROLLUP (l_returnflag, l_linestatus)")
sql("op_agg_cube", _G + "CUBE (l_returnflag, l_linestatus)")
sql("op_agg_gsets", _G + "GROUPING SETS ((l_returnflag), (l_linestatus), ())")
query("op_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")(
    lambda s, d: table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)
)
query("op_unpivot", "SELECT s_suppkey, 'nation' AS name, s_nationkey AS value FROM supplier UNION ALL SELECT s_suppkey, 'key', s_suppkey FROM supplier")(
    lambda s, d: table(s, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("bigint").alias("nation"), F.col("s_suppkey").alias("key")).unpivot("s_suppkey", ["nation", "key"], "name", "value")
)
sql("op_agg_percentile", "SELECT p_brand, round(percentile(p_retailprice, 0.5), 6) AS m, round(percentile(p_retailprice, 0.95), 6) AS p95 FROM part GROUP BY 1", "SELECT p_brand, round(quantile_cont(p_retailprice, 0.5), 6) AS m, round(quantile_cont(p_retailprice, 0.95), 6) AS p95 FROM part GROUP BY 1")
sql("op_agg_corr", "SELECT round(corr(l_partkey, l_suppkey), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem")
sql("op_agg_filter", "SELECT count(*) FILTER (WHERE p_size < 10) AS small, count(*) FILTER (WHERE p_size >= 10) AS other FROM part")
sql("op_agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 40")

# --- windows, order, sets ---------------------------------------------------------------------------------------
sql("op_win_rank", "SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS nt FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_suppkey)")
sql("op_win_running", "SELECT o_orderkey, o_orderpriority, sum(o_custkey) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey ROWS BETWEEN 3 PRECEDING AND CURRENT ROW) AS s4, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS c10 FROM (SELECT DISTINCT o_orderkey, o_custkey, o_orderpriority FROM orders)", "SELECT o_orderkey, o_orderpriority, (sum(o_custkey) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey ROWS BETWEEN 3 PRECEDING AND CURRENT ROW))::BIGINT AS s4, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_orderkey RANGE BETWEEN 10 PRECEDING AND CURRENT ROW) AS c10 FROM (SELECT DISTINCT o_orderkey, o_custkey, o_orderpriority FROM orders)")
query("op_win_hash_gaps", f"SELECT h, h - lag(h, 1, h) OVER (ORDER BY h) AS gap, lead(h, 1, h) OVER (ORDER BY h) AS next, first_value(h) OVER (ORDER BY h) AS first FROM {SK[100]}")(
    lambda s, d: (lambda w: part_sketch(s, d).rows.select("h", (F.col("h") - F.coalesce(F.lag("h").over(w), "h")).alias("gap"), F.coalesce(F.lead("h").over(w), "h").alias("next"), F.first("h").over(w).alias("first")))(Window.orderBy("h"))
)
sql("op_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
sql("op_offset", "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 10 OFFSET 25")
sql("op_topk_group", "SELECT s_nationkey, s_suppkey FROM (SELECT *, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS r FROM supplier) WHERE r <= 2", "SELECT s_nationkey, s_suppkey FROM (SELECT *, row_number() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS r FROM supplier) q WHERE r <= 2")
for _n, _o in (("union", "UNION"), ("union_all", "UNION ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    sql(f"op_set_{_n}", f"SELECT c_nationkey AS k FROM customer {_o} SELECT s_nationkey AS k FROM supplier")
sql("op_subq_scalar", "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")
sql("op_subq_exists", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
sql("op_subq_in", "SELECT count(*) AS n FROM lineitem WHERE l_partkey IN (SELECT p_partkey FROM part WHERE p_size = 7)")
sql("op_cte", "WITH x AS (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1), y AS (SELECT max(n) AS m FROM x) SELECT l_suppkey, n FROM x, y WHERE n = m")

# --- functions --------------------------------------------------------------------------------------------------
sql("op_fn_string", "SELECT c_custkey, concat_ws('|', lower(c_name), trim(c_mktsegment)) AS a, substring(c_name, 1, 4) AS b, length(c_name) AS c, md5(c_name) AS d FROM customer", "SELECT c_custkey, concat_ws('|', lower(c_name), trim(c_mktsegment)) AS a, substring(c_name, 1, 4) AS b, length(c_name)::INT AS c, md5(c_name) AS d FROM customer")
sql("op_fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_format(o_orderdate, 'yyyy-MM-dd') AS d FROM orders", "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, strftime(o_orderdate, '%Y-%m-%d') AS d FROM orders")
sql("op_fn_math", "SELECT p_partkey, p_partkey div 7 AS q, p_partkey % 7 AS r, greatest(p_size, 10) AS g, least(p_size, 10) AS l, round(log2(p_size + 1), 6) AS lg, round(pow(p_size, 2), 6) AS sq, shiftleft(1L, p_size) AS sh FROM part", "SELECT p_partkey, p_partkey // 7 AS q, p_partkey % 7 AS r, greatest(p_size, 10) AS g, least(p_size, 10) AS l, round(log2(p_size + 1), 6) AS lg, round(pow(p_size, 2), 6) AS sq, 1::BIGINT << p_size AS sh FROM part")
query("op_fn_array", f"SELECT sum(mult)::BIGINT AS m, count(*) FILTER (WHERE mult > 25) AS c FROM {SK[100]}")(
    lambda s, d: bottomk.pack(part_sketch(s, d)).select(F.aggregate(F.transform("sketch.entries", lambda e: e["mult"]), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("m"), F.size(F.filter("sketch.entries", lambda e: e["mult"] > 25)).cast("bigint").alias("c"))
)
query("op_fn_map", f"SELECT h, mult FROM {SK[25]}")(lambda s, d: bottomk.pack(part_sketch(s, d, 25)).select(F.explode(F.map_from_entries("sketch.entries")).alias("h", "mult")))
sql("op_fn_json", "SELECT get_json_object(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1", "SELECT props->>'$.k' AS k, count(*) AS n FROM events GROUP BY 1")
query("op_fn_hash")(lambda s, d: table(s, d, "part").select("p_partkey", F.xxhash64("p_partkey").alias("x"), F.hash("p_partkey").alias("m"), F.crc32(F.col("p_name").cast("binary")).alias("c")))
query("op_sample_hash", f"SELECT count(*) AS n FROM lineitem WHERE {O.hashed('l_orderkey')} < {int(0.1 * 2**52)}")(lambda s, d: table(s, d, "lineitem").filter(hash_col("l_orderkey") < int(0.1 * UNIT)).agg(F.count(F.lit(1)).alias("n")))
query("op_sample_by")(lambda s, d: table(s, d, "lineitem").sampleBy("l_returnflag", {"A": 0.1, "R": 0.2}, 5).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n")))
query("op_repartition", "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1")(lambda s, d: table(s, d, "lineitem").select("l_suppkey").repartition("l_suppkey").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")))
query("op_sorted_clip", f"SELECT count(*) AS n FROM lineitem WHERE {O.hashed('l_partkey')} <= (SELECT max(h) FROM {SK[100]})")(
    lambda s, d: table(s, d, "lineitem").select(hash_col("l_partkey").alias("h")).join(F.broadcast(part_sketch(s, d).rows.agg(F.max("h").alias("la"))), F.col("h") <= F.col("la")).agg(F.count(F.lit(1)).alias("n"))
)

# --- user functions ---------------------------------------------------------------------------------------------
_EST = O.estimate(SK[100], "p", "distinct_estimate")
query("op_udf_pandas", _EST)(lambda s, d: r6(bottomk.pack(part_sketch(s, d)).select(udfs.distinct_udf()("sketch.entries").alias("distinct_estimate"))))
query("op_udf_aggregate", f"SELECT l_returnflag, max(h) AS top FROM (SELECT *, row_number() OVER (PARTITION BY l_returnflag ORDER BY h) AS r FROM (SELECT DISTINCT l_returnflag, {O.hashed('l_suppkey')} AS h FROM lineitem)) WHERE r <= 5 GROUP BY 1")(
    lambda s, d: table(s, d, "lineitem").select("l_returnflag", hash_col("l_suppkey").alias("h")).groupBy("l_returnflag").agg(udfs.bottomk_udaf(5)("h").alias("hs")).select("l_returnflag", F.array_max("hs").alias("top"))
)


@query("op_udf_table", f"SELECT * FROM {SK[25]}")
def op_udf_table(s, d):
    s.udtf.register("js_unpack", udfs.unpack_udtf())
    bottomk.pack(part_sketch(s, d, 25)).createOrReplaceTempView("js_packed")
    return s.sql("SELECT u.h, u.mult FROM js_packed, LATERAL js_unpack(sketch.entries) u")


@query("op_udf_sql", f"SELECT p_partkey, {O.hashed('p_partkey')} AS h, greatest((p_size + 1) / 10.0, 10.0 / (p_size + 1))::DOUBLE AS q FROM part")
def op_udf_sql(s, d):
    udfs.register_sql(s)
    table(s, d, "part").createOrReplaceTempView("part")
    return s.sql("SELECT p_partkey, js_hash(CAST(p_partkey AS STRING)) AS h, js_q_error(p_size + 1, 10) AS q FROM part")


# --- text tables ------------------------------------------------------------------------------------------------
query("text_composite", f"WITH x AS (SELECT {O.composite('lang', 'source')} AS k FROM documents) SELECT * FROM {O.sketch('x', 'k', 100)}")(lambda s, d: bottomk.build(table(s, d, "documents"), ["lang", "source"], 100).rows)
query("text_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")(lambda s, d: table(s, d, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count(F.lit(1)).alias("n")))
query("text_turns", f"WITH x AS (SELECT {O.composite('conv_id', 'role')} AS k FROM conversations) SELECT * FROM {O.sketch('x', 'k', 100)}")(lambda s, d: bottomk.build(table(s, d, "conversations"), ["conv_id", "role"], 100).rows)


@query("text_shared_lines", """WITH a AS (SELECT unnest(string_split(text, chr(10))) AS l FROM documents), b AS (SELECT unnest(string_split(text, chr(10))) AS l FROM benchmark)
SELECT coalesce(sum(x.n * y.n), 0)::BIGINT AS true_size FROM (SELECT l, count(*) AS n FROM a GROUP BY 1) x JOIN (SELECT l, count(*) AS n FROM b GROUP BY 1) y USING (l)""")  # fmt: skip
def text_shared_lines(s, d):
    """Lines that documents and benchmark items share, by counts per line."""
    from joinsketch.operators.baselines import exact_two_way

    lines = lambda n: table(s, d, n).select(F.explode(F.split("text", "\n")).alias("l"))
    return exact_two_way(lines("documents"), "l", lines("benchmark"), "l")
