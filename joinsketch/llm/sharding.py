"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

How many rows each input partition sends to each shard is drawn first, exactly as a uniform permutation of all
rows would deal them (a multivariate hypergeometric law with the partition sizes and the shard sizes as margins).
Then every partition permutes its rows locally, the rows are exchanged by the drawn counts, and each shard permutes
what it got. All of it is DataFrame expressions; the matrix has one row per input partition, and is drawn down a
tree: each node deals what it may send to its children, independently of other nodes.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import col, cut, fresh, read

#: Children of a node of the tree of partitions.
FAN = 64
# The ratio-of-uniforms scheme for this law is a published one; these are the constants of its hat: 2*sqrt(2/e) and 3 - 2*sqrt(3/e).
HAT_SLOPE, HAT_SHIFT = "1.7155277699214135D", "0.8989161620588988D"
#: A rejected proposal has a probability of less than 0.4, so that no proposal of 96 is accepted once in 10**38 draws.
TRIES = 96


def _log_factorial(x: str) -> str:
    return (
        f"(CASE WHEN {x} <= 20 THEN ln(CAST(factorial(CAST({x} AS INT)) AS DOUBLE)) ELSE ({x} + 0.5D) * ln(CAST({x} AS DOUBLE)) - {x}"
        f" + 0.9189385332046727D + (1D - (1D - 2D / (7D * {x} * {x})) / (30D * {x} * {x})) / (12D * {x}) END)"
    )


def _log_weight(k: str) -> str:
    """Log of what the probability of k successes is proportional to; p is the struct of parameters."""
    return f"-({_log_factorial(k)} + {_log_factorial(f'(p.lo - {k})')} + {_log_factorial(f'(p.m - {k})')} + {_log_factorial(f'(p.hi - p.m + {k})')})"


def _uniform(*parts: str) -> str:
    return f"((shiftrightunsigned(xxhash64({', '.join(parts)}), 11) + 0.5D) / 9007199254740992D)"


def hypergeometric(good: str, bad: str, sample: str, key: str) -> str:
    """SQL of one draw: successes among `sample` of good + bad items. The key (a bigint expression) decides the draw.

    Works on the smaller class and the smaller sample by symmetry. At most 10 trials are drawn by inversion,
    more by ratio of uniforms with exact acceptance.
    """
    # inversion: walk up from 0 until the summed probability passes u
    small = (
        "aggregate(sequence(0L, least(p.lo, p.m)), named_struct('left', " + _uniform("p.key", "0") + ", 'k', CAST(NULL AS BIGINT)),"
        f" (a, k) -> CASE WHEN a.k IS NOT NULL THEN a ELSE named_struct('left', a.left - exp({_log_weight('k')} - p.norm),"
        f" 'k', CASE WHEN a.left <= exp({_log_weight('k')} - p.norm) THEN k END) END, a -> coalesce(a.k, least(p.lo, p.m)))"
    )
    proposal = f"named_struct('x', {_uniform('p.key', 't', '1')}, 'w', p.mid + p.width * ({_uniform('p.key', 't', '2')} - 0.5D) / {_uniform('p.key', 't', '1')})"
    accept = f"2 * ln(c.x) <= {_log_weight('CAST(floor(c.w) AS BIGINT)')} - p.peak"
    large = (
        f"aggregate(sequence(1, {TRIES}), CAST(NULL AS BIGINT), (a, t) -> coalesce(a, get(transform(array({proposal}),"
        f" c -> CASE WHEN c.w >= 0 AND c.w < p.top AND {accept} THEN CAST(floor(c.w) AS BIGINT) END), 0)), a -> coalesce(a, p.mode))"
    )
    shape = "get(transform(array(named_struct('good', {g}, 'n', {g} + {b}, 's', {s}, 'key', {k})), q -> named_struct('key', q.key, 'good', q.good, 's', q.s, 'n', q.n, 'lo', least(q.good, q.n - q.good), 'hi', greatest(q.good, q.n - q.good), 'm', least(q.s, q.n - q.s))), 0)".format(g=good, b=bad, s=sample, k=key)
    moments = (
        "named_struct('key', r.key, 'good', r.good, 's', r.s, 'n', r.n, 'lo', r.lo, 'hi', r.hi, 'm', r.m,"
        " 'mid', r.m * (r.lo / greatest(r.n, 1)) + 0.5D,"
        " 'sd', sqrt(greatest(r.n - r.m, 0) * (r.m / greatest(r.n - 1, 1)) * (r.lo / greatest(r.n, 1)) * (r.hi / greatest(r.n, 1)) + 0.5D),"
        " 'mode', CAST(floor((r.m + 1D) * (r.lo + 1D) / (r.n + 2D)) AS BIGINT))"
    )
    hat = (
        "get(transform(array(p0), p -> named_struct('key', p.key, 'good', p.good, 's', p.s, 'n', p.n, 'lo', p.lo, 'hi', p.hi, 'm', p.m, 'mid', p.mid, 'mode', p.mode,"
        f" 'width', {HAT_SLOPE} * p.sd + {HAT_SHIFT}, 'top', least(CAST(least(p.m, p.lo) + 1 AS DOUBLE), floor(p.mid + 16 * p.sd)),"
        f" 'peak', {_log_weight('p.mode')},"
        f" 'norm', {_log_factorial('p.n')} - {_log_factorial('p.m')} - {_log_factorial('(p.n - p.m)')} - {_log_factorial('p.lo')} - {_log_factorial('p.hi')})), 0)"
    )
    drawn = f"CASE WHEN p.m <= 0 OR p.lo <= 0 THEN 0L WHEN least(p.m, p.lo) <= 10 THEN {small} ELSE {large} END"
    undo = "get(transform(array(z), k -> get(transform(array(CASE WHEN p.good * 2 > p.n THEN p.m - k ELSE k END), v -> CASE WHEN p.m < p.s THEN p.good - v ELSE v END), 0)), 0)"
    return (
        f"get(transform(array({shape}), r -> get(transform(array({moments}), p0 -> get(transform(array({hat}),"
        f" p -> get(transform(array({drawn}), z -> {undo}), 0)), 0)), 0)), 0)"
    )


def _deal(nodes: DataFrame, shards: int, seed: int, level: int) -> DataFrame:
    """(child, caps): per child of each node what it sends to every shard. nodes has caps, what the node itself sends,
    and parts, the sizes of its children."""
    draw = hypergeometric("get(b.caps, j)", "(b.pool - get(b.caps, j))", "b.left", f"xxhash64({seed}L, {level}, e.child, j)")
    one = (
        f"aggregate(sequence(0, {shards - 1}), named_struct('left', e.n, 'pool', a.pool, 'caps', a.caps, 'sent', CAST(array() AS ARRAY<BIGINT>)),"
        f" (b0, j) -> get(transform(array(b0), b -> get(transform(array({draw}),"
        " x -> named_struct('left', b.left - x, 'pool', b.pool - get(b.caps, j), 'caps', b.caps, 'sent', array_append(b.sent, x))), 0)), 0), b -> b.sent)"
    )
    step = (
        f"(a, e) -> get(transform(array({one}), sent -> named_struct('caps', zip_with(a.caps, sent, (c, x) -> c - x), 'pool', a.pool - e.n,"
        " 'out', array_append(a.out, named_struct('child', e.child, 'sent', sent)))), 0)"
    )
    start = "named_struct('caps', caps, 'pool', aggregate(caps, 0L, (s, c) -> s + c), 'out', CAST(array() AS ARRAY<STRUCT<child: BIGINT, sent: ARRAY<BIGINT>>>))"
    return nodes.select(F.explode(F.expr(f"aggregate(parts, {start}, {step}, a -> a.out)")).alias("row")).select(F.col("row.child").alias("child"), F.col("row.sent").alias("caps"))


def communication_matrix(counts: DataFrame, part: str, n: str, sizes: list[int], seed: int) -> DataFrame:
    """(part, sent, cuts): what each input partition sends to shards 0, 1, ..., and the running totals of that.

    counts has one row per input partition (numbers from 0). The matrix is drawn from the root of a tree down, FAN
    children a node; all nodes of a level are dealt in parallel, and no row holds more than FAN partitions.
    """
    level = cut(counts.select(col(part).cast("bigint").alias("child"), col(n).cast("bigint").alias("n")))
    levels = [level]
    top = level.agg(F.max("child")).first()[0] or 0
    while top >= FAN:
        top //= FAN
        levels.append(levels[-1].groupBy(F.expr(f"child div {FAN}").alias("child")).agg(F.sum("n").alias("n")))
    gathered = lambda d: d.groupBy(F.expr(f"child div {FAN}").alias("node")).agg(F.sort_array(F.collect_list(F.struct("child", "n"))).alias("parts"))
    caps = F.array(*[F.lit(s).cast("bigint") for s in sizes])
    dealt = None
    for at in range(len(levels) - 1, -1, -1):
        below = gathered(levels[at])
        nodes = below.select(caps.alias("caps"), "parts") if dealt is None else below.join(dealt.withColumnRenamed("child", "node"), "node")
        dealt = _deal(nodes, len(sizes), seed, at)
    sums = F.expr("transform(sent, (x, i) -> aggregate(slice(sent, 1, i + 1), 0L, (s, v) -> s + v))")
    return dealt.select(F.col("child").cast("int").alias(part), F.col("caps").alias("sent")).select(part, "sent", sums.alias("cuts"))


def shuffle_to_shards(df: DataFrame, shards: int = 8, seed: int = 20, bucket_rows: int = 50_000, shard: str = "shard", slot: str = "slot") -> DataFrame:
    """Every row of df with its shard (int, 0 .. shards-1) and its slot there (long, gapless from 0).

    Shard sizes differ by one at most; which rows go where, and their order, is a uniform permutation that seed
    fixes for a given split of the input. Nulls, texts of any length and repeated rows are just rows: each keeps
    its own slot. Empty input gives an empty result. Columns of df stay as they are; where df has a column named
    like shard or slot, the new one ends in an underscore.
    """
    shard, slot = fresh(df, shard, slot)
    part, pos, mine, n, cuts, key, bucket, base, size = fresh(df, "_part", "_pos", "_mine", "_n", "_cuts", "_key", "_bucket", "_base", "_size", shard, slot)[:9]
    # Positions must be the same in the count and in the exchange: they are written down once.
    rows = cut(df.withColumn(part, F.spark_partition_id()).withColumn(pos, F.monotonically_increasing_id()))
    counts = rows.groupBy(part).agg(F.count(F.lit(1)).alias(n))
    total = counts.agg(F.sum(n)).first()[0] or 0
    sizes = [total // shards + (j < total % shards) for j in range(shards)]
    matrix = communication_matrix(counts, part, n, sizes, seed).select(part, F.col("cuts").alias(cuts))

    by_part = Window.partitionBy(part).orderBy(F.xxhash64(F.lit(seed + 1), pos), pos)
    sent = (
        rows.withColumn(mine, F.row_number().over(by_part))
        .join(matrix, part)
        .withColumn(shard, F.size(F.filter(cuts, lambda c: c < F.col(mine))).cast("int"))
        .withColumn(key, F.xxhash64(F.lit(seed + 2), pos))
    )
    # A shard is put in order by key; ranges of the key let many tasks share one shard.
    ranges = max(1, -(-total // (shards * bucket_rows)))
    sent = sent.withColumn(bucket, F.floor((F.shiftrightunsigned(key, 11) / F.lit(float(1 << 53))) * ranges).cast("int"))
    filled = sent.groupBy(shard, bucket).agg(F.count(F.lit(1)).alias(size))
    before = Window.partitionBy(shard).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    starts = filled.select(shard, bucket, F.coalesce(F.sum(size).over(before), F.lit(0)).alias(base))
    by_range = Window.partitionBy(shard, bucket).orderBy(key, pos)
    placed = sent.withColumn(slot, F.row_number().over(by_range)).join(starts, [shard, bucket])
    return placed.select(*[col(c) for c in df.columns], shard, (F.col(base) + F.col(slot) - 1).cast("bigint").alias(slot))


def op9_shuffle_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in shards 0 to 7 under the law `rows`: counts at most one apart. A null text has size 1 and the checksum of an empty one."""
    text = F.coalesce(F.col("text"), F.lit(""))
    slim = read(spark, sf_dir, "documents").select(
        "doc_id",
        (F.octet_length(text) + 1).cast("bigint").alias("size"),
        F.crc32(text).alias("text_crc32"),
        F.lit("rows").alias("law"),
    )
    return shuffle_to_shards(slim, 8).withColumn("grown_shard", F.lit(None).cast("int"))
