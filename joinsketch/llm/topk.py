"""Exact top-k search by inner product with multi-resolution segment statistics.

A vector is cut into equal segments, each described by its mean and deviation. By the inequality of Cauchy and
Schwarz the statistics bound an inner product from above (as they bound a distance from below), the tighter the
more segments there are. Candidates pass from coarse to fine bounds, and only survivors get the exact product.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, read, ship

LEVELS = (4, 16)
ROW_BLOCK, QUERY_BLOCK = 16_384, 4_096
#: Products of larger components would not be exact in double precision; such blocks count in whole numbers of any size.
EXACT = 1 << 53
RESULT = "query_uid bigint, query_id bigint, uid bigint, vec_id bigint, score bigint"


def statistics(x: np.ndarray, segments: int) -> np.ndarray:
    """Per row and segment the mean and the deviation, both times the root of the segment's length."""
    edges = np.linspace(0, x.shape[1], min(segments, x.shape[1]) + 1).astype(int)
    out = []
    for a, b in zip(edges, edges[1:], strict=False):
        part, root = x[:, a:b], np.sqrt(b - a)
        out += [part.mean(1) * root, part.std(1) * root]
    return np.stack(out, 1)


def best_of_block(rows: np.ndarray, queries: np.ndarray, own: np.ndarray, k: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Per query (places, exact scores) of all rows that reach its k-th best score here; own has each query's place or -1."""
    large = max(int(np.abs(rows).max(initial=0)), 1) * max(int(np.abs(queries).max(initial=0)), 1) * max(rows.shape[1], 1) >= EXACT
    if large:  # whole numbers without bounds on their size; results are held within 64 bits
        exact = lambda q, at: np.array([max(min(int(s), 2**63 - 1), -(2**63)) for s in rows[at].astype(object) @ q.astype(object)], np.int64)
    else:
        x = rows.astype(np.float64)
        exact = lambda q, at: (x[at] @ q.astype(np.float64)).astype(np.int64)
    rows_f, queries_f = rows.astype(np.float64), queries.astype(np.float64)
    levels = [(statistics(rows_f, s), statistics(queries_f, s)) for s in LEVELS]
    slack = 1e-9 * np.sqrt((rows_f**2).sum(1)).max(initial=0)
    out = []
    for i, q in enumerate(queries):
        bound = levels[0][0] @ levels[0][1][i]
        if own[i] >= 0:
            bound[own[i]] = -np.inf
        if len(bound) - (own[i] >= 0) <= k:
            alive = np.flatnonzero(bound > -np.inf)
            out.append((alive, exact(q, alive)))
            continue
        # the rows of the highest bounds give a first k-th best score; only rows that may reach it stay
        seeds = np.argpartition(bound, -4 * k)[-4 * k :] if len(bound) > 4 * k else np.arange(len(bound))
        seeds = seeds[bound[seeds] > -np.inf]
        room = slack * np.sqrt((queries_f[i] ** 2).sum()) + 1e-6
        least = np.partition(exact(q, seeds), -k)[-k]
        alive = np.flatnonzero(bound >= least - room)
        for stats_x, stats_q in levels[1:]:
            alive = alive[stats_x[alive] @ stats_q[i] >= least - room]
        scores = exact(q, alive)
        least = np.partition(scores, -k)[-k]
        out.append((alive[scores >= least], scores[scores >= least]))
    return out


def search(vectors: DataFrame, queries_where, key: str = "vec_id", vector: str = "embedding", k: int = 5, scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): per query row its k best rows by the product of floor(scale * component).

    queries_where(column) tells query keys. Every row but the query's own is a candidate, equal keys and vectors
    included; ties go to the smaller key. Rows whose key or vector is null, or whose vector holds a null or a
    non-finite component, take no part; vectors are compared with those of the same length, an empty one with
    none. Rows meet queries in blocks of bounded size, every pair of blocks once.
    """
    spark = vectors.sparkSession
    ship(spark)
    whole = F.transform(F.col("v"), lambda x: F.floor(scale * x.cast("double")))
    usable = vectors.select(F.col(key).cast("bigint").alias("id"), F.col(vector).alias("v")).filter(
        F.col("id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    )
    rows = cut(usable.select("id", F.size("v").alias("dim"), whole.alias("v")).withColumn("uid", F.monotonically_increasing_id()))
    queries = rows.filter(queries_where(F.col("id")))
    row_blocks = max(1, -(-rows.count() // ROW_BLOCK))
    query_blocks = max(1, -(-queries.count() // QUERY_BLOCK))
    block = lambda n: F.pmod(F.xxhash64("uid"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = rows.withColumn("rb", block(row_blocks)).withColumn("qb", every(query_blocks))
    right = queries.withColumn("qb", block(query_blocks)).withColumn("rb", every(row_blocks))

    def matrix(t: pa.Table) -> np.ndarray:
        return t["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1)

    def meet(xs: pa.Table, qs: pa.Table) -> pa.Table:
        got = {n: [] for n in ("query_uid", "query_id", "uid", "vec_id", "score")}
        if xs.num_rows and qs.num_rows:
            uid, ids = xs["uid"].to_numpy(), xs["id"].to_numpy()
            place = {u: i for i, u in enumerate(uid.tolist())}
            own = np.array([place.get(u, -1) for u in qs["uid"].to_pylist()])
            found = best_of_block(matrix(xs), matrix(qs), own, k)
            for q_uid, q_id, (at, scores) in zip(qs["uid"].to_pylist(), qs["id"].to_pylist(), found, strict=True):
                order = np.lexsort((uid[at], ids[at], -scores))[:k]
                for n, v in (("query_uid", np.full(len(order), q_uid)), ("query_id", np.full(len(order), q_id)), ("uid", uid[at[order]]), ("vec_id", ids[at[order]]), ("score", scores[order])):
                    got[n].append(v)
        return pa.table({n: pa.array(np.concatenate(v) if v else np.empty(0, np.int64), pa.int64()) for n, v in got.items()})

    cells = ["rb", "qb", "dim"]
    near = left.groupBy(*cells).cogroup(right.groupBy(*cells)).applyInArrow(meet, RESULT)
    best = Window.partitionBy("query_uid").orderBy(F.col("score").desc(), "vec_id", "uid")
    ranked = near.withColumn("rank", F.row_number().over(best)).filter(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


ORACLE = """
WITH v AS MATERIALIZED (
  SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS v, row_number() OVER () AS u
  FROM embeddings WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, q.u AS own, r.vec_id, r.u, list_inner_product(q.v, r.v)::BIGINT AS score
  FROM v q JOIN v r ON q.u <> r.u AND len(q.v) = len(r.v) WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INT AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY own ORDER BY score DESC, vec_id, u) AS rank FROM s) WHERE rank <= 5
"""


def op3_topk_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 5 best rows of every vector whose vec_id is divisible by 50, by whole-number inner product; vectors that are null or hold a null or a non-finite component take no part."""
    return search(read(spark, sf_dir, "embeddings"), lambda v: v % 50 == 0)
