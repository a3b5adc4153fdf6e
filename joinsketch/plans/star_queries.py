"""Star workloads: estimates per predicate pair, error summaries, space, and comparisons."""

from __future__ import annotations

from pyspark.sql import functions as F

from joinsketch.functions import metrics

from . import oracle as O
from .registry import query
from .workloads import STARS, estimates


def _rounded(df, names):
    return df.select(*[F.round(c, 9).alias(c) if c in names else F.col(c) for c in df.columns])


BOX = ["q1", "q_median", "q3", "q_p95", "q_max"]


def _box(w, selective: bool):
    def run(spark, sf):
        rows = estimates(w, spark, sf)
        rows = rows.filter("sel1 < 0.5") if selective else rows
        boxed = metrics.box(rows, ["estimator"])
        return _rounded(boxed, [*BOX, "whisker_low", "whisker_high"])

    return run


def _box_sql(cte: str, where: str) -> str:
    e = f"(SELECT estimator, q_error AS q FROM errors WHERE {where})"
    p = lambda x: f"quantile_cont(q, {x})"
    return f"""WITH {cte}, e AS MATERIALIZED (SELECT * FROM {e}),
b AS (SELECT estimator, count(*) AS queries, {p(0.25)} AS q1, {p(0.5)} AS q_median, {p(0.75)} AS q3, {p(0.95)} AS q_p95, max(q) AS q_max FROM e GROUP BY 1)
SELECT estimator, queries, round(q1, 9) AS q1, round(q_median, 9) AS q_median, round(q3, 9) AS q3, round(q_p95, 9) AS q_p95, round(q_max, 9) AS q_max,
  round(min(q) FILTER (WHERE q BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1)), 9) AS whisker_low, round(max(q) FILTER (WHERE q BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1)), 9) AS whisker_high,
  count(*) FILTER (WHERE NOT q BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1)) AS outliers
FROM e JOIN b USING (estimator) GROUP BY ALL"""


for _name, _w in STARS.items():
    _cte = O.star(_w.sql["fact"], _w.sql["d1"], _w.sql["d2"], _w.sql["cut1"], _w.sql["cut2"], _w.sql["cond1"], _w.sql["cond2"], _w.k, _w.tiles)
    query(f"{_name}_estimates", f"WITH {_cte} SELECT * FROM errors")(lambda spark, sf, w=_w: estimates(w, spark, sf))
    query(f"{_name}_box", _box_sql(_cte, "TRUE"))(_box(_w, False))
    if _name in ("ex2_paper_size", "star_band", "star_part_supp", "star_cust_part"):
        query(f"{_name}_box_selective", _box_sql(_cte, "sel1 < 0.5"))(_box(_w, True))
        _r = "log2(CASE WHEN size_estimate > 0 THEN size_estimate END / true_size)"
        query(
            f"{_name}_scatter",
            f"WITH {_cte} SELECT estimator, count(*) AS queries, round(corr(size_estimate, true_size::DOUBLE), 9) AS correlation, round(avg({_r}), 9) AS mean_log2_ratio, round(stddev_samp({_r}), 9) AS sd_log2_ratio FROM errors GROUP BY 1",
        )(lambda spark, sf, w=_w: _rounded(metrics.scatter(estimates(w, spark, sf), ["estimator"]), ["correlation", "mean_log2_ratio", "sd_log2_ratio"]))
