"""The estimators as user functions: pandas UDF, grouped pandas aggregate, table function, SQL functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .hashing import UNIT


def distinct_udf():
    """Distinct estimate of packed entries (array<struct<h, mult>>)."""

    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for entries in batches:
            yield entries.map(_distinct)

    return F.pandas_udf(run, "double", F.PandasUDFType.SCALAR_ITER)


def _distinct(entries) -> float:
    n = len(entries)
    p = sum(e["mult"] > 0 for e in entries)
    return 0.0 if n == 0 else p / n * (n - 1) / ((max(e["h"] for e in entries) + 1) / UNIT)


def bottomk_udaf(k: int):
    """Bottom-k hashes of a group's hash column; a group's distinct hashes must fit one task."""

    def run(h: pd.Series) -> list:
        return h.dropna().drop_duplicates().nsmallest(k).astype("int64").tolist()

    return F.pandas_udf(run, "array<bigint>", F.PandasUDFType.GROUPED_AGG)


def unpack_udtf():
    """Table function: rows (h, mult) of packed entries."""

    class Unpack:
        def eval(self, entries):
            for e in entries or []:
                yield e["h"], e["mult"]

    return F.udtf(Unpack, returnType="h bigint, mult bigint")


def register_sql(spark: SparkSession) -> None:
    """SQL functions js_hash(text) and js_q_error(estimate, truth), inlined by the optimiser."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION js_hash(v STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(v), 1, 13), 16, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION js_q_error(e DOUBLE, t DOUBLE) RETURNS DOUBLE RETURN CASE WHEN e <= 0 OR t <= 0 THEN double('Infinity') ELSE greatest(e / t, t / e) END")
