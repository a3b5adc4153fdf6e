"""Saved synopses: sketches and grids as Parquet with their metadata, for sessions that never read the fact table."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joinsketch.operators.bottomk import Sketch
from joinsketch.operators.pairgrid import Grid
from joinsketch.operators.starjoin import FactSynopsis


def _save(rows: DataFrame, meta: dict, path: str) -> None:
    """The rows, and the metadata as a table of one row beside them, so that an empty synopsis keeps its shape."""
    rows.write.mode("overwrite").parquet(f"{path}/rows")
    rows.sparkSession.range(1).select(F.lit(json.dumps(meta)).alias("meta")).coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def _load(spark: SparkSession, path: str) -> tuple[DataFrame, dict]:
    return spark.read.parquet(f"{path}/rows"), json.loads(spark.read.parquet(f"{path}/meta").first()[0])


def save_sketch(s: Sketch, path: str) -> None:
    _save(s.rows.coalesce(1), {"k": s.k, "salt": s.salt, "family": s.family, "complete": s.complete}, path)


def load_sketch(spark: SparkSession, path: str) -> Sketch:
    rows, meta = _load(spark, path)
    return Sketch(rows, **meta)


def save_grid(g: Grid, path: str) -> None:
    _save(g.rows, {"limit_a": g.limit_a, "limit_b": g.limit_b, "m": g.m, "n": g.n, "bits": g.bits, "probes": g.probes}, path)


def load_grid(spark: SparkSession, path: str) -> Grid:
    rows, meta = _load(spark, path)
    return Grid(rows, **meta)


def save_synopsis(s: FactSynopsis, path: str) -> None:
    """Both sketches and the grid: what is computed once per fact table."""
    save_sketch(s.a, f"{path}/a")
    save_sketch(s.b, f"{path}/b")
    save_grid(s.grid, f"{path}/grid")


def load_synopsis(spark: SparkSession, path: str) -> FactSynopsis:
    return FactSynopsis(load_sketch(spark, f"{path}/a"), load_sketch(spark, f"{path}/b"), load_grid(spark, f"{path}/grid"))


def saved(s: FactSynopsis, path: str) -> FactSynopsis:
    """The synopsis, saved and loaded: estimates from it read the saved rows and not the fact."""
    save_synopsis(s, path)
    return load_synopsis(s.a.rows.sparkSession, path)
