"""Readers of the given tables, and round trips through other formats."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One table; Parquet timestamps without zone are read as such."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A new folder for files that a query writes and reads: the shared one, or a temporary one in local sessions that name none."""
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not shared:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a shared folder")
        shared = tempfile.mkdtemp()
    return f"{shared.rstrip('/')}/op-{uuid.uuid4().hex}"


def band(left: DataFrame, a: str, right: DataFrame, b: str, slope: int, width: int) -> DataFrame:
    """Pairs (a, b) with |slope * a - b| <= width, as an equi-join on the values in reach: no product of the tables."""
    reach = F.explode(F.sequence(slope * F.col(a) - width, slope * F.col(a) + width))
    return left.select(F.col(a).alias("a"), reach.alias("b")).join(right.select(F.col(b).alias("b")), "b").select("a", "b")
