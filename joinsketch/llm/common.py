"""Helpers that every operator of this subpackage shares."""

from __future__ import annotations

import gc
import os
import sys
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: ASCII white space: the characters that end a word in every contract of this subpackage.
WORD_GAP = "[\\x20\\x09-\\x0D]+"

_shipped: set[str] = set()


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fresh(df: DataFrame, *stems: str) -> list[str]:
    """Column names built from the stems that clash with no column of df (Spark compares names without case)."""
    taken = {c.lower() for c in df.columns}
    out = []
    for stem in stems:
        name = stem
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def col(name: str) -> Column:
    """A column by its exact name, dots and spaces included."""
    return F.col("`" + name.replace("`", "``") + "`")


def let(value: Column, body) -> Column:
    """body(value) with value computed once per row, also where body's lambdas use it for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder the cluster names; a temporary one only for local sessions that name none."""
    sc = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None)
    if sc.getCheckpointDir() is None:
        if named is None:
            if not sc.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
            named = tempfile.mkdtemp(prefix="spark-checkpoint-")
        sc.setCheckpointDir(named)
    return named or sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """df, computed once and kept in the checkpoint folder: lost executors cost no recomputation of what is above."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """df as a table in the checkpoint folder: like cut(), but compressed, and read column by column. For rows with texts.

    Column names may be any: they are numbered in the file.
    """
    path = f"{checkpoint_dir(df.sparkSession).rstrip('/')}/rows-{uuid.uuid4().hex}"
    df.toDF(*[f"c{i}" for i in range(len(df.columns))]).write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(T.StructType([T.StructField(f"c{i}", f.dataType) for i, f in enumerate(df.schema)])).parquet(path).toDF(*df.columns)


def release(spark: SparkSession) -> None:
    """Lets the driver find the frames that nothing refers to any more, so that Spark removes the shuffle files of finished steps now."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


#: Rows of a few numbers up to which a table is sent to every task instead of moving wide rows to it.
SMALL = 500_000


def light(df: DataFrame) -> DataFrame:
    """df, a checkpointed table of a few numbers a row, broadcast if a count shows that it is small; joins give the same rows either way."""
    return F.broadcast(df) if df.limit(SMALL + 1).count() <= SMALL else df


def ship(spark: SparkSession) -> None:
    """Lets Python workers import this package where neither PYTHONPATH nor the working folder holds it."""
    root = Path(__file__).resolve().parents[2]
    sc = spark.sparkContext
    on_path = {os.path.realpath(p) for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p}
    if str(root) in on_path or (sc.master.startswith("local[") and os.path.realpath(os.getcwd()) == str(root)):
        return
    if sc.applicationId in _shipped:
        return
    package = root / __name__.split(".")[0]
    path = Path(tempfile.mkdtemp(prefix="ship-")) / f"{package.name}.zip"
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(package.rglob("*.py")):
            z.write(f, f.relative_to(root))
    sc.addPyFile(str(path.resolve()))
    _shipped.add(sc.applicationId)


def worker_state(name: str, make):
    """make() once per Python worker process; workers are reused by many tasks."""
    store = sys.modules[__name__].__dict__.setdefault("_states", {})
    if name not in store:
        store[name] = make()
    return store[name]
