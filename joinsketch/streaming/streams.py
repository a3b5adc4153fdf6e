"""Incremental sketches and windows over the events stream.

A file stream over the table runs to its end (availableNow). Sketches are merged per micro-batch: a hash that leaves
the bottom k never returns, so the counts of those kept are complete.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from joinsketch.functions.hashing import hash_col
from joinsketch.operators.bottomk import Sketch, build
from joinsketch.operators.pairgrid import Grid, build_lossless, merge
from joinsketch.operators.setops import union
from joinsketch.sources.tables import scratch


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """events as a stream with ts as a timestamp: watermarks take no timestamps without zone."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast(T.TimestampType()))


def _run(writer, folder: str) -> None:
    q = writer.option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
    try:
        q.awaitTermination()
    finally:
        q.stop()


def to_table(stream: DataFrame, mode: str) -> DataFrame:
    """Runs a stream to its end into files of the shared folder and returns them; no row passes the driver.

    append: all rows, each once (the file sink's own log). complete: those of the last batch. update: those of every
    batch, so that a key may have several; the caller keeps the last.
    """
    spark, folder = stream.sparkSession, scratch(stream.sparkSession)
    if mode == "append":
        _run(stream.writeStream.format("parquet").option("path", f"{folder}/rows").outputMode(mode), folder)
        return spark.read.schema(stream.schema).parquet(f"{folder}/rows")
    done: list[int] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")
        done.append(number)

    _run(stream.writeStream.foreachBatch(keep).outputMode(mode), folder)
    if not done:
        return spark.createDataFrame([], stream.schema)
    if mode == "complete":
        return spark.read.schema(stream.schema).parquet(f"{folder}/rows/batch={max(done)}")
    return spark.read.schema(stream.schema).parquet(f"{folder}/rows").select(*stream.columns)


def each_batch(stream: DataFrame, f: Callable[[DataFrame, int], None], folder: str | None = None) -> None:
    """f on every batch; with a folder, a later call goes on where the last one stopped."""
    _run(stream.writeStream.foreachBatch(f), folder or scratch(stream.sparkSession))


class _Slots:
    """The state after the last batch as files, in two places by turns.

    The number of a batch is written behind its rows: a crash in between leaves the state of the batch before.
    """

    def __init__(self, spark: SparkSession, folder: str | None, schema: str):
        self.spark, self.folder, self.schema, self.done = spark, folder or scratch(spark), schema, -1
        for slot in (0, 1):
            try:
                self.done = max(self.done, spark.read.parquet(f"{self.folder}/{slot}/number").first()[0])
            except AnalysisException as e:
                if e.getCondition() != "PATH_NOT_FOUND":
                    raise

    def rows(self) -> DataFrame:
        if self.done < 0:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).parquet(f"{self.folder}/{self.done % 2}/rows")

    def keep(self, rows: DataFrame, number: int) -> None:
        """rows may be computed from those of the batch before: these lie in the other place."""
        if number != self.done + 1:
            raise ValueError(f"batch {number} does not follow batch {self.done}")
        rows.write.mode("overwrite").parquet(f"{self.folder}/{number % 2}/rows")
        self.spark.range(1).select(F.lit(number)).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/{number % 2}/number")
        self.done = number


class RunningSketch:
    """Bottom-k sketch of a stream column, at most k rows between batches; a batch seen twice counts once.

    With a folder, another object with the same folder goes on from the last batch, after a restart as well.
    """

    def __init__(self, spark: SparkSession, column: str, k: int, salt: str = "", folder: str | None = None):
        self.column, self.k, self.salt = column, k, salt
        self.state = _Slots(spark, folder, "h bigint, mult bigint")

    @property
    def sketch(self) -> Sketch:
        return Sketch(self.state.rows(), self.k, self.salt)

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number > self.state.done:
            merged = union(self.sketch, build(batch, self.column, self.k, salt=self.salt))
            self.state.keep(merged.rows.select("h", "mult").coalesce(1), number)


class RunningGrid:
    """Lossless grid of a stream under fixed limits, kept in files; its size is that of the tracked pairs.

    A batch seen twice counts once; with a folder, another object goes on from the last batch.
    """

    def __init__(self, spark: SparkSession, a: str, b: str, limit_a: int, limit_b: int, salt_a: str, salt_b: str, folder: str | None = None):
        self.args, self.limits = (a, b, limit_a, limit_b, salt_a, salt_b), (limit_a, limit_b)
        self.state = _Slots(spark, folder, "ha bigint, hb bigint, cnt bigint")

    @property
    def grid(self) -> Grid:
        return Grid(self.state.rows(), *self.limits)

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number > self.state.done:
            self.state.keep(merge(self.grid, build_lossless(batch, *self.args)).rows.select("ha", "hb", "cnt"), number)


def hashes_by_window(stream: DataFrame, column: str, window: str, late: str) -> DataFrame:
    """(day, h, mult): complete counts per window; the cut to k is made when the result is read."""
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", window), hash_col(column).alias("h")).agg(F.count(F.lit(1)).alias("mult"))
    return w.select(F.col("window.start").alias("start"), "h", "mult")
