"""Streams: state that survives a restart, batches seen twice, late rows, sinks."""

import os
import time
from datetime import datetime

import pyarrow as pa
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from joinsketch.operators import bottomk
from joinsketch.operators.pairgrid import build_lossless
from joinsketch.streaming.streams import RunningGrid, RunningSketch, each_batch, to_table

SCHEMA = "k bigint, v bigint, ts timestamp"


def put(folder, rows):
    """One more file of the stream."""
    os.makedirs(folder, exist_ok=True)
    columns = zip(*rows, strict=True)
    types = (pa.int64(), pa.int64(), pa.timestamp("us", "UTC"))
    pq.write_table(pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=["k", "v", "ts"]), f"{folder}/{len(os.listdir(folder))}.parquet")
    time.sleep(0.01)


def source(spark, folder):
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(folder)


def rows(at, n, day=1):
    return [(i % 37, i % 5, datetime(2024, 1, day, i % 24)) for i in range(at, at + n)]


def listed(df):
    return sorted(map(tuple, df.collect()))


def test_state_goes_on_after_a_restart(spark, tmp_path):
    data, state, grid_state = str(tmp_path / "in"), str(tmp_path / "state"), str(tmp_path / "grid")
    limits = (2**51, 2**52)
    for part in range(3):
        put(data, rows(part * 40, 40))
        put(data, rows(part * 11, 7))
        # new objects each time: what they know comes from the folder
        each_batch(source(spark, data), RunningSketch(spark, "k", 9, folder=state), f"{state}/stream")
        each_batch(source(spark, data), RunningGrid(spark, "k", "v", *limits, "a|", "b|", folder=grid_state), f"{grid_state}/stream")
    whole = spark.read.schema(SCHEMA).parquet(data)
    again = RunningSketch(spark, "k", 9, folder=state)
    assert again.state.done == 5
    again(whole, 5)  # seen before
    assert listed(again.sketch.rows) == listed(bottomk.build(whole, "k", 9).rows.select("h", "mult"))
    grid = RunningGrid(spark, "k", "v", *limits, "a|", "b|", folder=grid_state).grid
    assert listed(grid.rows) == listed(build_lossless(whole, "k", "v", *limits, "a|", "b|").rows.select("ha", "hb", "cnt"))
    with pytest.raises(ValueError):
        again(whole, 9)


def test_a_torn_batch_leaves_the_one_before(spark, tmp_path):
    """Rows of a batch whose number was never written do not count."""
    running = RunningSketch(spark, "k", 5, folder=str(tmp_path / "s"))
    first, second = (spark.createDataFrame(rows(at, 20), SCHEMA) for at in (0, 20))
    running(first, 0)
    before = listed(running.sketch.rows)
    spark.createDataFrame([(1, 1)], "h bigint, mult bigint").write.parquet(str(tmp_path / "s/1/rows"))
    again = RunningSketch(spark, "k", 5, folder=str(tmp_path / "s"))
    assert again.state.done == 0 and listed(again.sketch.rows) == before
    again(second, 1)
    assert listed(again.sketch.rows) == listed(bottomk.build(first.unionByName(second), "k", 5).rows.select("h", "mult"))


def test_late_rows_are_dropped(spark, tmp_path):
    data = str(tmp_path / "in")
    put(data, rows(0, 24))
    put(data, rows(0, 24, day=5))  # the watermark passes the end of the first day
    put(data, rows(0, 24, day=9))  # a batch is held against the watermark before the last
    put(data, rows(0, 10))  # late
    put(data, rows(0, 24, day=12))
    w = source(spark, data).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    got = to_table(w.select(F.dayofmonth("w.start").alias("day"), "n"), "append")
    assert listed(got) == [(1, 24), (5, 24), (9, 24)]


def test_sinks_of_all_modes(spark, tmp_path):
    data = str(tmp_path / "in")
    for day in (1, 2, 3):
        put(data, rows(0, 30, day))
    counts = source(spark, data).groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    assert listed(to_table(counts, "complete")) == [(v, 18) for v in range(5)]
    assert listed(to_table(counts, "update").groupBy("v").agg(F.max("n"))) == [(v, 18) for v in range(5)]
    assert to_table(source(spark, data).select("k"), "append").count() == 90
