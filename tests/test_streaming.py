"""Streams: results in shared files instead of the driver's memory, and what they give."""

from pathlib import Path
from urllib.parse import urlparse

import pytest
from pyspark.sql import functions as F

from inferguard.plans import queries
from inferguard.streaming import frozen

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("name", ["st_frozen", "st_session_support", "st_window_support", "st_sliding_support"])
def test_no_stream_result_in_the_driver(spark, name):
    got = queries.REGISTRY[name](spark, SF)
    assert not spark.catalog.tableExists(name)
    assert all(name in f for f in got.inputFiles()) and got.inputFiles()


@pytest.mark.parametrize("name", ["st_session_support", "st_window_support", "st_sliding_support"])
def test_no_stream_state_on_the_heap(spark, name):
    own = {k: spark.conf.get(k, None) for k in frozen.STATE}
    got = queries.REGISTRY[name](spark, SF)
    folder = Path(urlparse(got.inputFiles()[0]).path.partition("/rows/")[0])
    kinds = {f.suffix for f in folder.glob("state/state/*/[0-9]*/**/*") if f.is_file() and not f.name.startswith(".")}
    assert ".changelog" in kinds and ".delta" not in kinds
    assert own == {k: spark.conf.get(k, None) for k in frozen.STATE}


@pytest.mark.parametrize("name", ["st_window_support", "st_sliding_support"])
def test_no_set_is_built_in_the_stream(spark, monkeypatch, name):
    plans, run = [], frozen.run_available

    def seen(stream, *more):
        plans.append(stream._jdf.queryExecution().logical().toString())
        return run(stream, *more)

    monkeypatch.setattr(frozen, "run_available", seen)
    queries.REGISTRY[name](spark, SF)
    assert len(plans) == 1 and "collect_" not in plans[0]


def test_few_stores_in_one_process(spark, tmp_path):
    own = spark.conf.get("spark.sql.shuffle.partitions")
    spark.createDataFrame([(k,) for k in range(99)], "item_id int").coalesce(1).write.parquet(str(tmp_path / "in"))
    rows = spark.readStream.schema("item_id int").parquet(str(tmp_path / "in"))
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "40")
        assert frozen.run_available(rows.dropDuplicates(), str(tmp_path / "out")).count() == 99
        assert spark.conf.get("spark.sql.shuffle.partitions") == "40"
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", own)
    assert len(list((tmp_path / "out/state/state/0").glob("[0-9]*"))) == 2 * spark.sparkContext.defaultParallelism


@pytest.mark.parametrize("slide, want", [(None, [(0, 1), (1, 2), (2, 1)]), ("1 day", [(0, 2), (1, 4), (2, 2)])])
def test_items_of_a_window_over_batches(spark, tmp_path, slide, want):
    batches = ([(7, "02 01", "b"), (7, "02 09", "b"), (8, "02 01", None)], [(7, "05 01", "b")], [(7, "02 20", "a"), (7, "02 21", "b"), (None, "02 01", "a")])
    for k, batch in enumerate(batches):
        df = spark.createDataFrame([(u, f"2024-01-{at}:00:00", e) for u, at, e in batch], "user_id long, ts string, event_type string")
        df.withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / f"in/part={k}"))
    rows = spark.readStream.schema("user_id long, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    stream = frozen.stream_items(rows, "2 days" if slide else "1 day", slide)
    sizes = frozen.basket_sizes(frozen.run_available(stream, str(tmp_path / "out")))
    assert rows_of(sizes.groupBy("n_items").count()) == want


def test_sessions_grow_over_batches(spark, tmp_path):
    for k, at in enumerate(("00:00", "09:00", "05:00", "20:00")):
        row = spark.createDataFrame([(7, f"2024-01-01 {at}:00", f"e{k}")], "user_id long, ts string, event_type string")
        row.withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rows = spark.readStream.schema("user_id long, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    df = frozen.stream_baskets(rows, "1 day", gap="6 hours", watermark="3650 days")
    got = frozen.run_available(df, str(tmp_path / "out"), "complete")
    assert rows_of(got.select("items")) == [(["e0", "e1", "e2"],), (["e3"],)]


def test_frozen_keeps_every_event(spark):
    events = spark.read.parquet(f"{SF}/events.parquet")
    want = events.groupBy(F.when(F.col("event_type") == "error", 0).otherwise(1).alias("n_items")).count()
    assert rows_of(queries.REGISTRY["st_frozen"](spark, SF)) == rows_of(want)


def test_several_batches(spark, tmp_path):
    for k in range(3):
        spark.createDataFrame([(k,), (7,)], "item_id int").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    rows = spark.readStream.schema("item_id int").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    assert rows_of(frozen.run_available(rows, str(tmp_path / "all"))) == [(0,), (1,), (2,), (7,), (7,), (7,)]
    items = rows.select(F.array("item_id").alias("items"), F.lit(1).alias("weight"))
    assert rows_of(frozen.run_available(frozen.running_support(items), str(tmp_path / "newest"), "complete")) == [(0, 1), (1, 1), (2, 1), (7, 3)]
    (tmp_path / "none").mkdir()
    nothing = spark.readStream.schema("item_id int").parquet(str(tmp_path / "none"))
    assert frozen.run_available(nothing, str(tmp_path / "empty")).count() == 0


def test_drift_says_when_no_rule_is_left(spark, tmp_path, monkeypatch):
    bad = spark.createDataFrame([([1, 2], 1)], "items array<int>, weight long")
    good = spark.createDataFrame([([2], 9)], "items array<int>, weight long")
    monitor = frozen.DriftMonitor(str(tmp_path), {1}, "0.4")
    monitor(bad, 0)
    assert monitor.n_rules == 1
    monitor(good, 1)
    assert monitor.n_rules == 0 and monitor.alerts == [(0, 1)]
    monkeypatch.setattr(frozen, "violations", lambda baskets, *_, **__: baskets.where("false"))
    assert rows_of(queries.REGISTRY["st_drift"](spark, SF)) == [(0,)]
