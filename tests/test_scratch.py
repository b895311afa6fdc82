"""The shared folder: what is written there, and how it goes."""

import os

from edgelane.plans import planner, scratch
from pyspark.sql import functions as F


def test_written_frames_and_placed_tables(spark):
    df = spark.range(100).withColumn("k", F.col("id") % 7)
    back = scratch.settle(df, "test")
    assert back.dtypes == df.dtypes and back.count() == 100
    assert scratch.root(spark) in back.inputFiles()[0]
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = scratch.place(df, "k", "test")
    assert planner.exchange_count(placed.groupBy("k").count()) == 0
    assert placed.groupBy("k").count().count() == 7 and n > 0
    empty = scratch.settle(df.limit(0), "none")
    assert empty.count() == 0 and empty.columns == df.columns


def test_purge_is_of_this_application_only(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(scratch, "root", lambda _: str(tmp_path))
    os.makedirs(tmp_path / "another-application")
    scratch.settle(spark.range(3), "a")
    scratch.place(spark.range(3), "id", "b")
    assert scratch.purge(spark) >= 1
    assert os.listdir(tmp_path) == ["another-application"]
