"""Streams of events as edges: windows, sessions, duplicates, degrees, ranks."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from edgelane.operators.graph import from_edges
from edgelane.operators.pagerank import pagerank
from edgelane.plans.scratch import fresh

WATERMARK = "1 hour"


def edge_stream(spark: SparkSession, sf_dir: str, watermark: str = WATERMARK) -> DataFrame:
    """Events as a stream of (ts, src, dst, event_type, value): from a user to a key. Files
    hold timestamps without zone, which no watermark takes; they are read as UTC."""
    path = f"{sf_dir}/events.parquet"
    now = spark.read.parquet(path)
    reader = spark.readStream.schema(now.schema)
    if now.inputFiles()[0].endswith("/events.parquet"):  # one file: streams read folders
        e = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    else:
        e = reader.parquet(path)
    e = e.select(F.to_utc_timestamp(F.col("ts").cast("timestamp"), F.current_timezone()).alias("ts") if spark.conf.get("spark.sql.session.timeZone") != "UTC" else F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("bigint").alias("dst"), "event_type", "value")
    return e.withWatermark("ts", watermark)


def drain(df: DataFrame, mode: str, each: Callable[[DataFrame, int], None] | None = None, report: dict | None = None) -> DataFrame:
    """Runs a stream over all that is there now and gives the result as a frame: the last
    batch in complete mode, all batches in append mode. ``report`` gets the batches and the
    rows that came too late for their windows."""
    spark = df.sparkSession
    base = fresh(spark, "stream")

    def write(batch: DataFrame, n: int) -> None:
        if each is not None:
            each(batch, n)
        # A batch that is tried again overwrites what it wrote before.
        at = "0" if mode == "complete" else str(n)
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={at}")

    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/log").foreachBatch(write).trigger(availableNow=True).start()
    q.awaitTermination()
    if report is not None:
        seen = [p for p in q.recentProgress if p["stateOperators"]]
        report["batches"] = len(q.recentProgress)
        report["late_rows"] = sum(o["numRowsDroppedByWatermark"] for p in seen for o in p["stateOperators"])
    return spark.read.schema(df.schema).parquet(f"{base}/out").select(*df.columns)


def windows(stream: DataFrame, kind: str) -> DataFrame:
    """Counts by "tumbling" days and "sliding" days (each 12 hours) for each kind of event, or by
    "session" (two quiet hours end it) for each user."""
    if kind == "session":
        w, key = F.session_window("ts", "2 hours"), F.col("src").alias("key")
    else:
        w, key = F.window("ts", "1 day", *(["12 hours"] if kind == "sliding" else [])), F.col("event_type").alias("key")
    return stream.groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("n"))


def flat(df: DataFrame) -> DataFrame:
    """(window_start, key, n), seconds since 1970."""
    return df.select(F.unix_timestamp("w.start").cast("bigint").alias("window_start"), "key", "n")


def dedupe(stream: DataFrame) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(["src", "event_type"]).select("src", "event_type")


def degrees(stream: DataFrame) -> DataFrame:
    """(id, n): edges that left a user so far."""
    return stream.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("n"))


def stateful_degrees(stream: DataFrame) -> DataFrame:
    """(id, n) each time a user's degree changes, with the count as explicit state."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"id": [key[0]], "n": [n]})

    return stream.groupBy("src").applyInPandasWithState(step, "id bigint, n bigint", "n bigint", "update", GroupStateTimeout.NoTimeout)


class Ranker:
    """Ranks again after each batch, over all edges so far, which are kept as files."""

    def __init__(self, spark: SparkSession, steps: int = 5):
        self.spark, self.steps = spark, steps
        self.path = fresh(spark, "edges")
        self.ranks: DataFrame | None = None

    def __call__(self, batch: DataFrame, n: int) -> None:
        batch.select("src", "dst").write.mode("overwrite").parquet(f"{self.path}/batch={n}")
        edges = self.spark.read.schema("src bigint, dst bigint").parquet(self.path)
        self.ranks = pagerank(from_edges(edges.select("src", "dst").distinct()), max_iter=self.steps)
