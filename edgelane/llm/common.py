"""Helpers that the training-data operators share."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgelane.plans.scratch import fresh, settle

__all__ = ["ROW", "WORD", "fresh", "key_text", "n_words", "numbered", "pick_name", "repeated", "row_keyed", "settle", "sliced", "spared", "table"]

#: A word: a run of anything but the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def key_text(col: str | Column) -> Column:
    """A key as text; NULL gets a text of its own that no number or plain word has."""
    c = F.col(col) if isinstance(col, str) else col
    return F.coalesce(c.cast("string"), F.lit("\u0000null"))


def n_words(col: str | Column) -> Column:
    """Words in a text, NULL and empty texts have none; stays in the JVM."""
    c = F.col(col) if isinstance(col, str) else col
    return F.coalesce(F.regexp_count(c, F.lit(WORD)), F.lit(0)).cast("long")


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 500) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches: what a worker unpacks at once stays small."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def pick_name(df: DataFrame, wanted: str) -> str:
    """``wanted``, or the first ``wanted_k`` that no column of ``df`` has."""
    taken, name, k = {c.lower() for c in df.columns}, wanted, 0
    while name.lower() in taken:
        k += 1
        name = f"{wanted}_{k}"
    return name


#: Repeats of a row that are listed at once.
REPEATS = 10_000


def repeated(df: DataFrame, n: str, at: str) -> DataFrame:
    """``df`` with ``n`` rows for each, numbered by ``at`` from 0. Numbers are listed by
    chunks, so that no row holds a list as long as its repeats."""
    first, m = F.col(at) * REPEATS, F.col(n)
    df = df.withColumn(at, F.explode(F.sequence(F.lit(0).cast("long"), F.floor((m - 1) / REPEATS).cast("long"))))
    return df.withColumn(at, F.explode(F.sequence(first, F.least(first + REPEATS, m) - 1)))


def numbered(df: DataFrame, order: list[Column], name: str) -> DataFrame:
    """``df`` with ``name``, its rows' places from 1 in the ``order``. Ranges of rows are
    numbered by themselves, after as many as the ranges before them have; only the ranges'
    counts meet in one task."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = df.repartitionByRange(n, *order).withColumn("_part", F.spark_partition_id())
    rows = settle(rows, "ranges")
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    parts = rows.groupBy("_part").agg(F.count(F.lit(1)).alias("_m"))
    parts = parts.select("_part", F.coalesce(F.sum("_m").over(before), F.lit(0)).alias("_from"))
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    rows = rows.withColumn(name, place).join(F.broadcast(parts), "_part")
    return rows.withColumn(name, F.col(name) + F.col("_from")).drop("_part", "_from")


ROW = ["_el_file", "_el_at"]


def spared(df: DataFrame, names: list[str]) -> DataFrame:
    """``df`` with columns of these names under others; ``toDF`` gives their own back."""
    taken = {n.lower() for n in names}
    return df.toDF(*[pick_name(df, f"{c}_own") if c.lower() in taken else c for c in df.columns])


def row_keyed(df: DataFrame) -> DataFrame:
    """``df`` with the columns ``ROW``, which name its file and its place there. They tell
    repeated rows apart and are the same in every scan, after a lost task too. What isn't
    read straight from files is written first.
    """
    place = [F.xxhash64("_metadata.file_path").alias(ROW[0]), F.col("_metadata.row_index").alias(ROW[1])]
    try:
        return df.select("*", *place)
    except AnalysisException:
        return settle(df, "rows").select("*", *place)
