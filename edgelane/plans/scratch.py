"""Where intermediate results go: a folder that driver and executors share."""

from __future__ import annotations

import atexit
import functools
import os
import shutil
import uuid

from pyspark.sql import DataFrame, SparkSession

_FALLBACK_ROOT = "/tmp/checkpoints/edgelane"


def root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` where the session names it; where not, a folder of our own, but
    only if driver and executors are one process."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        _leave_nothing(_FALLBACK_ROOT, spark.sparkContext.applicationId)
    if not named and spark.sparkContext.master.split("[")[0] != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    return named or _FALLBACK_ROOT


@functools.cache
def _leave_nothing(folder: str, application: str) -> None:
    """At the end of this process the fallback folder loses what the application put there."""

    def clean() -> None:
        for name in os.listdir(folder) if os.path.isdir(folder) else []:
            if name.startswith(application):
                shutil.rmtree(os.path.join(folder, name), ignore_errors=True)

    atexit.register(clean)


def fresh(spark: SparkSession, label: str) -> str:
    """A path of the application's own in the shared folder, new at each call."""
    return f"{root(spark)}/{spark.sparkContext.applicationId}-{label}-{uuid.uuid4().hex}"


def place(df: DataFrame, by: str | list[str], label: str = "placed", n: int | None = None) -> DataFrame:
    """Writes ``df`` to the shared folder as a table of ``n`` buckets by ``by``, as many as an
    exchange has partitions: later joins on ``by`` don't move it, in any number of steps."""
    by = [by] if isinstance(by, str) else by
    spark = df.sparkSession
    n = n or int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"el_{label}_{uuid.uuid4().hex[:12]}"
    path = f"{root(spark)}/{spark.sparkContext.applicationId}-{name}"
    # One task writes a bucket, so a bucket is one file.
    out = df.repartition(n, *by).write.option("path", path).bucketBy(n, *by).sortBy(*by)
    out.saveAsTable(name)
    return spark.table(name)


def settle(df: DataFrame, label: str = "state", by: str | None = None) -> DataFrame:
    """Writes ``df`` to the shared folder, in folders by ``by``, and reads it back: the lineage is
    cut, and what a lost executor held is read again instead of made again."""
    spark = df.sparkSession
    path = fresh(spark, label)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def purge(spark: SparkSession) -> int:
    """Deletes what this application has put into the shared folder, and its placed tables;
    returns how many entries that were. Call it when no frame made so far is needed again."""
    for t in spark.catalog.listTables():
        if t.name.startswith("el_") and not t.isTemporary:
            spark.sql(f"DROP TABLE IF EXISTS {t.name}")
    jvm = spark.sparkContext._jvm
    folder = jvm.org.apache.hadoop.fs.Path(root(spark))
    fs = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(folder):
        return 0
    own = [s.getPath() for s in fs.listStatus(folder) if s.getPath().getName().startswith(spark.sparkContext.applicationId)]
    return sum(bool(fs.delete(p, True)) for p in own)
