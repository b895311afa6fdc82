"""Edge and rating sources, each with its schema declared."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from edgelane.schema import EDGES


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", schema: StructType = EDGES, **options: str) -> DataFrame:
    """(src, dst) from Parquet, ORC, CSV or JSON; only the two columns are read."""
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema(schema)
    return reader.load(path).select(F.col(src).cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst"))


def read_adjacency_text(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """(src, dst) from lines "id neighbour neighbour ..."; blank lines give nothing."""
    parts = F.split(F.trim("value"), f"[{separator}\t]+")
    lines = spark.read.text(path).where(F.trim("value") != "").select(parts.alias("p"))
    edges = lines.select(F.col("p")[0].cast("bigint").alias("src"), F.explode(F.slice("p", 2, F.greatest(F.size("p") - 1, F.lit(0)))).alias("dst"))
    return edges.withColumn("dst", F.col("dst").cast("bigint"))
