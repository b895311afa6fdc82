"""Schemas of what the engine keeps and of the tables it is fed."""

from __future__ import annotations

from pyspark.sql.types import ArrayType, BinaryType, DoubleType, IntegerType, LongType, StringType, StructField, StructType


def _struct(*fields: tuple) -> StructType:
    return StructType([StructField(n, t, null) for n, t, null in fields])


VERTICES = _struct(("id", LongType(), False))
EDGES = _struct(("src", LongType(), False), ("dst", LongType(), False))
WEIGHTED_EDGES = _struct(("src", LongType(), False), ("dst", LongType(), False), ("w", DoubleType(), False))
RATINGS = _struct(("u", LongType(), False), ("v", LongType(), False), ("r", DoubleType(), False))
ADJACENCY = _struct(("id", LongType(), False), ("nbrs", ArrayType(LongType(), False), False))
RANKS = _struct(("id", LongType(), False), ("rank", DoubleType(), False))
HOPS = _struct(("id", LongType(), False), ("dist", IntegerType(), True))
TALLY = _struct(("id", LongType(), False), ("n_triangles", LongType(), False))
FACTORS = _struct(("id", LongType(), False), ("f", ArrayType(DoubleType(), False), False))
BITMAP = _struct(("bucket", LongType(), False), ("bits", BinaryType(), False))
DICTIONARY = _struct(("id", LongType(), False), ("key", StringType(), False))
RUN_LOG = _struct(
    ("run", StringType(), False),
    ("algorithm", StringType(), False),
    ("form", StringType(), False),
    ("dataset", StringType(), False),
    ("iteration", IntegerType(), True),
    ("metric", StringType(), False),
    ("value", DoubleType(), False),
)
