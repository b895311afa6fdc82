"""Sparse matrices and vectors over semirings, as (i, j, x) and (i, x) frames."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Ring:
    """``add`` makes an aggregate of a column, ``mul`` a column of two."""

    name: str
    add: Callable[[Column], Column]
    mul: Callable[[Column, Column], Column]


PLUS_TIMES = Ring("plus-times", F.sum, lambda x, y: x * y)
MIN_PLUS = Ring("min-plus", F.min, lambda x, y: x + y)
OR_AND = Ring("or-and", F.max, F.least)
#: Counts positions that meet, whatever their values.
PLUS_PAIR = Ring("plus-pair", F.sum, lambda x, y: F.lit(1).cast("bigint"))


def matrix(edges: DataFrame, value: Column | None = None) -> DataFrame:
    """(i, j, x) of a graph's edges; entries are 1 unless given."""
    x = F.lit(1).cast("bigint") if value is None else value
    return edges.select(F.col("src").alias("i"), F.col("dst").alias("j"), x.alias("x"))


def transpose(a: DataFrame) -> DataFrame:
    return a.select(F.col("j").alias("i"), F.col("i").alias("j"), "x")


def spmv(a: DataFrame, v: DataFrame, ring: Ring = PLUS_TIMES) -> DataFrame:
    """(i, x): row sums of a * v; rows without entries are absent."""
    right = v.select(F.col("i").alias("j"), F.col("x").alias("_v"))
    return a.join(right, "j").groupBy("i").agg(ring.add(ring.mul(F.col("x"), F.col("_v"))).alias("x"))


def spmm(a: DataFrame, b: DataFrame, ring: Ring = PLUS_TIMES) -> DataFrame:
    """(i, k, x) of a times several vectors b (i, k, x), one for each k."""
    right = b.select(F.col("i").alias("j"), "k", F.col("x").alias("_v"))
    return a.join(right, "j").groupBy("i", "k").agg(ring.add(ring.mul(F.col("x"), F.col("_v"))).alias("x"))


def spgemm(a: DataFrame, b: DataFrame, ring: Ring = PLUS_TIMES) -> DataFrame:
    """(i, j, x) of a times b."""
    left = a.select("i", F.col("j").alias("m"), F.col("x").alias("_a"))
    right = b.select(F.col("i").alias("m"), "j", F.col("x").alias("_b"))
    return left.join(right, "m").groupBy("i", "j").agg(ring.add(ring.mul(F.col("_a"), F.col("_b"))).alias("x"))


def mask(a: DataFrame, by: DataFrame) -> DataFrame:
    """The entries of ``a`` where ``by`` has one."""
    return a.join(by.select("i", "j"), ["i", "j"], "left_semi")


def masked_product(a: DataFrame, b: DataFrame, by: DataFrame) -> DataFrame:
    """(i, j) once for each path, only where ``by`` has an entry: the product and its mask in
    one pipeline, without the product's own aggregate."""
    left = a.select("i", F.col("j").alias("m"))
    right = b.select(F.col("i").alias("m"), "j")
    return left.join(right, "m").select("i", "j").join(by.select("i", "j"), ["i", "j"], "left_semi")
