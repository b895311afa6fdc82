"""Functions in Python where a user wants them; each has a twin of built-in functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, StringType, StructField, StructType


@pandas_udf(DoubleType())
def dot_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """Dot product of two vectors, a batch at a time."""
    return pd.Series([float(np.dot(np.asarray(x, dtype=float), np.asarray(y, dtype=float))) for x, y in zip(a, b, strict=True)])


def dot(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, v: s + v)


@pandas_udf(ArrayType(DoubleType()))
def vector_sum_udaf(v: pd.Series) -> np.ndarray:
    """Sum of the vectors of a group."""
    return np.sum(np.stack([np.asarray(x, dtype=float) for x in v]), axis=0)


def vector_sum(df: DataFrame, key: str, vector: str) -> DataFrame:
    """(key, pos, total): the same by built-in functions, a row for each position."""
    return df.select(key, F.posexplode(vector).alias("pos", "x")).groupBy(key, "pos").agg(F.sum(F.col("x").cast("double")).alias("total"))


@udtf(returnType=StructType([StructField("href", StringType())]))
class LinksOf:
    """A row for each link of a page."""

    def eval(self, html: str):
        import re

        for href in re.findall('href="([^"]*)"', html or ""):
            yield (href,)


def links(html: str | Column) -> Column:
    return F.regexp_extract_all(html, F.lit('href="([^"]*)"'), F.lit(1))
