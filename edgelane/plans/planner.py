"""Rewrites that Catalyst lacks, and a look at its plans."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of a frontier or state that a join may broadcast.
BROADCAST_BYTES = 64 << 20


def choose_form(*, shared_memory: bool, n_edges: int, has_adjacency: bool = False) -> str:
    """Pull where the ranks needn't travel or in-neighbours are already rows, else push, which
    moves one sum for each target and part."""
    if shared_memory and n_edges < 10_000_000:
        return "pull"
    return "pull" if has_adjacency else "push"


def small_side(df: DataFrame, row_bytes: int, n_rows: int) -> DataFrame:
    """Marks a side for broadcast if its known rows are few enough."""
    return F.broadcast(df) if n_rows * row_bytes <= BROADCAST_BYTES else df


def fuse_masked_product(a: DataFrame, b: DataFrame, by: DataFrame) -> DataFrame:
    """Paths through a and b that ``by`` closes, without the product as a table of its own."""
    from edgelane.operators.semiring import masked_product

    return masked_product(a, b, by)


def salt_hubs(left: DataFrame, right: DataFrame, key: str, hubs: DataFrame, salts: int) -> DataFrame:
    """left join right on ``key`` with the rows of ``hubs`` (key) dealt to ``salts`` tasks on the
    left and copied to each on the right; rows of other keys go as they are."""
    mark = hubs.select(key).distinct().withColumn("_hub", F.lit(True))
    salt = F.when(F.col("_hub"), F.pmod(F.xxhash64(*[F.col(c) for c in left.columns if c != key], F.lit(1)), F.lit(salts)).cast("int")).otherwise(0)
    l = left.join(mark, key, "left").withColumn("_salt", salt).drop("_hub")  # noqa: E741
    r = right.join(mark, key, "left")
    copies = F.when(F.col("_hub"), F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))
    r = r.withColumn("_salt", F.explode(copies)).drop("_hub")
    return l.join(r, [key, "_salt"]).drop("_salt")


def _plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def initial_plan(df: DataFrame) -> str:
    """The physical plan before it runs, without the plans behind cached tables."""
    text = _plan(df)
    return text.split("+- == Initial Plan ==")[-1]


def exchange_count(df: DataFrame) -> int:
    """Shuffles in the plan of a frame."""
    return len(re.findall(r"^[\s:+\-|*()\d]*Exchange (?:hash|range|round|Single)", initial_plan(df), re.M))


def has_node(df: DataFrame, name: str) -> bool:
    return re.search(rf"\b{name}\b", initial_plan(df)) is not None


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]*)\]", _plan(df))


def read_schemas(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (struct<[^\n]*)", _plan(df))
