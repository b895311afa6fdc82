"""Work lists: items of one level make those of the next."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.plans.iterate import RunLog
from edgelane.plans.scratch import settle


def levels(seed: DataFrame, expand: Callable[[DataFrame, int], DataFrame], *, max_levels: int = 10_000, log: RunLog | None = None) -> DataFrame:
    """(id, level): bulk-synchronous levels from ``seed`` (id). ``expand`` gives candidates
    (id) from a level; those that no level has seen are the next one."""
    level = settle(seed.select("id").distinct())
    seen = level.withColumn("level", F.lit(0))
    for t in range(1, max_levels + 1):
        new = settle(expand(level, t).select("id").distinct().join(seen, "id", "left_anti"))
        n = new.count()
        if log is not None:
            log.add(t, "items", n)
        if not n:
            break
        level = new
        seen = seen.unionByName(new.withColumn("level", F.lit(t)))
        if t % 10 == 0:
            seen = settle(seen)
    return seen


def prioritised(seed: DataFrame, relax: Callable[[DataFrame], DataFrame], *, width: float = 1.0, max_rounds: int = 10_000) -> DataFrame:
    """(id, value): least values with work taken in order of value ranges of ``width``.

    ``seed`` has (id, value); ``relax`` gives candidates of the same shape from items. All
    items of the lowest range are worked on together until it has none left, then the next.
    """
    best = settle(seed.select("id", "value", F.lit(True).alias("todo")))
    for _ in range(max_rounds):
        low = best.where("todo").agg(F.min("value")).first()[0]
        if low is None:
            break
        bound = (int(low // width) + 1) * width
        items = best.where(F.col("todo") & (F.col("value") < bound))
        new = relax(items.select("id", "value")).groupBy("id").agg(F.min("value").alias("_new"))
        best = best.join(new, "id", "full")
        better = F.col("_new").isNotNull() & (F.col("value").isNull() | (F.col("_new") < F.col("value")))
        worked = F.coalesce(F.col("todo") & (F.col("value") >= bound), F.lit(False))
        best = settle(best.select("id", F.when(better, F.col("_new")).otherwise(F.col("value")).alias("value"), (better | worked).alias("todo")))
    return best.select("id", "value")


def run(state: DataFrame, work: Callable[[DataFrame, DataFrame], DataFrame], *, rounds: int, log: RunLog | None = None) -> DataFrame:
    """``rounds`` of ``work`` (state, items), whose items are the state's active rows."""
    for t in range(rounds):
        state = settle(work(state, state.where("active")))
        if log is not None:
            log.add(t, "items", state.where("active").count())
    return state
