"""The driver's loop that all iterative methods share."""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgelane.plans.scratch import settle
from edgelane.schema import RUN_LOG


@dataclass
class RunLog:
    """Seconds and measures of each iteration, on the driver; a few numbers a round."""

    algorithm: str = ""
    form: str = ""
    dataset: str = ""
    run: str = field(default_factory=lambda: uuid.uuid4().hex[:12])
    rows: list[tuple] = field(default_factory=list)

    def add(self, iteration: int | None, metric: str, value: float) -> None:
        self.rows.append((self.run, self.algorithm, self.form, self.dataset, iteration, metric, float(value)))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, RUN_LOG)

    def values(self, metric: str) -> list[float]:
        return [r[6] for r in self.rows if r[5] == metric]


class DidNotConverge(RuntimeError):
    pass


def loop(
    state: DataFrame,
    step: Callable[[DataFrame, int], DataFrame],
    *,
    max_iter: int,
    stop: Callable[[DataFrame, DataFrame], Column] | None = None,
    done: Callable[[float], bool] | None = None,
    settle_every: int = 5,
    log: RunLog | None = None,
    must_converge: bool = False,
) -> DataFrame:
    """``step`` up to ``max_iter`` times.

    With ``stop``, a function of (old, new) that gives a frame's aggregate of one number,
    each round is written and that number decides through ``done``; one row a round comes
    to the driver. Without it rounds are only planned, and the plan is cut by a written
    state every ``settle_every`` of them.
    """
    for t in range(max_iter):
        began = time.perf_counter()
        new = step(state, t)
        if stop is not None or (settle_every and (t + 1) % settle_every == 0 and t + 1 < max_iter):
            new = settle(new)
        value = None
        if stop is not None:
            value = stop(state, new).first()[0]
        state = new
        if log is not None:
            if stop is None:
                state = settle(state)
            log.add(t, "seconds", time.perf_counter() - began)
            if value is not None:
                log.add(t, "metric", value)
        if stop is not None and done is not None and done(value):
            return state
    if must_converge:
        raise DidNotConverge(f"not converged after {max_iter} iterations")
    return state


def phase_of(col: str | Column, phases: int) -> Column:
    """The mini-step that a vertex sends in."""
    return F.pmod(F.xxhash64(col), F.lit(phases))


def phased(phases: int, one: Callable[[Callable[[str], Column]], DataFrame]) -> DataFrame:
    """Runs ``one`` for each of ``phases`` subsets, each written before the next begins, so
    that only one subset's messages are in flight; returns all results together."""
    parts = None
    for p in range(phases):
        part = one(lambda col, p=p: phase_of(col, phases) == p)
        part = settle(part, "phase") if phases > 1 else part
        parts = part if parts is None else parts.unionByName(part)
    return parts
