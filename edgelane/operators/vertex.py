"""Vertex programs in supersteps: messages along edges, combined, applied."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgelane.operators.graph import Graph, degrees
from edgelane.plans.iterate import RunLog, phase_of
from edgelane.plans.scratch import settle


@dataclass(frozen=True)
class Program:
    """``init`` gives a vertex's value from id; ``message`` what it sends along an edge, from
    value and degree (and w, if edges have it); ``combine`` aggregates the messages m of a
    target; ``apply`` the new value from value and m, NULL without messages. A vertex sends
    if it is active: always, or after its value changed."""

    init: Column
    message: Column
    combine: Callable[[Column], Column]
    apply: Column
    always_active: bool = False
    first_active: Column | None = None


def superstep(g: Graph, state: DataFrame, program: Program, combine: bool = True, phases: int = 1) -> DataFrame:
    """State (id, value, degree, active) after one superstep. With ``phases`` the senders take
    turns, and what targets have combined so far is all that stays between turns."""
    parts = None
    for p in range(phases):
        senders = state.where("active") if phases == 1 else state.where(F.col("active") & (phase_of("id", phases) == p))
        sent = g.edges.join(senders.withColumnRenamed("id", "src"), "src")
        sent = sent.select(F.col("dst").alias("id"), program.message.alias("m")).where("m is not null")
        if not combine:
            # Every message crosses the network by itself.
            sent = sent.repartition("id")
        got = sent.groupBy("id").agg(program.combine(F.col("m")).alias("m"))
        got = settle(got, "messages") if phases > 1 else got
        parts = got if parts is None else parts.unionByName(got)
    if phases > 1:
        parts = parts.groupBy("id").agg(program.combine(F.col("m")).alias("m"))
    new = state.join(parts, "id", "left").withColumn("_new", program.apply)
    changed = ~F.col("_new").eqNullSafe(F.col("value"))
    return new.select("id", F.col("_new").alias("value"), "degree", (F.lit(True) if program.always_active else changed).alias("active"))


def run(g: Graph, program: Program, max_steps: int, *, combine: bool = True, phases: int = 1, log: RunLog | None = None) -> DataFrame:
    """(id, value) after ``max_steps`` supersteps, or when no vertex is active any more."""
    state = degrees(g, "out").withColumn("value", program.init)
    active = F.lit(True) if program.first_active is None else program.first_active
    state = settle(state.select("id", "value", "degree", active.alias("active")))
    for t in range(max_steps):
        state = settle(superstep(g, state, program, combine, phases))
        if log is not None:
            log.add(t, "active", state.where("active").count())
        if not program.always_active and state.where("active").limit(1).count() == 0:
            break
    return state.select("id", "value")


def rank_program(jump: float = 0.3, init: float = 1.0) -> Program:
    return Program(
        init=F.lit(float(init)),
        message=F.try_divide("value", "degree"),
        combine=F.sum,
        apply=F.lit(float(jump)) + F.lit(1.0 - jump) * F.coalesce("m", F.lit(0.0)),
        always_active=True,
    )


def hop_program(sources: list[int]) -> Program:
    """Distances; NULL where no source reaches."""
    at_source = F.col("id").isin(sources)
    return Program(
        init=F.when(at_source, F.lit(0)),
        message=F.col("value") + 1,
        combine=F.min,
        apply=F.least("value", "m"),
        first_active=at_source,
    )
