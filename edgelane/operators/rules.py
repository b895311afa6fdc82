"""Recursive rules with aggregates, as generated SQL over temporary views."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from edgelane.plans.scratch import settle


@dataclass(frozen=True)
class Rule:
    """``body`` is a SELECT over the named tables and {head}, the facts so far, that gives the
    columns ``key`` and ``value``; ``agg`` is sum, min, max or count."""

    body: str
    agg: str
    key: str = "id"
    value: str = "value"

    def text(self, **tables: str) -> str:
        """One application of the rule, aggregated by key."""
        body = self.body.format(**tables)
        expr = "count(*)" if self.agg == "count" else f"{self.agg}({self.value})"
        return f"SELECT {self.key}, {expr} AS {self.value} FROM ({body}) AS body GROUP BY {self.key}"


class _Views:
    """Temporary views under names of their own, dropped at the end."""

    def __init__(self, spark: SparkSession):
        self.spark, self.names = spark, []

    def add(self, df: DataFrame) -> str:
        name = f"el_{uuid.uuid4().hex[:10]}"
        df.createOrReplaceTempView(name)
        self.names.append(name)
        return name

    def __enter__(self) -> _Views:
        return self

    def __exit__(self, *_) -> None:
        for n in self.names:
            self.spark.catalog.dropTempView(n)


def evaluate(rules: list[tuple[str, Rule]], **tables: DataFrame) -> dict[str, DataFrame]:
    """A program without recursion: each rule makes the facts of its name, which later rules see
    beside ``tables``. Rules of one name add up their facts, by their aggregate."""
    out = dict(tables)
    with _Views(next(iter(tables.values())).sparkSession) as views:
        names = {k: views.add(v) for k, v in tables.items()}
        for name, rule in rules:
            facts = views.spark.sql(rule.text(**names))
            if name in out:
                both = views.add(out[name].unionByName(facts))
                agg = "sum" if rule.agg == "count" else rule.agg
                facts = views.spark.sql(f"SELECT {rule.key}, {agg}({rule.value}) AS {rule.value} FROM {both} GROUP BY {rule.key}")
            out[name] = facts
            names[name] = views.add(facts)
    return out


def fixpoint_sum(start: DataFrame, rule: Rule, steps: int, finish: str, **tables: DataFrame) -> DataFrame:
    """A rule whose facts are indexed by step: each step sums over the one before. ``finish``
    is a SELECT that makes the next facts from {new} and the tables."""
    with _Views(start.sparkSession) as views:
        names = {k: views.add(v) for k, v in tables.items()}
        facts = start
        for t in range(steps):
            head = views.add(facts)
            new = views.add(views.spark.sql(rule.text(head=head, **names)))
            facts = views.spark.sql(finish.format(new=new, **names))
            if (t + 1) % 5 == 0:
                facts = settle(facts)
        return facts


def fixpoint_min(start: DataFrame, rule: Rule, max_rounds: int = 10_000, semi_naive: bool = True, **tables: DataFrame) -> DataFrame:
    """Facts (key, value) with the least value, until a round improves none. Semi-naive rounds
    apply the rule to the facts that the last round improved, naive ones to all."""
    if rule.agg != "min":
        raise ValueError("only min may recur through its own aggregate here")
    k, v = rule.key, rule.value
    with _Views(start.sparkSession) as views:
        names = {n: views.add(t) for n, t in tables.items()}
        facts = delta = settle(start)
        for _ in range(max_rounds):
            new = views.spark.sql(rule.text(head=views.add(delta if semi_naive else facts), **names))
            old = facts.withColumnRenamed(v, "_old")
            delta = settle(new.join(old, k, "left").where(f"_old is null or {v} < _old").select(k, v))
            if delta.limit(1).count() == 0:
                break
            both = facts.unionByName(delta)
            facts = settle(both.groupBy(k).agg({v: "min"}).withColumnRenamed(f"min({v})", v).select(k, v))
        return facts


def recursive_min(start: DataFrame, edges: DataFrame, depth: int) -> DataFrame:
    """Hop counts by one recursive query, for small graphs: it lists walks up to ``depth`` and
    only then takes the least, since an aggregate can't stand inside the recursion."""
    with _Views(start.sparkSession) as views:
        s, e = views.add(start), views.add(edges)
        found = views.spark.sql(f"""
            WITH RECURSIVE walk(id, value) AS (
              SELECT id, value FROM {s}
              UNION ALL
              SELECT e.dst, w.value + 1 FROM walk w JOIN {e} e ON w.id = e.src WHERE w.value < {int(depth)})
            SELECT id, min(value) AS value FROM walk GROUP BY id""")
        return settle(found)
