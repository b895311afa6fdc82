"""Hop distances from one or many sources; NULL where none reaches."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.operators import rules, semiring, vertex, worklist
from edgelane.operators.graph import Graph
from edgelane.plans import layout as layouts
from edgelane.plans.iterate import RunLog
from edgelane.plans.scratch import place, settle

FORMS = ("frontier", "relax", "vertex", "spmv", "rules", "worklist")


def bfs(
    g: Graph,
    source: int | Sequence[int],
    *,
    form: str = "frontier",
    max_depth: int = 10_000,
    visited: str = "anti",
    direction: str = "out",
    with_parent: bool = False,
    layout: str = "1d",
    log: RunLog | None = None,
) -> DataFrame:
    """(id, dist) of all vertices; edges are followed from src to dst, so an undirected graph
    has both directions. ``visited`` is "anti", "bitmap" or "coded" (ids from 0 on, dense):
    the visited set as bit vectors, and with "coded" the frontier on its way too; ``direction``
    "auto" expands a large frontier from the unvisited side; ``layout`` is how the frontier
    form's edges are spread, see ``layout.spread``."""
    sources = [source] if isinstance(source, int) else list(source)
    if form not in FORMS:
        raise ValueError(f"form is one of {FORMS}")
    # Placed once by source: levels come to the edges, never the other way.
    if layout != "1d" and (form != "frontier" or visited != "anti" or direction != "out"):
        raise ValueError("layouts are for the plain frontier form")
    spread = layouts.spread(g.edges.select("src", "dst"), layout) if layout != "1d" else None
    if not g.placed and spread is None:
        g = replace(g, edges=place(g.edges.select("src", "dst"), "src", "hops"), placed=True)
    seeds = g.vertices.where(F.col("id").isin(sources)).select("id")
    if form == "vertex":
        return vertex.run(g, vertex.hop_program(sources), max_depth, log=log).withColumnRenamed("value", "dist")
    if form == "rules":
        rule = rules.Rule("SELECT e.dst AS id, h.value + 1 AS value FROM {head} h JOIN {edge} e ON e.src = h.id", "min")
        d = rules.fixpoint_min(seeds.withColumn("value", F.lit(0)), rule, max_depth, edge=g.edges)
    elif form == "relax":
        d = _relax(g, seeds, max_depth)
    elif form == "spmv":
        d = _spmv(g, seeds, max_depth)
    else:
        d = _frontier(g, seeds, max_depth, visited if form == "frontier" else "anti", direction, log, spread or layouts.Spread(g.edges))
    dist = g.vertices.join(d.withColumnRenamed("value", "dist"), "id", "left").select("id", "dist")
    return add_parents(g, dist) if with_parent else dist


def _frontier(g: Graph, seeds: DataFrame, max_depth: int, visited: str, direction: str, log: RunLog | None, edges: layouts.Spread) -> DataFrame:
    """Each edge is followed once, from the level that reached its end."""
    if visited in ("bitmap", "coded"):
        return _bitmap(g, seeds, max_depth, visited == "coded")
    n_vertices = g.vertices.count() if direction == "auto" else 0
    reached = [seeds]

    def expand(level: DataFrame, t: int) -> DataFrame:
        ends = level.select(F.col("id").alias("src"))
        if direction == "auto" and level.count() * 10 > n_vertices:
            # Bottom up: who isn't reached looks for any neighbour in the frontier.
            open_edges = g.edges.join(reached[0].select(F.col("id").alias("dst")), "dst", "left_anti")
            found = open_edges.join(ends, "src", "left_semi").select(F.col("dst").alias("id"))
        else:
            found = edges.send(ends).select(F.col("dst").alias("id"))
        if direction == "auto":
            found = found.distinct()
            reached[0] = settle(reached[0].unionByName(found).distinct())
        return found

    d = worklist.levels(seeds, expand, max_levels=max_depth, log=log)
    return d.withColumnRenamed("level", "value")


def _shortened(levels: DataFrame, t: int) -> DataFrame:
    """A union of levels is written every ten of them, so that plans don't grow with depth."""
    return settle(levels, "levels") if t % 10 == 0 else levels


def _bitmap(g: Graph, seeds: DataFrame, max_depth: int, coded: bool) -> DataFrame:
    """The visited set as bit vectors, one row for each 32,768 ids, instead of rows of ids. If
    ``coded``, tasks make bit vectors of the ends they find, and only those are exchanged."""
    level = settle(seeds)
    levels = level.withColumn("value", F.lit(0))
    bits = settle(layouts.bitmap(level))
    for t in range(1, max_depth + 1):
        found = g.edges.join(level.withColumnRenamed("id", "src"), "src").select(F.col("dst").alias("id"))
        found = layouts.bitmap_ids(settle(layouts.bitmap(found), "coded")) if coded else found.distinct()
        level = settle(layouts.not_in_bitmap(found, bits))
        if level.limit(1).count() == 0:
            break
        bits = settle(layouts.bitmap_union(bits, layouts.bitmap(level)))
        levels = _shortened(levels.unionByName(level.withColumn("value", F.lit(t))), t)
    return levels


def _relax(g: Graph, seeds: DataFrame, max_depth: int) -> DataFrame:
    """All vertices over all edges in each round, until none changes."""
    d = settle(g.vertices.join(seeds.withColumn("_s", F.lit(0)), "id", "left").select("id", F.col("_s").alias("value")))
    for _ in range(max_depth):
        sent = g.edges.join(d.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.min(F.col("value") + 1).alias("m"))
        new = d.join(sent, "id", "left").select("id", F.least("value", "m").alias("value"), (~F.least("value", "m").eqNullSafe(F.col("value"))).alias("_c"))
        new = settle(new)
        d = new.select("id", "value")
        if new.where("_c").limit(1).count() == 0:
            break
    return d.where("value is not null")


def _spmv(g: Graph, seeds: DataFrame, max_depth: int) -> DataFrame:
    """The transposed matrix times the frontier; non-zeros that are new are the next one."""
    at = semiring.transpose(semiring.matrix(g.edges))
    front = settle(seeds.select(F.col("id").alias("i"), F.lit(1).cast("bigint").alias("x")))
    seen = front.select(F.col("i").alias("id"), F.lit(0).alias("value"))
    for t in range(1, max_depth + 1):
        y = semiring.spmv(at, front, semiring.OR_AND)
        front = settle(y.join(seen.select(F.col("id").alias("i")), "i", "left_anti"))
        if front.limit(1).count() == 0:
            break
        seen = _shortened(seen.unionByName(front.select(F.col("i").alias("id"), F.lit(t).alias("value"))), t)
    return seen


def bfs_many(g: Graph, sources: Sequence[int], max_depth: int = 10_000) -> DataFrame:
    """(root, id, dist) of what each of several independent traversals reaches."""
    roots = g.vertices.where(F.col("id").isin(list(sources)))
    level = settle(roots.select(F.col("id").alias("root"), "id"))
    seen = level.withColumn("dist", F.lit(0))
    for t in range(1, max_depth + 1):
        found = g.edges.join(level.withColumnRenamed("id", "src"), "src").select("root", F.col("dst").alias("id")).distinct()
        level = settle(found.join(seen, ["root", "id"], "left_anti"))
        if level.limit(1).count() == 0:
            break
        seen = _shortened(seen.unionByName(level.withColumn("dist", F.lit(t))), t)
    return seen


def add_parents(g: Graph, dist: DataFrame) -> DataFrame:
    """Adds ``parent``: the least in-neighbour one hop nearer; NULL for sources and unreached."""
    near = dist.select(F.col("id").alias("src"), (F.col("dist") + 1).alias("dist")).where("dist is not null")
    up = g.edges.join(near, "src").groupBy(F.col("dst").alias("id"), "dist").agg(F.min("src").alias("parent"))
    return dist.join(up, ["id", "dist"], "left").select("id", "dist", "parent")


def broken_edges(g: Graph, dist: DataFrame) -> DataFrame:
    """Edges whose ends' distances differ by more than one, or of whose ends only one is
    reached: none, for right distances on an undirected graph."""
    a = dist.select(F.col("id").alias("src"), F.col("dist").alias("ds"))
    b = dist.select(F.col("id").alias("dst"), F.col("dist").alias("dd"))
    e = g.edges.join(a, "src").join(b, "dst")
    return e.where("abs(ds - dd) > 1 or isnull(ds) != isnull(dd)")


def level_histogram(dist: DataFrame) -> DataFrame:
    return dist.groupBy("dist").agg(F.count(F.lit(1)).alias("n"))


def eccentricity(dist: DataFrame) -> DataFrame:
    """(depth, n_reached)."""
    return dist.agg(F.max("dist").alias("depth"), F.count("dist").alias("n_reached"))
