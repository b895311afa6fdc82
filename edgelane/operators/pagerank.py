"""PageRank: rank(i) = jump + (1 - jump) * sum over in-neighbours j of rank(j) / outdegree(j).

Ranks aren't normalised, start at ``init`` and are given for all vertices. What flows into
a vertex without out-edges stays there and is sent nowhere, unless ``dangling="spread"``.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.operators import rules, semiring, vertex, worklist
from edgelane.operators.graph import Graph, degrees
from edgelane.plans.iterate import RunLog, loop
from edgelane.plans.layout import Spread, spread
from edgelane.plans.scratch import place, settle

JUMP = 0.3
FORMS = ("push", "pull", "vertex", "spmv", "rules", "worklist", "async")


def _outflow(g: Graph, weight_col: str | None) -> DataFrame:
    """(src, dst, share): the share of its rank that each edge carries away; made once."""
    amount = F.col(weight_col) if weight_col else F.lit(1.0)
    total = g.edges.groupBy("src").agg(F.sum(amount).alias("_t"))
    return g.edges.join(total, "src").select("src", "dst", (amount / F.col("_t")).alias("share"))


def pagerank(
    g: Graph,
    *,
    jump: float = JUMP,
    max_iter: int = 10,
    tol: float | None = None,
    init: float = 1.0,
    form: str = "push",
    dangling: str = "drop",
    weight_col: str | None = None,
    sources: Sequence[int] | None = None,
    combine: bool = True,
    eps: float = 1e-4,
    settle_every: int = 5,
    layout: str = "1d",
    log: RunLog | None = None,
) -> DataFrame:
    """(id, rank). ``tol`` stops when no rank changes by as much. ``sources`` makes the jump go
    to these vertices only, each getting jump * vertices / sources of them. ``layout`` is how
    the push form's edges are spread, see ``layout.spread``."""
    if form not in FORMS:
        raise ValueError(f"form is one of {FORMS}")
    plain = weight_col is None and sources is None and dangling == "drop" and tol is None
    if form != "push" and not plain:
        raise ValueError("weights, sources, spreading and tolerance are for the push form")
    if form != "push" and layout != "1d":
        raise ValueError("layouts are for the push form")
    if form == "vertex":
        ranks = vertex.run(g, vertex.rank_program(jump, init), max_iter, combine=combine, log=log)
        return ranks.withColumnRenamed("value", "rank")
    if form == "spmv":
        return _spmv(g, jump, max_iter, init)
    if form == "rules":
        return _rules(g, jump, max_iter, init)
    if form == "worklist":
        return _worklist(g, jump, max_iter, init, log)
    if form == "async":
        return propagate(g, jump=jump, max_iter=max_iter, eps=eps)
    if form == "push":
        step, vertices = _push(g, jump, dangling, weight_col, sources, combine, layout)
    else:
        step, vertices = _pull(g, jump), g.vertices.select("id")
    start = vertices.withColumn("rank", F.lit(float(init)))
    stop = done = None
    if tol is not None:
        stop, done = _largest_change, lambda x: x < tol
    ranks = loop(start, step, max_iter=max_iter, stop=stop, done=done, settle_every=settle_every, log=log)
    return ranks.select("id", "rank")


def _largest_change(old: DataFrame, new: DataFrame) -> DataFrame:
    both = new.join(old.withColumnRenamed("rank", "_old"), "id")
    return both.agg(F.coalesce(F.max(F.abs(F.col("rank") - F.col("_old"))), F.lit(0.0)))


def _push(g: Graph, jump: float, dangling: str, weight_col: str | None, sources, combine: bool, layout: str):
    """Sources scatter along out-edges; only the sums by target cross the network. Edges stand
    by source and vertices, which carry what leaves them in all, by id, so a step has one
    exchange. State is read once a step: vertices, not the old ranks, decide which rows
    there are."""
    amount = F.col(weight_col) if weight_col else F.lit(1.0)
    keep = ["src", "dst", *([weight_col] if weight_col else [])]
    own = g.edges.select(*keep)
    edges = Spread(own) if g.placed and layout == "1d" else spread(own, layout)
    total = (edges.edges if layout == "1d" else own).groupBy(F.col("src").alias("id")).agg(F.sum(amount).cast("double").alias("_t"))
    vertices = place(g.vertices.select("id").join(total, "id", "left"), "id", "vertices")
    base: Column = F.lit(float(jump))
    if sources is not None:
        n = vertices.count() / max(1, len(set(sources)))
        base = F.when(F.col("id").isin(list(sources)), F.lit(float(jump) * n)).otherwise(F.lit(0.0))

    def step(state: DataFrame, t: int) -> DataFrame:
        each = state.where("_t > 0").select(F.col("id").alias("src"), F.try_divide("rank", "_t").alias("_x"))
        sent = edges.send(each).select(F.col("dst").alias("id"), (F.col("_x") * amount).alias("x"))
        if not combine:
            sent = sent.repartition("id")
        new = vertices.join(sent.groupBy("id").agg(F.sum("x").alias("x")), "id", "left")
        inflow = F.coalesce("x", F.lit(0.0))
        if dangling == "spread":
            # One row: what vertices without out-edges hold, for all to share.
            lost = F.coalesce(F.sum(F.when(F.col("_t").isNull(), F.col("rank"))), F.lit(0.0))
            new = new.join(F.broadcast(state.agg((lost / F.greatest(F.count(F.lit(1)), F.lit(1))).alias("_lost"))))
            inflow = inflow + F.col("_lost")
        return new.select("id", "_t", (base + F.lit(1.0 - jump) * inflow).alias("rank"))

    return step, vertices


def _pull(g: Graph, jump: float):
    """Targets gather over their in-edges, kept as one row of neighbours for each target."""
    nbrs = settle(g.edges.groupBy(F.col("dst").alias("id")).agg(F.collect_list("src").alias("nbrs")), "in-lists")
    out = degrees(g, "out").where("degree > 0").withColumnRenamed("id", "src")

    def step(state: DataFrame, t: int) -> DataFrame:
        value = state.withColumnRenamed("id", "src").join(out, "src").select("src", (F.col("rank") / F.col("degree")).alias("x"))
        got = nbrs.select("id", F.explode("nbrs").alias("src")).join(value, "src").groupBy("id").agg(F.sum("x").alias("x"))
        new = g.vertices.join(got, "id", "left")
        return new.select("id", (F.lit(float(jump)) + F.lit(1.0 - jump) * F.coalesce("x", F.lit(0.0))).alias("rank"))

    return step


def _spmv(g: Graph, jump: float, max_iter: int, init: float) -> DataFrame:
    """Transposed adjacency matrix times ranks over out-degrees, then an affine map."""
    at = place(semiring.transpose(semiring.matrix(g.edges, F.lit(1.0))), "j", "matrix")
    out = degrees(g, "out").where("degree > 0")
    state = g.vertices.select("id", F.lit(float(init)).alias("rank"))
    for t in range(max_iter):
        scaled = out.join(state, "id").select(F.col("id").alias("i"), (F.col("rank") / F.col("degree")).alias("x"))
        y = semiring.spmv(at, scaled).withColumnRenamed("i", "id")
        state = g.vertices.join(y, "id", "left").select("id", (F.lit(float(jump)) + F.lit(1.0 - jump) * F.coalesce("x", F.lit(0.0))).alias("rank"))
        if (t + 1) % 5 == 0:
            state = settle(state)
    return state


def _rules(g: Graph, jump: float, max_iter: int, init: float) -> DataFrame:
    out = degrees(g, "out").where("degree > 0")
    rule = rules.Rule(
        "SELECT e.dst AS id, h.value / d.degree AS value FROM {head} h JOIN {deg} d ON d.id = h.id JOIN {edge} e ON e.src = h.id",
        "sum",
    )
    finish = f"SELECT v.id, CAST({float(jump)!r} AS DOUBLE) + CAST({1.0 - jump!r} AS DOUBLE) * coalesce(n.value, CAST(0 AS DOUBLE)) AS value FROM {{vertex}} v LEFT JOIN {{new}} n ON n.id = v.id"
    start = g.vertices.select("id", F.lit(float(init)).alias("value"))
    ranks = rules.fixpoint_sum(start, rule, max_iter, finish, deg=out, edge=g.edges, vertex=g.vertices)
    return ranks.withColumnRenamed("value", "rank")


def _worklist(g: Graph, jump: float, max_iter: int, init: float, log: RunLog | None) -> DataFrame:
    """One work item for each vertex and round. An item whose rank stood still sends nothing
    new: receivers keep what it sent before."""
    flow = settle(_outflow(g, None), "flow")
    state = settle(g.vertices.select("id", F.lit(float(init)).alias("rank"), F.lit(0.0).alias("inflow"), F.lit(float(init)).alias("fresh"), F.lit(True).alias("active")))

    def work(state: DataFrame, items: DataFrame) -> DataFrame:
        sent = flow.join(items.select(F.col("id").alias("src"), "fresh"), "src")
        got = sent.groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("fresh") * F.col("share")).alias("m"))
        new = state.join(got, "id", "left").withColumn("inflow", F.col("inflow") + F.coalesce("m", F.lit(0.0)))
        new = new.withColumn("_r", F.lit(float(jump)) + F.lit(1.0 - jump) * F.col("inflow"))
        return new.select("id", F.col("_r").alias("rank"), "inflow", (F.col("_r") - F.col("rank")).alias("fresh"), (F.col("_r") != F.col("rank")).alias("active"))

    return worklist.run(state, work, rounds=max_iter, log=log).select("id", "rank")


def propagate(g: Graph, *, jump: float = JUMP, max_iter: int = 50, eps: float = 1e-4) -> DataFrame:
    """Ranks by changes alone: a vertex sends once its unsent change exceeds ``eps``, so the
    limit is reached with fewer messages, up to eps / jump for each vertex."""
    flow = settle(_outflow(g, None), "flow")
    state = settle(g.vertices.select("id", F.lit(float(jump)).alias("rank"), F.lit(float(jump)).alias("due")))
    for _ in range(max_iter):
        items = state.where(F.abs("due") > eps)
        if items.limit(1).count() == 0:
            break
        sent = flow.join(items.select(F.col("id").alias("src"), "due"), "src")
        got = sent.groupBy(F.col("dst").alias("id")).agg((F.sum(F.col("due") * F.col("share")) * F.lit(1.0 - jump)).alias("m"))
        m = F.coalesce("m", F.lit(0.0))
        kept = F.when(F.abs("due") > eps, 0.0).otherwise(F.col("due"))
        state = settle(state.join(got, "id", "left").select("id", (F.col("rank") + m).alias("rank"), (kept + m).alias("due")))
    return state.select("id", "rank")


def top_rank(ranks: DataFrame, k: int, digits: int = 6) -> DataFrame:
    """(id, rank, position) of the k highest; ranks that round alike are in order of id."""
    r = ranks.withColumn("rank", F.round("rank", digits)).orderBy(F.desc("rank"), "id").limit(k)
    return r.withColumn("position", F.row_number().over(Window.orderBy(F.desc("rank"), "id")).cast("bigint"))
