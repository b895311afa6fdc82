"""Triangle counts on oriented graphs: each edge once, from the smaller end up.

All forms give the same count; they differ in what travels: neighbour lists, wedges, a
product matrix, or bit vectors. Where that would be far more than the edges, sources are cut
into blocks by id, and a block's edges come to the other edges instead (``in_blocks``).
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.operators import rules, semiring
from edgelane.operators.graph import Graph, degrees, orient, symmetrize
from edgelane.plans import layout
from edgelane.plans.iterate import phased
from edgelane.plans.scratch import settle

#: Ids that a list may have without counting as a hub's.
HUB_LIST = 1_000
#: Wedges, or entries of lists, that may be exchanged; beyond it blocks are taken.
MAX_WEDGES = 100_000_000
#: Edges of a block, which are broadcast.
BLOCK_EDGES = 1_000_000
FORMS = ("fused", "join", "lists", "ordered", "matrix", "bitmap", "hash", "rules")


def triangles(g: Graph, *, form: str = "lists", per_vertex: bool = False, phases: int = 1, order: str = "auto") -> DataFrame:
    """(n_triangles), or (id, n_triangles) of all vertices. ``phases`` makes the senders of
    lists or wedges take turns, so that only a part of them is in flight. ``order`` is "given",
    "degree", which bounds lists by the root of twice the edges, or "auto": by degree if the
    lists that would be sent are far beyond what that bound allows. The ordered form needs
    edges from the smaller id to the larger, and leaves them so."""
    if form not in FORMS or order not in ("given", "degree", "auto"):
        raise ValueError(f"form is one of {FORMS}, order given, degree or auto")
    if form == "ordered" and order == "degree":
        raise ValueError("ordered lists need edges in the order of ids")
    if order == "degree" or (order == "auto" and form != "ordered" and not per_vertex and has_hubs(g)):
        g = orient(g, "degree")
        g = replace(g, edges=settle(g.edges, "oriented"))
    if per_vertex:
        corners = list_triangles(g).select(F.explode(F.array("x", "y", "z")).alias("id"))
        n = corners.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
        return g.vertices.join(n, "id", "left").select("id", F.coalesce("n", F.lit(0)).cast("bigint").alias("n_triangles"))
    if phases == 1 and n_wedges(g) > MAX_WEDGES:
        parts = in_blocks(g, form)
    else:
        count = {"lists": _lists, "ordered": _ordered, "matrix": _matrix, "bitmap": _bitmap, "join": _join, "fused": _fused, "hash": _hash, "rules": _rules}[form]
        parts = phased(phases, lambda mine: count(g, g.edges.where(mine("src"))))
    return parts.agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("n_triangles"))


def has_hubs(g: Graph) -> bool:
    """Whether a mean list is longer than half the bound of an orientation by degree."""
    d = g.edges.groupBy("src").agg(F.count(F.lit(1)).cast("double").alias("d"))
    n, squares = d.agg(F.sum("d"), F.sum(F.col("d") * F.col("d"))).first()
    return bool(n) and squares / n > (2 * n) ** 0.5 / 2 + HUB_LIST


def n_wedges(g: Graph) -> int:
    """Pairs of an edge and one that starts where it ends."""
    out = g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("a"))
    into = g.edges.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("b"))
    return out.join(into, "id").agg(F.sum(F.col("a") * F.col("b"))).first()[0] or 0


def in_blocks(g: Graph, form: str, edges_a_block: int = BLOCK_EDGES) -> DataFrame:
    """(n) for each block: sources are cut into ranges of ids with about ``edges_a_block`` edges.
    A block's edges are broadcast, as the first and as the closing ones, to the edges that start
    where they end; wedges or lists are made and tested in one pipeline and never exchanged. Of
    the other blocks only those are read whose sources lie in the range of the block's ends."""
    made = {"lists": _by_lists, "ordered": _by_lists, "bitmap": _by_words}.get(form, _by_edges)
    block = {"lists": _block_lists, "ordered": _block_lists, "bitmap": _block_words, "matrix": _block_matrix, "closed": _block_closed, "rules": _block_rules, "fused": _block_fused}.get(form, _block_join)
    return _each_block(g.edges.select("src", "dst"), made, block, edges_a_block)


def _each_block(edges: DataFrame, made: Callable[[DataFrame], DataFrame], block: Callable[[DataFrame, DataFrame], DataFrame], edges_a_block: int) -> DataFrame:
    """``block`` of (a block's rows, the rows that may follow) for each block of what ``made``
    makes of the edges by source; few numbers a block come to the driver. Rows have src, and
    the range of their targets as _low and _high."""
    spark = edges.sparkSession
    n = max(1, -(-edges.count() // edges_a_block))
    files = min(spark.sparkContext.defaultParallelism, 64)  # of a block, so that its join has as many tasks
    rows = made(edges.repartitionByRange(n * files, "src")).withColumn("_block", F.floor(F.spark_partition_id() / files).cast("int"))
    rows = settle(rows, "blocks", by="_block")
    at = rows.groupBy("_block").agg(F.min("src"), F.max("src"), F.min("_low"), F.max("_high")).collect()
    parts = None
    for b, _, _, low, high in sorted(at):
        after = [c for c, least, most, _, _ in at if most >= low and least <= high]
        mine, rest = rows.where(F.col("_block") == b).drop("_block"), rows.where(F.col("_block").isin(after)).drop("_block")
        part = settle(block(mine, rest).select(F.col("n").cast("bigint")), "block")
        parts = part if parts is None else parts.unionByName(part)
    return spark.createDataFrame([], "n bigint") if parts is None else parts


def _by_edges(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", F.col("dst").alias("_low"), F.col("dst").alias("_high"))


def _by_lists(edges: DataFrame) -> DataFrame:
    # Ranges of sources are already together: no exchange.
    return edges.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("nbrs"), F.min("dst").alias("_low"), F.max("dst").alias("_high"))


def _by_words(edges: DataFrame) -> DataFrame:
    words = layout.neighbor_words(Graph(edges, edges)).withColumnRenamed("id", "src")
    return words.withColumn("_low", F.col("word") * 64).withColumn("_high", F.col("word") * 64 + 63)


def _block_wedges(mine: DataFrame, rest: DataFrame) -> DataFrame:
    a = F.broadcast(mine.select(F.col("src").alias("x"), F.col("dst").alias("y")))
    return rest.select(F.col("src").alias("y"), F.col("dst").alias("z")).join(a, "y")


def _block_closing(mine: DataFrame) -> DataFrame:
    return F.broadcast(mine.select(F.col("src").alias("x"), F.col("dst").alias("z")))


def _block_join(mine: DataFrame, rest: DataFrame) -> DataFrame:
    return _count(_block_wedges(mine, rest).join(_block_closing(mine), ["x", "z"]))


def _block_fused(mine: DataFrame, rest: DataFrame) -> DataFrame:
    return _count(_block_wedges(mine, rest).select("x", "z").join(_block_closing(mine), ["x", "z"], "left_semi"))


def _block_rules(mine: DataFrame, rest: DataFrame) -> DataFrame:
    body = "SELECT /*+ BROADCAST(a), BROADCAST(c) */ 0 AS id, 1 AS value FROM {edge} b JOIN {first} a ON a.dst = b.src JOIN {first} c ON c.src = a.src AND c.dst = b.dst"
    found = rules.evaluate([("triangle", rules.Rule(body, "count"))], first=mine, edge=rest)["triangle"]
    return found.agg(F.coalesce(F.sum("value"), F.lit(0)).alias("n"))


def _block_product(mine: DataFrame, rest: DataFrame) -> DataFrame:
    """(i, j, x) of the block's rows of the squared matrix, where the matrix has entries."""
    m = F.broadcast(semiring.matrix(mine))
    return semiring.masked_product(m, semiring.matrix(rest), m).groupBy("i", "j").agg(F.count(F.lit(1)).alias("x"))


def _block_matrix(mine: DataFrame, rest: DataFrame) -> DataFrame:
    return _block_product(mine, rest).agg(F.coalesce(F.sum("x"), F.lit(0)).alias("n"))


def _block_closed(mine: DataFrame, rest: DataFrame) -> DataFrame:
    return _count(_block_product(mine, rest))


def _block_lists(mine: DataFrame, rest: DataFrame, upward: bool = False) -> DataFrame:
    """Lists of the block's sources meet those of their neighbours; ``upward`` takes only
    neighbours of a larger id."""
    pairs = mine.select("src", F.explode("nbrs").alias("dst"))
    pairs = F.broadcast(pairs.where("dst > src") if upward else pairs)
    own = F.broadcast(mine.select("src", F.col("nbrs").alias("theirs")))
    met = rest.select(F.col("src").alias("dst"), F.col("nbrs").alias("mine")).join(pairs, "dst").join(own, "src")
    return met.agg(F.coalesce(F.sum(F.size(F.array_intersect("theirs", "mine"))), F.lit(0)).alias("n"))


def _block_words(mine: DataFrame, rest: DataFrame) -> DataFrame:
    bit = F.expr("explode(filter(sequence(0, 63), i -> (shiftright(bits, i) & 1L) = 1L))")
    pairs = mine.select("src", "word", bit.alias("_i")).select("src", (F.col("word") * 64 + F.col("_i")).alias("dst"))
    own = F.broadcast(mine.select("src", "word", F.col("bits").alias("p")))
    met = rest.select(F.col("src").alias("dst"), "word", F.col("bits").alias("q")).join(F.broadcast(pairs), "dst").join(own, ["src", "word"])
    return met.agg(F.coalesce(F.sum(F.bit_count(F.col("p").bitwiseAND(F.col("q"))).cast("bigint")), F.lit(0)).alias("n"))


def _wedges(g: Graph, first: DataFrame) -> DataFrame:
    """(x, y, z): an edge and one that starts where it ends."""
    a = first.select(F.col("src").alias("x"), F.col("dst").alias("y"))
    b = g.edges.select(F.col("src").alias("y"), F.col("dst").alias("z"))
    return a.join(b, "y")


def _closing(g: Graph) -> DataFrame:
    return g.edges.select(F.col("src").alias("x"), F.col("dst").alias("z"))


def _count(rows: DataFrame) -> DataFrame:
    return rows.agg(F.count(F.lit(1)).alias("n"))


def _join(g: Graph, first: DataFrame) -> DataFrame:
    """Three edges of one table, joined."""
    return _count(_wedges(g, first).join(_closing(g), ["x", "z"]))


def _fused(g: Graph, first: DataFrame) -> DataFrame:
    """Wedges stream into a semi-join with the edges that close them; the two-hop matrix is
    never made."""
    return _count(_wedges(g, first).select("x", "z").join(_closing(g), ["x", "z"], "left_semi"))


def _hash(g: Graph, first: DataFrame) -> DataFrame:
    """The closing edges as a hash table in each task: constant-time look-ups."""
    return _count(_wedges(g, first).join(_closing(g).hint("shuffle_hash"), ["x", "z"]))


def _rules(g: Graph, first: DataFrame) -> DataFrame:
    """One rule whose count grows by one for each closed wedge."""
    body = "SELECT 0 AS id, 1 AS value FROM {first} a JOIN {edge} b ON a.dst = b.src JOIN {edge} c ON c.src = a.src AND c.dst = b.dst"
    found = rules.evaluate([("triangle", rules.Rule(body, "count"))], first=first, edge=g.edges)["triangle"]
    return found.agg(F.coalesce(F.sum("value"), F.lit(0)).alias("n"))


def _lists(g: Graph, first: DataFrame) -> DataFrame:
    """Each vertex sends its list to its neighbours, which intersect it with their own. Nothing
    is exchanged by pairs of vertices."""
    own = layout.adjacency(g)
    sent = first.join(own.select(F.col("id").alias("src"), F.col("nbrs").alias("theirs")), "src")
    met = sent.join(own.select(F.col("id").alias("dst"), F.col("nbrs").alias("mine")), "dst")
    return met.agg(F.sum(F.size(F.array_intersect("theirs", "mine"))).alias("n"))


def _ordered(g: Graph, first: DataFrame) -> DataFrame:
    """Lists hold larger ids only and are sorted: of a sender's list only what lies beyond the
    receiver can be common, so the rest isn't sent."""
    own = layout.adjacency(g)
    sent = first.join(own.select(F.col("id").alias("src"), F.col("nbrs").alias("_all")), "src")
    sent = sent.select("dst", F.filter("_all", lambda x: x > F.col("dst")).alias("theirs")).where(F.size("theirs") > 0)
    met = sent.join(own.select(F.col("id").alias("dst"), F.col("nbrs").alias("mine")), "dst")
    return met.agg(F.sum(F.size(F.array_intersect("theirs", "mine"))).alias("n"))


def _matrix(g: Graph, first: DataFrame) -> DataFrame:
    """The sum of the squared matrix where the matrix itself has entries."""
    a2 = semiring.spgemm(semiring.matrix(first), semiring.matrix(g.edges))
    return semiring.mask(a2, semiring.matrix(g.edges)).agg(F.sum("x").alias("n"))


def _bitmap(g: Graph, first: DataFrame) -> DataFrame:
    """Neighbour sets as words of 64 ids, only those with any bit; what both ends have is an AND
    in a projection, with nothing of a vertex kept for ids that it doesn't know."""
    sets = layout.neighbor_words(g)
    a = sets.select(F.col("id").alias("src"), "word", F.col("bits").alias("p"))
    b = sets.select(F.col("id").alias("dst"), "word", F.col("bits").alias("q"))
    met = first.select("src", "dst").join(a, "src").join(b, ["dst", "word"])
    return met.agg(F.sum(F.bit_count(F.col("p").bitwiseAND(F.col("q"))).cast("bigint")).alias("n"))


def list_triangles(g: Graph) -> DataFrame:
    """(x, y, z) with edges x-y, y-z and x-z."""
    return _wedges(g, g.edges).join(_closing(g), ["x", "z"]).select("x", "y", "z")


def closed_edges(g: Graph) -> DataFrame:
    """(n_edges): edges that close a two-hop path, each once however many it closes. This counts
    positions; triangles need the sum of paths."""
    if n_wedges(g) > MAX_WEDGES:
        return in_blocks(g, "closed").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("n_edges"))
    return _count(semiring.mask(semiring.spgemm(semiring.matrix(g.edges), semiring.matrix(g.edges), semiring.PLUS_PAIR), semiring.matrix(g.edges))).select(F.col("n").alias("n_edges"))


def triangles_undirected(g: Graph) -> DataFrame:
    """(n_triangles) from intersections of full neighbour sets: each triangle is seen from
    three edges given once, or six in both directions."""
    if n_wedges(g) > MAX_WEDGES:
        return _undirected_in_blocks(g)
    both = g if g.doubled else symmetrize(g)
    own = layout.adjacency(both)
    e = g.edges.join(own.select(F.col("id").alias("src"), F.col("nbrs").alias("p")), "src")
    e = e.join(own.select(F.col("id").alias("dst"), F.col("nbrs").alias("q")), "dst")
    total = F.coalesce(F.sum(F.size(F.array_intersect("p", "q"))), F.lit(0))
    return e.agg((total / (6 if g.doubled else 3)).cast("bigint").alias("n_triangles"))


def _undirected_in_blocks(g: Graph, edges_a_block: int = BLOCK_EDGES) -> DataFrame:
    """Full neighbour sets by blocks of sources, each edge once, from its smaller end."""
    e = g.edges.where("src != dst").select("src", "dst")
    both = e if g.doubled else e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    n = _each_block(both, _by_lists, lambda mine, rest: _block_lists(mine, rest, upward=True), edges_a_block)
    return n.agg((F.coalesce(F.sum("n"), F.lit(0)) / 3).cast("bigint").alias("n_triangles"))


def clustering(g: Graph, digits: int = 6) -> DataFrame:
    """(id, coefficient): triangles of a vertex over pairs of its neighbours; ``g`` is oriented
    or gives each undirected edge once."""
    o = orient(g)
    t = triangles(o, per_vertex=True).join(degrees(o, "both"), "id")
    pairs = F.col("degree") * (F.col("degree") - 1)
    c = F.when(pairs > 0, 2 * F.col("n_triangles") / pairs).otherwise(F.lit(0.0))
    return t.select("id", F.round(c, digits).alias("coefficient"))


def transitivity(g: Graph) -> DataFrame:
    """(transitivity): three times the triangles over all connected triples."""
    o = orient(g)
    triples = degrees(o, "both").agg(F.sum(F.col("degree") * (F.col("degree") - 1) / 2).alias("_t"))
    one = triangles(o).join(F.broadcast(triples))  # one row and one row
    return one.select(F.when(F.col("_t") > 0, 3 * F.col("n_triangles") / F.col("_t")).alias("transitivity"))
