"""Graphs as two DataFrames, and what prepares them."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.plans.scratch import place, settle


@dataclass(frozen=True)
class Graph:
    """``vertices`` (id) and ``edges`` (src, dst and maybe w); undirected edges are either
    given once or, if ``doubled``, in both directions."""

    vertices: DataFrame
    edges: DataFrame
    directed: bool = True
    doubled: bool = False
    #: Edges are stored by source in as many buckets as an exchange has partitions.
    placed: bool = False

    def place(self) -> Graph:
        """The same graph with its edges stored by source, for many steps or runs."""
        return replace(self, edges=place(self.edges, "src", "graph"), placed=True)

    def reverse(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest), placed=False)

    def shard(self, by: str = "src", n: int | None = None) -> Graph:
        """Declares where edges live; joins on ``by`` with as many partitions don't move them."""
        placed = self.edges.repartition(n, by) if n else self.edges.repartition(by)
        return replace(self, edges=placed.sortWithinPartitions(by))


def from_edges(df: DataFrame, src: str = "src", dst: str = "dst", w: str | None = None, vertices: DataFrame | None = None, directed: bool = True) -> Graph:
    cols = [F.col(src).cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst")]
    edges = df.select(*cols, *([F.col(w).cast("double").alias("w")] if w else [])).where("src is not null and dst is not null")
    if vertices is None:
        vertices = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    return Graph(vertices, edges, directed)


def clean(g: Graph, keep_loops: bool = False, keep_multi: bool = False) -> Graph:
    """Without loops and repeated edges; weights of repeated edges add up."""
    e = g.edges if keep_loops else g.edges.where("src != dst")
    if not keep_multi:
        e = e.groupBy("src", "dst").agg(F.sum("w").alias("w")) if "w" in e.columns else e.distinct()
    return replace(g, edges=e, placed=False)


def symmetrize(g: Graph) -> Graph:
    """Both directions of each edge, once."""
    both = g.edges.select("src", "dst").unionByName(g.reverse().edges.select("src", "dst")).distinct()
    return replace(g, edges=both, directed=False, doubled=True, placed=False)


def orient(g: Graph, by: str = "id") -> Graph:
    """No cycles: each edge once, from the smaller end to the larger, by id or by (degree, id),
    which bounds out-degrees by the square root of twice the edges."""
    pairs = g.edges.where("src != dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct()
    if by == "degree":
        deg = pairs.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
        a = deg.select(F.col("id").alias("src"), F.col("d").alias("ds"))
        b = deg.select(F.col("id").alias("dst"), F.col("d").alias("dd"))
        e = pairs.join(a, "src").join(b, "dst")
        up = F.struct("ds", "src") < F.struct("dd", "dst")
        pairs = e.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("dst"))
    elif by != "id":
        raise ValueError("by is id or degree")
    return replace(g, edges=pairs, directed=True, doubled=False, placed=False)


def degrees(g: Graph, kind: str = "out") -> DataFrame:
    """(id, degree) for all vertices, zero where no edge is."""
    ends = {"out": ["src"], "in": ["dst"], "both": ["src", "dst"]}[kind]
    d = g.edges.select(F.explode(F.array(*ends)).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))
    return g.vertices.join(d, "id", "left").select("id", F.coalesce("degree", F.lit(0)).cast("bigint").alias("degree"))


def subgraph(g: Graph, keep: Column) -> Graph:
    """The vertices for which ``keep``, a condition on ``id``, holds, and edges between them."""
    v = g.vertices.where(keep)
    e = g.edges.join(v.select(F.col("id").alias("src")), "src", "left_semi").join(v.select(F.col("id").alias("dst")), "dst", "left_semi")
    return replace(g, vertices=v, edges=e, placed=False)


def encode_ids(keys: DataFrame, key: str) -> DataFrame:
    """(id, key): dense ids 0, 1, 2, ... in the order of the distinct keys.

    Keys are range-partitioned and written; each range is numbered by itself, and what lies
    before it is a sum over one count for each range.
    """
    spark = keys.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    k = keys.select(F.col(key).alias("key")).where("key is not null").distinct()
    k = settle(k.repartitionByRange(n, "key").withColumn("_part", F.spark_partition_id()), "ids")
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = k.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    offsets = sizes.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    place = F.row_number().over(Window.partitionBy("_part").orderBy("key")) - 1
    return k.withColumn("_i", place).join(F.broadcast(offsets), "_part").select((F.col("_o") + F.col("_i")).cast("bigint").alias("id"), "key")


def encode_edges(edges: DataFrame, ids: DataFrame, src: str = "src", dst: str = "dst") -> DataFrame:
    a = ids.select(F.col("key").alias(src), F.col("id").alias("_s"))
    b = ids.select(F.col("key").alias(dst), F.col("id").alias("_d"))
    return edges.join(a, src).join(b, dst).select(F.col("_s").alias("src"), F.col("_d").alias("dst"))


def decode_ids(df: DataFrame, ids: DataFrame, col: str = "id") -> DataFrame:
    return df.join(ids.withColumnRenamed("id", col), col).drop(col)


def neighbor_agg(g: Graph, values: DataFrame, agg: Column, value: str = "value") -> DataFrame:
    """``agg``, an aggregate of ``value``, over the out-neighbours of each vertex with any."""
    nb = values.select(F.col("id").alias("dst"), value)
    return g.edges.join(nb, "dst").groupBy(F.col("src").alias("id")).agg(agg)


def graph_stats(g: Graph) -> DataFrame:
    """(n_vertices, n_edges, mean_degree, max_degree, p99_degree) by out-degree."""
    return degrees(g, "out").agg(
        F.count(F.lit(1)).cast("bigint").alias("n_vertices"),
        F.sum("degree").cast("bigint").alias("n_edges"),
        F.round(F.avg("degree"), 6).alias("mean_degree"),
        F.max("degree").cast("bigint").alias("max_degree"),
        F.round(F.percentile("degree", F.lit(0.99)), 6).alias("p99_degree"),
    )


def degree_histogram(g: Graph, kind: str = "out") -> DataFrame:
    return degrees(g, kind).groupBy("degree").agg(F.count(F.lit(1)).alias("n"))


def tail_slope(histogram: DataFrame) -> DataFrame:
    """Slope of log count over log degree, by least squares; steep and straight for a power law."""
    h = histogram.where("degree > 0").select(F.ln("degree").alias("x"), F.ln("n").alias("y"))
    return h.agg(F.regr_slope("y", "x").alias("slope"), F.corr("x", "y").alias("correlation"))
