"""Layouts that leave answers as they are: partitions, adjacency, bit vectors, codings."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.operators.graph import Graph
from edgelane.plans import scratch
from edgelane.plans.scratch import settle

#: Ids in one bit vector, which is what Spark's bitmap functions use.
BUCKET = 32_768


# --- partitions -----------------------------------------------------------------------


def hash_part(col: str | Column, n: int) -> Column:
    """A part from 0 to n - 1 that any SQL engine can repeat."""
    c = F.col(col) if isinstance(col, str) else col
    return F.pmod(F.conv(F.substring(F.md5(c.cast("string")), 1, 8), 16, 10).cast("bigint"), F.lit(n)).cast("int")


def part_1d(g: Graph, n: int, by: str = "src") -> DataFrame:
    """Edges with ``part``, by the hash of one end."""
    return g.edges.withColumn("part", hash_part(by, n))


def part_1d_balanced(g: Graph, n: int) -> DataFrame:
    """Edges with ``part``: ranges of sources with about equal numbers of edges.

    Degrees are summed by id ranges first and running sums taken inside them, so no task
    sees all vertices.
    """
    deg = g.edges.groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    spark = g.edges.sparkSession
    k = int(spark.conf.get("spark.sql.shuffle.partitions"))
    deg = settle(deg.repartitionByRange(k, "src").withColumn("_p", F.spark_partition_id()), "degrees")
    sizes = deg.groupBy("_p").agg(F.sum("d").alias("_m"))
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select("_p", F.coalesce(F.sum("_m").over(before), F.lit(0)).alias("_o"), F.sum("_m").over(Window.partitionBy()).alias("_all"))
    inside = Window.partitionBy("_p").orderBy("src").rowsBetween(Window.unboundedPreceding, -1)
    at = deg.withColumn("_i", F.coalesce(F.sum("d").over(inside), F.lit(0))).join(F.broadcast(sizes), "_p")
    part = F.least(F.floor((F.col("_o") + F.col("_i")) * n / F.col("_all")), F.lit(n - 1)).cast("int")
    return g.edges.join(at.select("src", part.alias("part")), "src")


def part_2d(g: Graph, n: int) -> DataFrame:
    """Edges with ``part`` on a square grid of n parts: by both ends."""
    side = int(n**0.5)
    if side * side != n:
        raise ValueError("a square number of parts")
    return g.edges.withColumn("part", hash_part("src", side) * side + hash_part("dst", side))


def replicate_hubs(g: Graph, n: int, threshold: int) -> DataFrame:
    """Edges with ``part``: those of a source with more than ``threshold`` edges are spread over
    the parts by target, so the hub is copied to each and none holds it alone."""
    hubs = g.edges.groupBy("src").agg(F.count(F.lit(1)).alias("_d")).where(F.col("_d") > threshold)
    e = g.edges.join(hubs, "src", "left")
    part = F.when(F.col("_d").isNull(), hash_part("src", n)).otherwise(hash_part("dst", n))
    return e.withColumn("part", part).drop("_d")


def part_stats(parts: DataFrame) -> DataFrame:
    """(n_parts, max_edges, mean_edges, imbalance, replication): replication is the mean number
    of parts that hold a vertex."""
    size = parts.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
    size = size.agg(F.count(F.lit(1)).alias("n_parts"), F.max("n").alias("max_edges"), F.avg("n").alias("mean_edges"))
    held = parts.select("part", F.explode(F.array("src", "dst")).alias("id")).distinct()
    held = held.groupBy("id").agg(F.count(F.lit(1)).alias("c")).agg(F.avg("c").alias("replication"))
    one = size.join(F.broadcast(held))  # one row and one row
    return one.select("n_parts", "max_edges", F.round("mean_edges", 6).alias("mean_edges"), F.round(F.col("max_edges") / F.col("mean_edges"), 6).alias("imbalance"), F.round("replication", 6).alias("replication"))


def place(g: Graph, n: int, name: str, by: str = "src") -> DataFrame:
    """Edges as a bucketed, sorted table: later joins on ``by`` with n partitions move nothing."""
    g.edges.write.bucketBy(n, by).sortBy(by).mode("overwrite").saveAsTable(name)
    return g.edges.sparkSession.table(name)


@dataclass(frozen=True)
class Spread:
    """Edges laid out once for any number of joins with one row for each of some sources.

    By "1d" all edges of a source lie in one bucket. "2d" cuts each source's edges by a hash
    of the target into about the root of the number of buckets, to which values are copied.
    "hubs" takes out the sources that alone would fill a bucket, fewer than there are buckets,
    deals their edges by target and copies their values to every task.
    """

    edges: DataFrame
    side: int = 1
    hub_edges: DataFrame | None = None
    hubs: DataFrame | None = None

    def send(self, values: DataFrame) -> DataFrame:
        """The edges of the sources in ``values`` (src, ..), with the values."""
        if self.side > 1:
            cells = F.explode(F.sequence(F.lit(0), F.lit(self.side - 1)))
            return self.edges.join(values.withColumn("_cell", cells), ["src", "_cell"]).drop("_cell")
        sent = self.edges.join(values, "src")
        if self.hub_edges is None:
            return sent
        own = values.join(F.broadcast(self.hubs), "src", "left_semi")
        return sent.unionByName(self.hub_edges.join(F.broadcast(own), "src"))


LAYOUTS = ("1d", "2d", "hubs")


def spread(edges: DataFrame, layout: str = "1d", n: int | None = None, most: int | None = None) -> Spread:
    """``edges`` as ``layout`` in ``n`` buckets; a hub has more than ``most`` edges, a bucket's
    share by default, which bounds the hubs by the number of buckets."""
    if layout not in LAYOUTS:
        raise ValueError(f"layout is one of {LAYOUTS}")
    n = n or int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if layout == "1d":
        return Spread(scratch.place(edges, "src", "edges", n))
    if layout == "2d":
        side = max(1, math.isqrt(n))
        cell = F.pmod(F.xxhash64("dst"), F.lit(side)).cast("int")
        return Spread(scratch.place(edges.withColumn("_cell", cell), ["src", "_cell"], "cells", n), side)
    edges = settle(edges, "edges")
    share = max(1, -(-edges.count() // n))
    hubs = edges.groupBy("src").agg(F.count(F.lit(1)).alias("_d")).where(F.col("_d") > max(share, most or 0))
    hubs = settle(hubs.select("src"), "hubs")
    rest = edges.join(F.broadcast(hubs), "src", "left_anti")
    own = edges.join(F.broadcast(hubs), "src", "left_semi")
    return Spread(scratch.place(rest, "src", "edges", n), 1, scratch.place(own, "dst", "hub_edges", n), hubs)


# --- adjacency and bit vectors --------------------------------------------------------


def adjacency(g: Graph, direction: str = "out") -> DataFrame:
    """(id, nbrs): sorted, different neighbours."""
    a, b = ("src", "dst") if direction == "out" else ("dst", "src")
    return g.edges.groupBy(F.col(a).alias("id")).agg(F.array_sort(F.collect_set(b)).alias("nbrs"))


def _bucket(col: str) -> Column:
    return F.floor(F.col(col) / BUCKET).cast("bigint")


def bitmap(ids: DataFrame, *keys: str, col: str = "id") -> DataFrame:
    """(keys, bucket, bits) of non-negative ids."""
    pos = F.pmod(F.col(col), F.lit(BUCKET))
    return ids.groupBy(*keys, _bucket(col).alias("bucket")).agg(F.bitmap_construct_agg(pos).alias("bits"))


def bitmap_union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits"))


def has_bit(bits: str, col: str) -> Column:
    """Whether the bit of an id is set in its bucket's vector."""
    return F.expr(f"(shiftright(cast(conv(hex(substring({bits}, cast(pmod({col}, {BUCKET}) div 8 + 1 as int), 1)), 16, 10) as int), cast(pmod({col}, 8) as int)) & 1) = 1")


def not_in_bitmap(ids: DataFrame, bits: DataFrame) -> DataFrame:
    """Those of ``ids`` (id) whose bit isn't set."""
    b = bits.select(F.col("bucket").alias("_bucket"), "bits")
    joined = ids.withColumn("_bucket", _bucket("id")).join(b, "_bucket", "left")
    return joined.where(F.col("bits").isNull() | ~has_bit("bits", "id")).select("id")


def bitmap_ids(bits: DataFrame) -> DataFrame:
    """(id): what a bit vector holds; bytes without a bit are passed over."""
    at = F.expr(f"explode(filter(sequence(0, {BUCKET // 8 - 1}), i -> substring(bits, i + 1, 1) != X'00'))")
    some = bits.select("bucket", "bits", at.alias("_byte"))
    some = some.select("bucket", "_byte", F.expr("cast(conv(hex(substring(bits, _byte + 1, 1)), 16, 10) as int)").alias("_v"))
    some = some.withColumn("_i", F.expr("explode(filter(sequence(0, 7), i -> (shiftright(_v, i) & 1) = 1))"))
    return some.select((F.col("bucket") * BUCKET + F.col("_byte") * 8 + F.col("_i")).cast("bigint").alias("id"))


def neighbor_bitmap(g: Graph) -> DataFrame:
    """(id, bucket, bits): each vertex's out-neighbours."""
    return bitmap(g.edges.select(F.col("src").alias("id"), "dst"), "id", col="dst")


def neighbor_words(g: Graph) -> DataFrame:
    """(id, word, bits): each vertex's out-neighbours as 64-bit words of ids, where it has any."""
    bit = F.expr("shiftleft(1L, cast(pmod(dst, 64) as int))")
    return g.edges.groupBy(F.col("src").alias("id"), F.floor(F.col("dst") / 64).alias("word")).agg(F.bit_or(bit).alias("bits"))


# --- codings --------------------------------------------------------------------------


def varint_bytes(col: str | Column) -> Column:
    """Bytes of a non-negative number at seven bits each."""
    c = F.col(col) if isinstance(col, str) else col
    return F.greatest(F.lit(1), F.ceil(F.length(F.bin(c)) / 7)).cast("bigint")


def delta_encode(ids: DataFrame, *keys: str) -> DataFrame:
    """(keys, id, delta): each id less the one before it in its group; the first is itself."""
    w = Window.partitionBy(*keys).orderBy("id")
    return ids.withColumn("delta", F.col("id") - F.coalesce(F.lag("id").over(w), F.lit(0)))


def delta_decode(coded: DataFrame, *keys: str) -> DataFrame:
    """(keys, id) from (keys, place, delta)."""
    w = Window.partitionBy(*keys).orderBy("place").rowsBetween(Window.unboundedPreceding, 0)
    return coded.select(*keys, F.sum("delta").over(w).alias("id"))


def delta_bytes(g: Graph) -> DataFrame:
    """(plain_bytes, delta_bytes) of all out-neighbour lists, at 8 bytes an id or delta-coded."""
    d = delta_encode(g.edges.select("src", F.col("dst").alias("id")).distinct(), "src")
    return d.agg((F.count(F.lit(1)) * 8).alias("plain_bytes"), F.sum(varint_bytes("delta")).alias("delta_bytes"))


def bitmap_bytes(ids: DataFrame) -> DataFrame:
    """(plain_bytes, bitmap_bytes) of a set of ids."""
    b = ids.select("id").distinct().groupBy(_bucket("id").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    return b.agg((F.sum("n") * 8).cast("bigint").alias("plain_bytes"), (F.count(F.lit(1)) * (BUCKET // 8)).cast("bigint").alias("bitmap_bytes"))


def encode_frontier(ids: DataFrame, kind: str = "delta") -> DataFrame:
    """(kind, n_bytes) of a frontier coded as "plain", "delta" (by bucket) or "bitmap"."""
    if kind == "bitmap":
        return bitmap_bytes(ids).select(F.lit(kind).alias("kind"), F.col("bitmap_bytes").alias("n_bytes"))
    own = ids.select("id").distinct()
    size = F.lit(8).cast("bigint")
    if kind == "delta":
        own = delta_encode(own.withColumn("bucket", _bucket("id")).withColumn("id", F.pmod("id", F.lit(BUCKET))), "bucket")
        size = varint_bytes("delta")
    return own.agg(F.sum(size).alias("n_bytes")).select(F.lit(kind).alias("kind"), "n_bytes")
