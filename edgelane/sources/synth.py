"""Synthetic graphs and ratings; every draw is a hash, so a scale is the same everywhere."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgelane.operators.graph import Graph, from_edges, orient, symmetrize
from edgelane.sources.fixtures import at_least

#: Quadrant probabilities A, B, C of each use; D is what is left.
TRAVERSAL = (0.57, 0.19, 0.19)
TRIANGLE = (0.45, 0.15, 0.15)
RATING = (0.40, 0.22, 0.22)
SEED = 42


def scale_of(n_draws: int, edge_factor: int = 16) -> int:
    """The least scale at which a graph has as many draws or more."""
    return max(1, ((n_draws - 1) // edge_factor).bit_length()) if n_draws else 1


def _draws(ids: DataFrame, levels: int, seed: int, mode: str) -> DataFrame:
    """(id, _d0, _d1, ..): a uniform 16-bit draw for each level, as four hex digits of an MD5
    digest, eight levels a digest, or as sixteen bits of a 64-bit hash, four levels a hash. Each
    hash is made once."""
    if mode == "md5":
        words = [F.md5(F.concat(F.col("id").cast("string"), F.lit(f":{seed}:{k}"))) for k in range(-(-levels // 8))]
        draw = lambda l: F.substring(f"_w{l // 8}", 4 * (l % 8) + 1, 4)
    else:
        words = [F.xxhash64("id", F.lit(seed), F.lit(k)) for k in range(-(-levels // 4))]
        draw = lambda l: F.shiftrightunsigned(f"_w{l // 4}", 16 * (l % 4)).bitwiseAND(F.lit(65535)).cast("int")
    hashed = ids.select("id", *[w.alias(f"_w{k}") for k, w in enumerate(words)])
    return hashed.select("id", *[draw(l).alias(f"_d{l}") for l in range(levels)])


def rmat(spark: SparkSession, scale: int, edge_factor: int = 16, abc: tuple[float, float, float] = TRAVERSAL, seed: int = SEED, mode: str = "md5", ids: DataFrame | None = None) -> DataFrame:
    """(eid, src, dst) of edge_factor * 2**scale draws, or of one for each row of ``ids`` (id),
    repeats and loops included. Each level's draw picks a quadrant and with it one bit of both
    ends, lowest first."""
    a, b, c = abc
    at = [math.ceil(round(x * 65536, 6)) for x in (a, a + b, a + b + c)]
    # Hex digits compare as the numbers that they are; "g" is beyond all of them.
    at_a, at_b, at_c = [f"{x:04x}" if x < 65536 else "g" for x in at] if mode == "md5" else at
    drawn = _draws(spark.range(edge_factor << scale) if ids is None else ids, scale, seed, mode)
    src, dst = F.lit(0).cast("bigint"), F.lit(0).cast("bigint")
    for k, first in enumerate(range(0, scale, 8)):
        bits = F.lit(0)
        for i, l in enumerate(range(first, min(first + 8, scale))):
            d, s, t = F.col(f"_d{l}"), 256 << i, 1 << i
            bits = bits + F.when(d >= at_c, s | t).when(d >= at_b, s).when(d >= at_a, t).otherwise(0)
        # A generator each: conditions on the ends are not pushed below it, where each would draw
        # again, and its code is a method of its own, short enough to be compiled.
        drawn = drawn.select("*", F.explode(F.array(bits)).alias(f"_b{k}"))
        b = F.col(f"_b{k}").cast("bigint")
        src = src + F.shiftleft(F.shiftright(b, 8), first)
        dst = dst + F.shiftleft(b.bitwiseAND(F.lit(255)), first)
    return drawn.select(F.col("id").alias("eid"), src.alias("src"), dst.alias("dst"))


def rmat_directed(spark: SparkSession, scale: int, edge_factor: int = 16, mode: str = "md5", ids: DataFrame | None = None) -> Graph:
    """For ranks: edges as drawn, once, without loops."""
    return from_edges(rmat(spark, scale, edge_factor, TRAVERSAL, mode=mode, ids=ids).where("src != dst").select("src", "dst").distinct())


def rmat_undirected(spark: SparkSession, scale: int, edge_factor: int = 16, mode: str = "md5", ids: DataFrame | None = None) -> Graph:
    """For traversals: both directions."""
    return symmetrize(rmat_directed(spark, scale, edge_factor, mode, ids))


def rmat_oriented(spark: SparkSession, scale: int, edge_factor: int = 16, abc: tuple[float, float, float] = TRIANGLE, mode: str = "md5", ids: DataFrame | None = None) -> Graph:
    """For triangles: from the smaller id to the larger."""
    return orient(from_edges(rmat(spark, scale, edge_factor, abc, mode=mode, ids=ids).select("src", "dst")))


def rating_of(u: str, v: str) -> Column:
    """A rating from 1 to 5 by a digest of the pair."""
    d = F.conv(F.substring(F.md5(F.concat_ws(":", F.col(u).cast("string"), F.col(v).cast("string"))), 1, 8), 16, 10)
    return (F.pmod(d.cast("bigint"), F.lit(5)) + 1).cast("double")


def rmat_ratings(spark: SparkSession, scale: int, n_items: int, edge_factor: int = 16, min_degree: int = 5, fixpoint: bool = False, mode: str = "md5", ids: DataFrame | None = None) -> DataFrame:
    """(u, v, r): vertices of a low degree go, then columns are cut into chunks of ``n_items``
    that lie over each other, a pair counting once. One pass of the filter, or until none goes."""
    e = rmat(spark, scale, edge_factor, RATING, mode=mode, ids=ids).select("src", "dst").distinct()
    while True:
        deg = e.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
        keep = deg.where(F.col("d") >= min_degree).select("id")
        new = e.join(keep.withColumnRenamed("id", "src"), "src", "left_semi").join(keep.withColumnRenamed("id", "dst"), "dst", "left_semi")
        if not fixpoint or new.count() == e.count():
            break
        e = new
    pairs = new.select(F.col("src").alias("u"), F.pmod("dst", F.lit(n_items)).alias("v")).distinct()
    return pairs.withColumn("r", rating_of("u", "v"))


def uniform_ratings(spark: SparkSession, n_users: int, n_items: int, nnz: int, seed: int = SEED) -> DataFrame:
    """(u, v, r): as many draws, all pairs alike; no power law."""
    d = F.md5(F.concat(F.col("id").cast("string"), F.lit(f":{seed}:u")))
    part = lambda i: F.conv(F.substring(d, i, 8), 16, 10).cast("bigint")
    e = spark.range(nnz).select(F.pmod(part(1), F.lit(n_users)).alias("u"), F.pmod(part(9), F.lit(n_items)).alias("v")).distinct()
    return e.withColumn("r", rating_of("u", "v"))


def _unit(*parts: Column | str) -> Column:
    d = F.md5(F.concat_ws(":", *[F.lit(p) if isinstance(p, str) else p.cast("string") for p in parts]))
    return F.conv(F.substring(d, 1, 8), 16, 10).cast("double") / float(1 << 32)


def planted_ratings(spark: SparkSession, n_users: int = 200, n_items: int = 100, rank: int = 3, noise: float = 0.05, keep: float = 0.2, pairs: DataFrame | None = None) -> DataFrame:
    """(u, v, r): products of hashed factors in [0.5, 1.5) and a little noise, so that an error
    near the noise can be reached; each pair, of all or of ``pairs`` (u, v), is there with a
    hashed chance, and none without both ends."""
    u, v = F.col("u"), F.col("v")
    if pairs is None:
        pairs = spark.range(n_users * n_items).select(F.floor(F.col("id") / n_items).cast("bigint").alias("u"), F.pmod("id", F.lit(n_items)).alias("v"))
    pairs = pairs.dropna(subset=["u", "v"]).where(_unit("keep", u, v) < keep)
    dot = sum(((0.5 + _unit("p", u, F.lit(i))) * (0.5 + _unit("q", v, F.lit(i))) for i in range(rank)), F.lit(0.0))
    return pairs.select("u", "v", (dot + (2 * _unit("noise", u, v) - 1) * noise).alias("r"))


def ratings_of_table(ratings: DataFrame, min_degree: int = 5) -> DataFrame:
    return at_least(ratings, min_degree)
