"""Graphs and ratings made of the given tables."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgelane.operators.graph import Graph, encode_edges, encode_ids, from_edges
from edgelane.sources.readers import table

#: Vectors of a block, of which each is compared with each of another block.
BLOCK_VECTORS = 4_096


def copurchase(spark: SparkSession, sf_dir: str, min_w: int = 1) -> Graph:
    """Parts of one order, smaller id first; w is in how many orders they meet."""
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").distinct()  # noqa: E741
    a = l.select("l_orderkey", F.col("l_partkey").alias("src"))
    b = l.select("l_orderkey", F.col("l_partkey").alias("dst"))
    e = a.join(b, "l_orderkey").where("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))
    return from_edges(e.where(F.col("w") >= min_w).select("src", "dst"), directed=False)


def handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """In each kind of event, from a user to the user of the next event; once, no loops.

    Days are windows of their own; a day's last user and the next day's first are joined by
    a second window that sees two rows a day.
    """
    e = table(spark, sf_dir, "events").select("event_type", "ts", "event_id", "user_id", F.to_date("ts").alias("day"))
    inside = Window.partitionBy("event_type", "day").orderBy("ts", "event_id")
    pairs = e.select(F.col("user_id").alias("src"), F.lead("user_id").over(inside).alias("dst"))
    order = F.struct("ts", "event_id")
    ends = e.groupBy("event_type", "day").agg(F.min_by("user_id", order).alias("first"), F.max_by("user_id", order).alias("last"))
    days = Window.partitionBy("event_type").orderBy("day")
    borders = ends.select(F.col("last").alias("src"), F.lead("first").over(days).alias("dst"))
    return from_edges(pairs.unionByName(borders).where("dst is not null and src != dst").distinct())


def part_ratings(spark: SparkSession, sf_dir: str, min_degree: int = 5) -> DataFrame:
    """(u, v, r): a customer's mean quantity of a part, by ten."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")  # noqa: E741
    j = o.join(l, o.o_orderkey == l.l_orderkey)
    r = j.groupBy(F.col("o_custkey").alias("u"), F.col("l_partkey").alias("v")).agg((F.avg("l_quantity") / 10).alias("r"))
    return at_least(r, min_degree)


def at_least(ratings: DataFrame, min_degree: int) -> DataFrame:
    """Ratings whose user and item both have ``min_degree`` of them; a single pass."""
    us = ratings.groupBy("u").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_degree).select("u")
    vs = ratings.groupBy("v").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_degree).select("v")
    return ratings.join(us, "u", "left_semi").join(vs, "v", "left_semi")


def key_ratings(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("bigint")
    return e.groupBy(F.col("user_id").alias("u"), k.alias("v")).agg(F.avg("value").alias("r"))


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    """From a supplier's nation to a customer's; w counts lines; loops are kept."""
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey")  # noqa: E741
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    j = l.join(o, l.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(s, l.l_suppkey == s.s_suppkey)
    e = j.groupBy(F.col("s_nationkey").alias("src"), F.col("c_nationkey").alias("dst")).agg(F.count(F.lit(1)).alias("w"))
    return from_edges(e, w="w")


def page_link_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst) as text: a page, as page:<id>, and each different href in it."""
    p = table(spark, sf_dir, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("dst"))
    return p.select(F.concat(F.lit("page:"), F.col("page_id").cast("string")).alias("src"), "dst").distinct()


def page_links(spark: SparkSession, sf_dir: str) -> tuple[Graph, DataFrame]:
    """The link graph by dense ids, and its dictionary (id, key)."""
    keys = page_link_keys(spark, sf_dir)
    ids = encode_ids(keys.select(F.explode(F.array("src", "dst")).alias("key")), "key")
    return from_edges(encode_edges(keys, ids), vertices=ids.select("id")), ids


def purchases(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers and parts, both directions; a customer is 2 * id, a part 2 * id + 1."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")  # noqa: E741
    j = o.join(l, o.o_orderkey == l.l_orderkey)
    e = j.select((F.col("o_custkey") * 2).alias("src"), (F.col("l_partkey") * 2 + 1).alias("dst")).distinct()
    both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    return Graph(from_edges(both).vertices, both, directed=False, doubled=True)


def nearest(spark: SparkSession, sf_dir: str, k: int = 5, rows: int = BLOCK_VECTORS) -> Graph:
    """From each vector to its k nearest by cosine, ties to the least id: all pairs, a block of
    about ``rows`` vectors against another at a time, of which each hands on k for a vector."""
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").alias("x"))
    side = max(1, -(-e.count() // rows))
    part, all_parts = F.pmod(F.xxhash64("vec_id"), F.lit(side)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(side - 1)))
    a = e.select("vec_id", "x", F.lit(True).alias("mine"), part.alias("_a"), all_parts.alias("_b"))
    b = e.select("vec_id", "x", F.lit(False).alias("mine"), all_parts.alias("_a"), part.alias("_b"))

    def best(block: pd.DataFrame) -> pd.DataFrame:
        return nearest_in_block(block[block["mine"]], block[~block["mine"]], k)

    pairs = a.unionByName(b).groupBy("_a", "_b").applyInPandas(best, "src bigint, dst bigint, cos double")
    top = F.row_number().over(Window.partitionBy("src").orderBy(F.desc(F.round("cos", 9)), "dst"))
    edges = pairs.withColumn("_r", top).where(F.col("_r") <= k).select("src", "dst")
    return from_edges(edges, vertices=e.select(F.col("vec_id").alias("id")))


def nearest_in_block(left: pd.DataFrame, right: pd.DataFrame, k: int, step: int = 512, some: int = 1 << 18) -> pd.DataFrame:
    """(src, dst, cos) of the k nearest of ``right`` to each of ``left`` (vec_id, x), by cosines to
    nine digits, then by id. A matrix product finds the pairs that may be among them; their
    cosines are added up place by place, in the order that SQL adds."""
    out = {"src": [np.empty(0, "int64")], "dst": [np.empty(0, "int64")], "cos": [np.empty(0)]}
    if len(left) and len(right):
        ids, q = right["vec_id"].to_numpy(), np.stack(right["x"].to_numpy()).astype("float64")
        norm = lambda m: np.sqrt(sum((m[:, d] * m[:, d] for d in range(m.shape[1])), np.zeros(len(m))))
        nq = norm(q)
        for at in range(0, len(left), step):
            own, p = left["vec_id"].to_numpy()[at : at + step], np.stack(left["x"].to_numpy()[at : at + step]).astype("float64")
            n_p = norm(p)
            with np.errstate(divide="ignore", invalid="ignore"):
                near = np.nan_to_num((p @ q.T) / np.outer(n_p, nq), nan=-np.inf)
            near[own[:, None] == ids[None, :]] = -np.inf
            last = np.partition(near, max(0, len(ids) - k), axis=1)[:, max(0, len(ids) - k)]
            i, j = np.nonzero((near >= last[:, None] - 1e-8) & (near > -np.inf))
            cos = np.empty(len(i))
            for c in range(0, len(i), some):
                x, y = i[c : c + some], j[c : c + some]
                dot = np.zeros(len(x))
                for d in range(p.shape[1]):
                    dot += p[x, d] * q[y, d]
                cos[c : c + some] = dot / (n_p[x] * nq[y])
            order = np.lexsort((ids[j], -np.round(cos, 9), i))
            i, j, cos = i[order], j[order], cos[order]
            keep = np.arange(len(i)) - np.searchsorted(i, i) < k
            out["src"].append(own[i[keep]])
            out["dst"].append(ids[j[keep]])
            out["cos"].append(cos[keep])
    return pd.DataFrame({c: np.concatenate(v) for c, v in out.items()})


def hub(g: Graph, kind: str = "both") -> int:
    """The vertex of the highest degree, the least id on ties: one row to the driver."""
    from edgelane.operators.graph import degrees

    return degrees(g, kind).orderBy(F.desc("degree"), "id").limit(1).first()["id"]
