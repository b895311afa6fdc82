"""Cost and accuracy measures: of logs, of event logs, and of models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgelane.operators.graph import Graph, degrees

#: Published slowdowns to hand-tuned code, (nodes, algorithm, form, slowdown).
PUBLISHED = [
    ("one", "pagerank", "matrix", 1.9), ("one", "pagerank", "vertex-async", 3.6), ("one", "pagerank", "rules", 2.0), ("one", "pagerank", "superstep", 39.0), ("one", "pagerank", "worklist", 1.2),
    ("one", "bfs", "matrix", 2.5), ("one", "bfs", "vertex-async", 9.3), ("one", "bfs", "rules", 7.3), ("one", "bfs", "superstep", 567.8), ("one", "bfs", "worklist", 1.1),
    ("one", "factorization", "matrix", 3.5), ("one", "factorization", "vertex-async", 5.1), ("one", "factorization", "rules", 5.8), ("one", "factorization", "superstep", 54.4), ("one", "factorization", "worklist", 1.1),
    ("one", "triangles", "matrix", 33.9), ("one", "triangles", "vertex-async", 3.2), ("one", "triangles", "rules", 4.7), ("one", "triangles", "superstep", 484.3), ("one", "triangles", "worklist", 2.5),
    ("many", "pagerank", "matrix", 2.5), ("many", "pagerank", "vertex-async", 12.1), ("many", "pagerank", "rules", 7.9), ("many", "pagerank", "superstep", 74.4),
    ("many", "bfs", "matrix", 7.1), ("many", "bfs", "vertex-async", 29.5), ("many", "bfs", "rules", 18.9), ("many", "bfs", "superstep", 494.3),
    ("many", "factorization", "matrix", 3.5), ("many", "factorization", "vertex-async", 7.1), ("many", "factorization", "rules", 7.0), ("many", "factorization", "superstep", 87.9),
    ("many", "triangles", "matrix", 13.1), ("many", "triangles", "vertex-async", 3.6), ("many", "triangles", "rules", 1.5), ("many", "triangles", "superstep", 54.4),
]
#: Seconds before and after transport tuning.
TRANSPORT = [("pagerank", 4.6, 1.9), ("triangles", 7.6, 4.9)]
#: Native bandwidth, (algorithm, nodes, resource, GB/s, percent of the limit).
NATIVE = [
    ("pagerank", 1, "memory", 78.0, 92), ("pagerank", 4, "network", 2.3, 42),
    ("bfs", 1, "memory", 64.0, 74), ("bfs", 4, "memory", 54.0, 63),
    ("factorization", 1, "memory", 47.0, 54), ("factorization", 4, "memory", 35.0, 41),
    ("triangles", 1, "memory", 45.0, 52), ("triangles", 4, "network", 2.2, 40),
]
#: Slowdowns predicted from bytes over peak rate, ranks on several nodes.
PREDICTED = [("matrix", 1.75), ("vertex-async", 9.8), ("rules", 5.6), ("superstep", 32.7)]
#: Traits of the algorithms.
TRAITS = [
    ("pagerank", "directed", "double", "streaming", "8", "all iterations"),
    ("bfs", "undirected", "int", "random", "4", "some iterations"),
    ("factorization", "bipartite", "K doubles", "streaming", "8K", "all iterations"),
    ("triangles", "directed", "long", "streaming", "0-1000000", "one pass"),
]
#: Limits that figures are given in shares of: GB/s of the network, GB of a node's memory.
NETWORK_GBS, MEMORY_GB = 5.5, 64.0


def published(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(PUBLISHED, "nodes string, algorithm string, form string, slowdown double")


def transport(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TRANSPORT, "algorithm string, before double, after double")


def traits(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(TRAITS, "algorithm string, graph string, state string, edge_access string, edge_bytes string, activity string")


# --- of run logs (run, algorithm, form, dataset, iteration, metric, value) -------------


def per_iteration(log: DataFrame) -> DataFrame:
    """Mean seconds of an iteration; what models that stop early and late are compared by."""
    s = log.where("metric = 'seconds' and iteration is not null")
    return s.groupBy("run", "algorithm", "form", "dataset").agg(F.avg("value").alias("seconds_per_iteration"))


def total(log: DataFrame) -> DataFrame:
    return log.where("metric = 'seconds'").groupBy("run", "algorithm", "form", "dataset").agg(F.sum("value").alias("seconds"))


def slowdown(runs: DataFrame, base: str = "native") -> DataFrame:
    """Seconds over those of the ``base`` form on the same dataset; from (algorithm, form,
    dataset, seconds)."""
    b = runs.where(F.col("form") == base).select("algorithm", "dataset", F.col("seconds").alias("_b"))
    return runs.where(F.col("form") != base).join(b, ["algorithm", "dataset"]).select("algorithm", "form", "dataset", (F.col("seconds") / F.col("_b")).alias("slowdown"))


def geomean(col: str | Column) -> Column:
    return F.exp(F.avg(F.ln(col)))


def gap_range(runs: DataFrame, *by: str) -> DataFrame:
    return runs.groupBy(*by).agg(F.min("slowdown").alias("least"), F.max("slowdown").alias("most"))


def weak_scaling(runs: DataFrame) -> DataFrame:
    """(algorithm, form, nodes, efficiency): seconds on the fewest nodes over seconds on n, at
    equal edges a node; 1 is perfect."""
    w = Window.partitionBy("algorithm", "form").orderBy("nodes")
    return runs.select("algorithm", "form", "nodes", (F.first("seconds").over(w) / F.col("seconds")).alias("efficiency"))


def speedup(runs: DataFrame, digits: int = 1) -> DataFrame:
    return runs.select("algorithm", F.round(F.col("before") / F.col("after"), digits).alias("speedup"))


def ablation(steps: DataFrame) -> DataFrame:
    """(algorithm, step, name, gain): seconds of the first step over those of this one; steps
    add to each other."""
    w = Window.partitionBy("algorithm").orderBy("step")
    return steps.select("algorithm", "step", "name", (F.first("seconds").over(w) / F.col("seconds")).alias("gain"))


def efficiency(runs: DataFrame, digits: int = 1) -> DataFrame:
    """Adds percent of limit and the limit that is implied; from (.., achieved, percent)."""
    return runs.withColumn("implied_limit", F.round(F.col("achieved") / F.col("percent") * 100, digits))


def normalise(runs: DataFrame, base: str = "superstep", network: float = NETWORK_GBS, memory: float = MEMORY_GB) -> DataFrame:
    """CPU share, network rate, memory and bytes on a scale to 100; bytes by those of ``base``.
    From (algorithm, form, cpu, rate, memory, bytes)."""
    b = runs.where(F.col("form") == base).select("algorithm", F.col("bytes").alias("_b"))
    j = runs.join(b, "algorithm")
    r = lambda c: F.round(c, 4)
    return j.select("algorithm", "form", r(F.col("cpu") * 100).alias("cpu"), r(F.col("rate") / network * 100).alias("rate"), r(F.col("memory") / memory * 100).alias("memory"), r(F.col("bytes") / F.col("_b") * 100).alias("bytes"))


def predict_slowdown(runs: DataFrame, base: str = "native", factor: float = 2.5) -> DataFrame:
    """Predicted slowdown, bytes over rate by that of ``base``, and whether the one seen lies
    within ``factor`` of it; from (algorithm, form, bytes, rate, seen)."""
    t = F.col("bytes") / F.col("rate")
    b = runs.where(F.col("form") == base).select("algorithm", t.alias("_b"))
    j = runs.where(F.col("form") != base).join(b, "algorithm")
    p = t / F.col("_b")
    return j.select("algorithm", "form", p.alias("predicted"), "seen", (F.greatest(p / F.col("seen"), F.col("seen") / p) <= factor).alias("within"))


def predict_slowdown_mem(runs: DataFrame, base: str = "native") -> DataFrame:
    """The same for what memory limits: (reads + writes) * footprint over bandwidth."""
    t = (F.col("reads") + F.col("writes")) * F.col("footprint") / F.col("bandwidth")
    b = runs.where(F.col("form") == base).select("algorithm", t.alias("_b"))
    return runs.where(F.col("form") != base).join(b, "algorithm").select("algorithm", "form", (t / F.col("_b")).alias("predicted"))


# --- of models ------------------------------------------------------------------------


def message_bytes(g: Graph, algorithm: str, k: int = 8) -> DataFrame:
    """(algorithm, n_bytes) that an iteration or pass sends at most: 8 for each edge, 4 for
    each edge scanned, 8k for each rating, 8 for each entry of the lists that are exchanged."""
    if algorithm == "triangles":
        n = degrees(g, "out").agg(F.sum(F.col("degree") * F.col("degree") * 8).cast("bigint").alias("n_bytes"))
    else:
        each = {"pagerank": 8, "bfs": 4, "factorization": 8 * k}[algorithm]
        n = g.edges.agg((F.count(F.lit(1)) * each).cast("bigint").alias("n_bytes"))
    return n.select(F.lit(algorithm).alias("algorithm"), "n_bytes")


# --- of Spark's event logs ------------------------------------------------------------

_TASK = """Event string, `Stage ID` int,
  `Task Info` struct<`Launch Time`:bigint, `Finish Time`:bigint>,
  `Task Metrics` struct<`Executor Run Time`:bigint, `Executor CPU Time`:bigint, `Peak Execution Memory`:bigint,
    `Disk Bytes Spilled`:bigint, `Input Metrics`:struct<`Bytes Read`:bigint>,
    `Shuffle Read Metrics`:struct<`Remote Bytes Read`:bigint, `Local Bytes Read`:bigint>,
    `Shuffle Write Metrics`:struct<`Shuffle Bytes Written`:bigint>>,
  `Task Executor Metrics` struct<JVMHeapMemory:bigint, OnHeapExecutionMemory:bigint>"""


def event_log(spark: SparkSession, path: str) -> DataFrame:
    """One row for each task that ended, from a folder of event logs, rolling ones too."""
    e = spark.read.option("recursiveFileLookup", True).schema(_TASK).json(path).where("Event = 'SparkListenerTaskEnd'")
    m, info = F.col("Task Metrics"), F.col("Task Info")
    zero = lambda c: F.coalesce(c, F.lit(0).cast("bigint"))
    read = m["Shuffle Read Metrics"]
    return e.select(
        F.col("Stage ID").alias("stage"),
        info["Launch Time"].alias("launched"),
        info["Finish Time"].alias("finished"),
        zero(m["Executor Run Time"]).alias("run_ms"),
        (zero(m["Executor CPU Time"]) / 1e6).alias("cpu_ms"),
        zero(m["Peak Execution Memory"]).alias("peak_bytes"),
        zero(F.col("Task Executor Metrics")["JVMHeapMemory"]).alias("heap_bytes"),
        zero(m["Input Metrics"]["Bytes Read"]).alias("input_bytes"),
        (zero(read["Remote Bytes Read"]) + zero(read["Local Bytes Read"])).alias("shuffle_read_bytes"),
        zero(m["Shuffle Write Metrics"]["Shuffle Bytes Written"]).alias("shuffle_bytes"),
        zero(m["Disk Bytes Spilled"]).alias("spill_bytes"),
    )


def cpu_percent(tasks: DataFrame, cores: int) -> DataFrame:
    wall = F.max("finished") - F.min("launched")
    return tasks.agg((100 * F.sum("cpu_ms") / (F.greatest(wall, F.lit(1)) * cores)).alias("cpu_percent"))


def memory_percent(tasks: DataFrame, capacity: int) -> DataFrame:
    return tasks.agg((100.0 * F.max(F.greatest("peak_bytes", "heap_bytes")) / capacity).alias("memory_percent"))


def bytes_sent(tasks: DataFrame) -> DataFrame:
    return tasks.agg(F.sum("shuffle_bytes").cast("bigint").alias("bytes_sent"))


def peak_rate(tasks: DataFrame) -> DataFrame:
    """(peak_rate): most shuffled bytes a second of any stage."""
    s = tasks.groupBy("stage").agg((F.sum("shuffle_bytes") * 1000 / F.greatest(F.max("finished") - F.min("launched"), F.lit(1))).alias("r"))
    return s.agg(F.max("r").alias("peak_rate"))
