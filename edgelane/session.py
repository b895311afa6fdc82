"""Session builders and configuration profiles.

Queries run in whatever session they are given and change none of its start-up
settings; profiles are for sessions of our own (bench, tests, notebooks).
"""

from __future__ import annotations

from pyspark.sql import SparkSession

_COMMON = {
    "spark.sql.session.timeZone": "UTC",
    "spark.sql.adaptive.enabled": "true",
    "spark.sql.adaptive.skewJoin.enabled": "true",
    "spark.ui.showConsoleProgress": "false",
}

PROFILES: dict[str, dict[str, str]] = {
    "local": {**_COMMON, "spark.ui.enabled": "false", "spark.sql.shuffle.partitions": "8"},
    "cluster": {
        **_COMMON,
        "spark.io.compression.codec": "zstd",
        "spark.sql.adaptive.advisoryPartitionSizeInBytes": "200m",
        "spark.sql.adaptive.coalescePartitions.enabled": "true",
        "spark.sql.files.maxPartitionBytes": "256m",
        "spark.serializer": "org.apache.spark.serializer.KryoSerializer",
        "spark.memory.offHeap.enabled": "true",
        "spark.memory.offHeap.size": "8g",
    },
    # One connection, small requests, nothing compressed, and the tuned counterpart.
    "net_before": {
        **_COMMON,
        "spark.shuffle.io.numConnectionsPerPeer": "1",
        "spark.reducer.maxSizeInFlight": "1m",
        "spark.shuffle.compress": "false",
    },
    "net_after": {
        **_COMMON,
        "spark.shuffle.io.numConnectionsPerPeer": "4",
        "spark.reducer.maxSizeInFlight": "96m",
        "spark.shuffle.compress": "true",
        "spark.io.compression.codec": "zstd",
    },
    "measured": {**_COMMON, "spark.eventLog.enabled": "true", "spark.eventLog.rolling.enabled": "false"},
    "plan_sort_merge": {**_COMMON, "spark.sql.autoBroadcastJoinThreshold": "-1"},
    "plan_hash": {**_COMMON, "spark.sql.autoBroadcastJoinThreshold": "-1", "spark.sql.join.preferSortMergeJoin": "false"},
}


def shuffle_partitions(bytes_in_largest_exchange: int, target: int = 200 << 20, least: int = 8) -> int:
    """Partitions so that each holds about ``target`` bytes."""
    return max(least, -(-bytes_in_largest_exchange // target))


def edges_that_fit(node_memory: int, bytes_per_edge: int = 16, share: float = 0.5) -> int:
    """Edges for which ``share`` of a node's memory is enough: the load of a weak-scaling run."""
    return int(node_memory * share) // bytes_per_edge


def executors_per_node(node_memory: int, peak_per_worker: int, cores: int) -> int:
    """As many workers as memory allows, no more than cores."""
    return max(1, min(cores, node_memory // max(1, peak_per_worker)))


def build(profile: str = "local", cpus: int | str = "*", **extra: str) -> SparkSession:
    conf = PROFILES[profile] | {k.replace("__", "."): v for k, v in extra.items()}
    builder = SparkSession.builder.master(f"local[{cpus}]").appName(f"edgelane-{profile}")
    for k, v in conf.items():
        builder = builder.config(k, v)
    return builder.getOrCreate()
