"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from collections.abc import Callable

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from edgelane import session, workloads  # noqa: E402
from edgelane.operators import bfs as B  # noqa: E402
from edgelane.operators import factorize as C  # noqa: E402
from edgelane.operators import pagerank as P  # noqa: E402
from edgelane.operators import triangles as T  # noqa: E402
from edgelane.operators.graph import Graph, symmetrize  # noqa: E402
from edgelane.plans.scratch import settle  # noqa: E402
from edgelane.sources import fixtures as X  # noqa: E402
from edgelane.sources import synth as S  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "*")
#: The tuned form of each algorithm, which slowdowns are counted from.
NATIVE = {"pagerank": "push", "bfs": "frontier", "triangles": "lists", "factorization": "gd_blocks"}


def main() -> None:
    spark = session.build("local", CPUS, spark__driver__memory=os.environ.get("BENCH_MEMORY", "8g"), spark__sql__shuffle__partitions=os.environ.get("BENCH_PARTITIONS", "8"))
    spark.sparkContext.setLogLevel("ERROR")

    def put(g: Graph) -> Graph:
        return Graph(settle(g.vertices), settle(g.edges), g.directed, g.doubled)

    # Graphs are laid out before the clock starts, as the published times do.
    hand, co = put(X.handoff(spark, SF)).place(), put(X.copurchase(spark, SF))
    wide = put(symmetrize(co)).place()
    ratings = settle(X.part_ratings(spark, SF))
    hub = X.hub(wide, "out")
    steps, epochs = 5, 2
    runs: dict[str, Callable[[], object]] = {}
    for f in ("push", "pull", "spmv", "rules", "vertex", "worklist", "async"):
        runs[f"pagerank/{f}"] = lambda f=f: P.pagerank(hand, form=f, max_iter=steps)
    for f in ("frontier", "spmv", "rules", "relax", "vertex"):
        runs[f"bfs/{f}"] = lambda f=f: B.bfs(wide, hub, form=f)
    for f in ("fused", "join", "hash", "ordered", "lists", "matrix"):
        runs[f"triangles/{f}"] = lambda f=f: T.triangles(co, form=f)
    for f in ("gd_blocks", "gd", "gd_replicated", "gd_spmv", "gd_vertex"):
        runs[f"factorization/{f}"] = lambda f=f: C.as_rows(C.factorize(ratings, k=8, method=f, epochs=epochs, phases=4))
    runs["factorization/sgd"] = lambda: C.as_rows(C.factorize(ratings, k=8, method="sgd", gamma0=0.02, epochs=1, blocks=4))

    runs["pagerank/push"]().write.format("noop").mode("overwrite").save()  # warms the session
    seconds = {}
    for name, run in runs.items():
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.perf_counter() - began, 3)
    slow = {}
    for name, s in seconds.items():
        algorithm, form = name.split("/")
        if form != NATIVE[algorithm]:
            slow[name] = round(s / seconds[f"{algorithm}/{NATIVE[algorithm]}"], 2)
    per = {
        "pagerank_seconds_per_iteration": round(seconds["pagerank/push"] / steps, 3),
        "gd_seconds_per_epoch": round(seconds["factorization/gd_blocks"] / epochs, 3),
        "sgd_seconds_per_pass": seconds["factorization/sgd"],
    }
    # Beside the total: ranks and hops over a skewed graph with more edges than job overhead hides.
    large, scale = {}, int(os.environ.get("BENCH_SCALE", "19"))
    if scale:
        big = put(S.rmat_directed(spark, scale, mode="hash")).place()
        both = put(S.rmat_undirected(spark, scale - 2, mode="hash")).place()
        start = X.hub(both, "out")
        more = {f"pagerank/{f}": lambda f=f: P.pagerank(big, form=f, max_iter=3) for f in ("push", "spmv", "vertex")}
        more |= {f"pagerank/{x}": lambda x=x: P.pagerank(big, max_iter=3, layout=x) for x in ("2d", "hubs")}
        more |= {f"bfs/{f}": lambda f=f: B.bfs(both, start, form=f) for f in ("frontier", "relax", "vertex")}
        for name, run in more.items():
            began = time.perf_counter()
            run().write.format("noop").mode("overwrite").save()
            large[name] = round(time.perf_counter() - began, 3)
        large |= {"pagerank_edges": big.edges.count(), "bfs_edges": both.edges.count()}
    edges = {"pagerank_edges": hand.edges.count(), "bfs_edges": wide.edges.count(), "triangle_edges": co.edges.count(), "ratings": ratings.count()}
    print(json.dumps({"metric": "edgelane_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "slowdown": slow, "per_iteration": per, "sizes": edges, "large": large, "sf": SF, "n_queries": len(workloads.QUERIES)}))
    spark.stop()


if __name__ == "__main__":
    main()
