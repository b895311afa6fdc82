"""The experiments: which form wins, and how each measure moves with each parameter.

``python -m edgelane.experiments NAME...`` prints tables; each is a function of a session and
a folder of tables. Absolute seconds are this machine's; ratios are what to compare.
"""

from __future__ import annotations

import shutil
import sys
import tempfile
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgelane import measures as M
from edgelane import session
from edgelane.operators import bfs as B
from edgelane.operators import factorize as C
from edgelane.operators import graph as G
from edgelane.operators import pagerank as P
from edgelane.operators import triangles as T
from edgelane.plans import layout as L
from edgelane.plans.iterate import RunLog
from edgelane.plans.scratch import root, settle
from edgelane.sources import fixtures as X
from edgelane.sources import synth as S

RUNS = "algorithm string, form string, dataset string, seconds double"
#: Which of our forms stands for which programming model; native is the tuned one. The
#: asynchronous vertex programs are change-driven ranks, relaxed hops, hashed closing edges and
#: plain gradients, whose messages are combined and take no turns.
MODELS = {
    "pagerank": {"native": "push", "matrix": "spmv", "rules": "rules", "superstep": "vertex", "vertex-async": "async", "worklist": "worklist"},
    "bfs": {"native": "frontier", "matrix": "spmv", "rules": "rules", "superstep": "vertex", "vertex-async": "relax", "worklist": "worklist"},
    "triangles": {"native": "lists", "matrix": "matrix", "rules": "rules", "superstep": "lists*10", "vertex-async": "hash", "worklist": "ordered"},
    "factorization": {"native": "gd_blocks", "matrix": "gd_spmv", "rules": "gd_replicated", "superstep": "gd_vertex", "vertex-async": "gd", "worklist": "sgd"},
}


def _put(g: G.Graph) -> G.Graph:
    return G.Graph(settle(g.vertices), settle(g.edges), g.directed, g.doubled)


def _seconds(run: Callable[[], DataFrame]) -> float:
    began = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def run_form(algorithm: str, form: str, data, iterations: int = 3) -> DataFrame:
    """One algorithm in one form on a prepared graph or ratings."""
    if algorithm == "pagerank":
        return P.pagerank(data, form=form, max_iter=iterations)
    if algorithm == "bfs":
        return B.bfs(data, X.hub(data, "out"), form=form)
    if algorithm == "triangles":
        form, _, phases = form.partition("*")
        return T.triangles(data, form=form, phases=int(phases or 1))
    gamma = 0.02 if form.startswith("sgd") else 0.002
    return C.as_rows(C.factorize(data, k=4, method=form, gamma0=gamma, epochs=1, phases=4))


def datasets(spark: SparkSession, sf_dir: str, scale: int = 10, algorithms: tuple[str, ...] = tuple(MODELS)) -> dict[str, dict[str, object]]:
    """Inputs of each algorithm: graphs of the tables and a synthetic one."""
    co = lambda: X.copurchase(spark, sf_dir)
    make = {
        "pagerank": {"handoff": lambda: _put(X.handoff(spark, sf_dir)), "trade": lambda: _put(X.trade(spark, sf_dir)), "links": lambda: _put(X.page_links(spark, sf_dir)[0]), "rmat": lambda: _put(S.rmat_directed(spark, scale))},
        "bfs": {"copurchase": lambda: _put(G.symmetrize(co())), "purchases": lambda: _put(X.purchases(spark, sf_dir)), "nearest": lambda: _put(G.symmetrize(X.nearest(spark, sf_dir))), "rmat": lambda: _put(S.rmat_undirected(spark, scale))},
        "triangles": {"copurchase": lambda: _put(co()), "rmat": lambda: _put(S.rmat_oriented(spark, scale))},
        "factorization": {"parts": lambda: settle(X.part_ratings(spark, sf_dir)), "keys": lambda: settle(X.key_ratings(spark, sf_dir)), "rmat": lambda: settle(S.rmat_ratings(spark, scale, 64)), "planted": lambda: settle(S.planted_ratings(spark))},
    }
    return {a: {name: one() for name, one in make[a].items()} for a in algorithms}


def single_node(spark: SparkSession, sf_dir: str, algorithms: tuple[str, ...] = tuple(MODELS), scale: int = 10) -> DataFrame:
    """(algorithm, form, dataset, slowdown) of each model over the tuned form."""
    data = datasets(spark, sf_dir, scale, algorithms)
    rows = []
    for a in algorithms:
        for name, d in data[a].items():
            for model, form in MODELS[a].items():
                rows.append((a, model, name, _seconds(lambda a=a, form=form, d=d: run_form(a, form, d))))
    return M.slowdown(spark.createDataFrame(rows, RUNS))


def geomeans(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    """One slowdown for each algorithm and model."""
    s = single_node(spark, sf_dir, **options)
    return s.groupBy("algorithm", "form").agg(F.round(M.geomean("slowdown"), 2).alias("slowdown")).orderBy("algorithm", "form")


def compare_forms(spark: SparkSession, sf_dir: str, algorithm: str = "pagerank") -> DataFrame:
    """(form, same): whether each form returns the rows of the tuned one."""
    name = {"pagerank": "handoff", "bfs": "copurchase", "triangles": "copurchase"}[algorithm]
    d = datasets(spark, sf_dir, 8, (algorithm,))[algorithm][name]
    out = {}
    for model, form in MODELS[algorithm].items():
        if form == "async":
            continue  # it has a limit of its own, which more steps come near
        rows = run_form(algorithm, form, d).collect()
        out[model] = sorted(tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in rows)
    return spark.createDataFrame([(m, r == out["native"]) for m, r in out.items()], "form string, same boolean")


def weak_scaling(sf_dir: str = "", cores: tuple[int, ...] = (1, 2, 4), scale: int = 11, models: tuple[str, ...] | None = None) -> list[tuple[str, str, int, float]]:
    """(algorithm, model, cores, seconds) with the same edges for each core: a session for each."""
    out = []
    for i, n in enumerate(cores):
        spark = session.build("local", n)
        s = scale + i
        for a, d in (
            ("pagerank", _put(S.rmat_directed(spark, s, mode="hash"))),
            ("bfs", _put(S.rmat_undirected(spark, s, mode="hash"))),
            ("triangles", _put(S.rmat_oriented(spark, s, mode="hash"))),
            ("factorization", settle(S.rmat_ratings(spark, s, 64, mode="hash"))),
        ):
            for model, form in MODELS[a].items():
                if models is None or model in models:
                    run = lambda a=a, form=form, d=d: run_form(a, form, d)
                    _seconds(run)
                    out.append((a, model, n, _seconds(run)))
        spark.stop()
    return out


def growth(spark: SparkSession, sf_dir: str, factors: tuple[str, ...] = ("0.001", "0.01", "0.1"), scale: int = 20) -> DataFrame:
    """(algorithm, dataset, edges, seconds) of the tuned forms over tables of each size that lies
    beside ``sf_dir``, and of ranks and hops over a skewed graph of 2**scale vertices."""
    import os

    folders = [f for x in factors if os.path.isdir(f := os.path.join(os.path.dirname(sf_dir.rstrip("/")), f"sf{x}"))]
    rows = []

    def add(a: str, name: str, d) -> None:
        size = d.count() if isinstance(d, DataFrame) else d.edges.count()
        rows.append((a, name, size, _seconds(lambda: run_form(a, MODELS[a]["native"], d))))

    for sf in folders or [sf_dir]:
        name, co = os.path.basename(sf), _put(X.copurchase(spark, sf))
        add("pagerank", name, _put(X.handoff(spark, sf)))
        add("triangles", name, co)
        add("bfs", name, _put(G.symmetrize(co)))
        add("factorization", name, settle(X.part_ratings(spark, sf)))
    if scale:
        add("pagerank", f"rmat{scale}", _put(S.rmat_directed(spark, scale, mode="hash")))
        add("bfs", f"rmat{scale - 2}", _put(S.rmat_undirected(spark, scale - 2, mode="hash")))
    return spark.createDataFrame(rows, "algorithm string, dataset string, edges bigint, seconds double")


def measured(sf_dir: str, algorithms: tuple[str, ...] = tuple(MODELS), cores: int = 4, memory_gb: float = 8.0) -> list[tuple]:
    """(algorithm, model, cpu percent, memory percent, peak rate, bytes, seconds) of each model
    on the algorithm's first input, from the event logs of a session for each run."""
    out = []
    for a in algorithms:
        for model, form in MODELS[a].items():
            log = tempfile.mkdtemp(prefix=f"{a}-{model}-")
            spark = session.build("measured", cores, spark__eventLog__dir=f"file://{log}", spark__sql__shuffle__partitions="8")
            data = next(iter(datasets(spark, sf_dir, 8, (a,))[a].values()))
            began = time.time() * 1000
            seconds = _seconds(lambda a=a, f=form, d=data: run_form(a, f, d))
            spark.stop()
            spark = session.build("local", cores)
            t = M.event_log(spark, log).where(F.col("launched") >= began)
            row = [f(t).first()[0] for f in (lambda t: M.cpu_percent(t, cores), lambda t: M.memory_percent(t, int(memory_gb * 1e9)), M.peak_rate, M.bytes_sent)]
            out.append((a, model, *map(float, row), seconds))
            spark.stop()
            shutil.rmtree(log, ignore_errors=True)
    return out


_MEASURED = "algorithm string, form string, cpu double, memory double, rate double, bytes double, seconds double"


def system_metrics(sf_dir: str, **options) -> list[tuple]:
    """The models' figures on one scale to 100: bytes by those of supersteps, rates by the largest."""
    rows = measured(sf_dir, **options)
    spark = session.build("local")
    most = max(r[4] for r in rows)
    t = spark.createDataFrame(rows, _MEASURED)
    n = M.normalise(t.withColumn("cpu", F.col("cpu") / 100), network=most, memory=100.0)
    out = [tuple(r) for r in n.orderBy("algorithm", "form").collect()]
    spark.stop()
    return out


def predicted(sf_dir: str, **options) -> list[tuple]:
    """(algorithm, model, slowdown predicted from bytes over peak rate, slowdown seen, within 2.5)."""
    rows = measured(sf_dir, **options)
    spark = session.build("local")
    t = spark.createDataFrame(rows, _MEASURED)
    base = t.where("form = 'native'").select("algorithm", F.col("seconds").alias("_s"))
    runs = t.join(base, "algorithm").select("algorithm", "form", F.greatest("bytes", F.lit(1.0)).alias("bytes"), F.greatest("rate", F.lit(1.0)).alias("rate"), (F.col("seconds") / F.col("_s")).alias("seen"))
    out = [tuple(r) for r in M.predict_slowdown(runs).orderBy("algorithm", "form").collect()]
    spark.stop()
    return out


def ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cumulative steps of ranks, hops and triangles: combined messages, placed edges, hubs on
    their own, frontiers, bit vectors, phases that overlap nothing."""
    hand = X.handoff(spark, sf_dir)
    raw = G.Graph(hand.vertices, settle(hand.edges))
    g = _put(hand)
    co = _put(X.copurchase(spark, sf_dir))
    both = _put(G.symmetrize(co))
    hub = X.hub(both, "out")
    rows = [
        ("pagerank", 0, "messages uncombined", _seconds(lambda: P.pagerank(raw, max_iter=4, combine=False))),
        ("pagerank", 1, "combined", _seconds(lambda: P.pagerank(raw, max_iter=4))),
        ("pagerank", 2, "vertices and edges written once", _seconds(lambda: P.pagerank(g, max_iter=4))),
        ("pagerank", 3, "hubs dealt by target", _seconds(lambda: P.pagerank(g, max_iter=4, layout="hubs"))),
        ("triangles", 0, "product matrix", _seconds(lambda: T.triangles(co, form="matrix"))),
        ("triangles", 1, "fused wedges", _seconds(lambda: T.triangles(co, form="fused"))),
        ("triangles", 2, "words of bits", _seconds(lambda: T.triangles(co, form="bitmap"))),
        ("triangles", 3, "lists", _seconds(lambda: T.triangles(co))),
        ("bfs", 0, "all edges each round", _seconds(lambda: B.bfs(both, hub, form="relax"))),
        ("bfs", 1, "frontier only", _seconds(lambda: B.bfs(both, hub))),
        ("bfs", 2, "bit vector of the visited", _seconds(lambda: B.bfs(both, hub, visited="bitmap"))),
    ]
    return M.ablation(spark.createDataFrame(rows, "algorithm string, step int, name string, seconds double"))


def compression(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(kind, n_bytes) of one frontier: all vertices of the co-purchase graph."""
    v = X.copurchase(spark, sf_dir).vertices
    parts = [L.encode_frontier(v, k) for k in ("plain", "delta", "bitmap")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def phases(spark: SparkSession, sf_dir: str, counts: tuple[int, ...] = (1, 10, 100)) -> DataFrame:
    """(algorithm, phases, result, seconds) of triangles and of a pass of gradients: the count and
    the error stay, waiting grows, what is in flight shrinks."""
    g = _put(X.copurchase(spark, sf_dir, 2))
    r = settle(X.part_ratings(spark, sf_dir))
    rows = []
    for n in counts:
        began = time.perf_counter()
        found = T.triangles(g, form="lists", phases=n).first()[0]
        rows.append(("triangles", n, float(found), time.perf_counter() - began))
    for n in counts[:2]:
        began = time.perf_counter()
        m = C.factorize(r, k=4, method="gd_vertex", epochs=1, phases=n, measure=True)
        rows.append(("factorization", n, round(m.log.values("rmse")[-1], 6), time.perf_counter() - began))
    return spark.createDataFrame(rows, "algorithm string, phases int, result double, seconds double")


def transport(sf_dir: str, cores: int = 4) -> list[tuple[str, str, float]]:
    """(algorithm, model, profile, seconds) before and after the transport settings of a session,
    of the rules forms, which the settings are published for, and the tuned ones."""
    out = []
    for profile in ("net_before", "net_after"):
        spark = session.build(profile, cores)
        for a, d in (("pagerank", _put(X.handoff(spark, sf_dir))), ("triangles", _put(X.copurchase(spark, sf_dir)))):
            for model in ("rules", "native"):
                run = lambda a=a, d=d, m=model: run_form(a, MODELS[a][m], d)
                _seconds(run)
                out.append((a, model, profile, _seconds(run)))
        spark.stop()
    return out


def convergence(spark: SparkSession, target: float = 0.1) -> DataFrame:
    """(method, gamma0, iterations) to an error near the noise of planted ratings."""
    r = settle(S.planted_ratings(spark))
    common = {"k": 3, "reg_user": 0.001, "reg_item": 0.001}
    rows = []
    for method, gamma, most in (("gd", 0.005, 260), ("gd", 0.01, 140), ("sgd", 0.05, 40), ("sgd", 0.1, 30)):
        n = C.iterations_to(r, target, method=method, gamma0=gamma, epochs=most, **common)
        rows.append((method, gamma, n))
    return spark.createDataFrame(rows, "method string, gamma0 double, iterations int")


def per_iteration(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of an iteration of each form of ranks, from run logs."""
    g = _put(X.handoff(spark, sf_dir))
    out = None
    for form in ("push", "pull"):
        log = RunLog("pagerank", form, "handoff")
        P.pagerank(g, form=form, max_iter=4, log=log).count()
        f = log.frame(spark)
        out = f if out is None else out.unionByName(f)
    return M.per_iteration(out)


def main(names: list[str]) -> None:
    sf = "/root/testdata/sf0.01"
    with_session = {"geomeans": geomeans, "ablation": ablation, "compression": compression, "phases": phases, "per_iteration": per_iteration, "compare_forms": compare_forms, "convergence": lambda s, _: convergence(s), "growth": growth}
    own_session = {"weak_scaling": weak_scaling, "transport": transport, "system_metrics": system_metrics, "predicted": predicted}
    for name in names or [*with_session, *own_session]:
        print(f"== {name}")
        if name in with_session:
            spark = session.build("local")
            print("scratch:", root(spark))
            with_session[name](spark, sf).show(100, False)
            spark.stop()
        else:
            for row in own_session[name](sf):
                print(*row)


if __name__ == "__main__":
    main(sys.argv[1:])
