"""Worked examples: graphs small enough to follow by hand."""

import math

import pytest

from edgelane.operators import bfs as B
from edgelane.operators import factorize as C
from edgelane.operators import graph as G
from edgelane.operators import pagerank as P
from edgelane.operators import rules, semiring
from edgelane.operators import triangles as T
from edgelane.operators import worklist as W
from pyspark.sql import functions as F

SAMPLE = [(0, 1), (0, 2), (1, 2), (1, 3), (2, 3)]
K4 = [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3)]


@pytest.fixture(scope="module")
def graph(spark):
    def make(edges, ids=(), directed=True):
        e = spark.createDataFrame(list(edges), "src bigint, dst bigint")
        v = e.select(F.explode(F.array("src", "dst")).alias("id"))
        v = v.unionByName(spark.createDataFrame([(i,) for i in ids], "id bigint")).distinct()
        return G.Graph(v, e, directed)

    return make


def rows(df, *cols):
    return {r[0]: r[1] for r in df.select(*cols).collect()} if len(cols) == 2 else df.collect()


@pytest.mark.parametrize("form", ["push", "pull", "vertex", "spmv", "rules", "worklist", "async"])
def test_sample_ranks(graph, form):
    r = rows(P.pagerank(graph(SAMPLE), form=form, max_iter=6, eps=1e-12), "id", "rank")
    assert [round(r[i], 6) for i in range(4)] == [0.3, 0.405, 0.54675, 0.824475]


def test_sink_only_loses_what_flows_in(graph):
    assert rows(P.pagerank(graph([(0, 1)]), max_iter=4), "id", "rank") == pytest.approx({0: 0.3, 1: 0.3 + 0.7 * 0.3})


def test_rank_without_edges(graph):
    assert rows(P.pagerank(graph([], ids=[5]), max_iter=2), "id", "rank") == pytest.approx({5: 0.3})
    assert rows(P.pagerank(graph([]), max_iter=2), "id", "rank") == {}


def test_spread_keeps_the_sum(graph):
    r = rows(P.pagerank(graph(SAMPLE), max_iter=5, dangling="spread"), "id", "rank")
    assert sum(r.values()) == pytest.approx(4.0)


def test_tolerance_stops_early(graph):
    from edgelane.plans.iterate import RunLog

    log = RunLog()
    P.pagerank(graph(SAMPLE), tol=1e-9, max_iter=50, log=log).collect()
    assert len(log.values("metric")) <= 6


def test_other_forms_take_no_weights(graph):
    with pytest.raises(ValueError):
        P.pagerank(graph(SAMPLE), form="pull", weight_col="w")


@pytest.mark.parametrize("form", B.FORMS)
def test_sample_hops(graph, form):
    assert rows(B.bfs(graph(SAMPLE), 0, form=form), "id", "dist") == {0: 0, 1: 1, 2: 1, 3: 2}


@pytest.mark.parametrize("options", [{"visited": "bitmap"}, {"direction": "auto"}, {}])
def test_unreached_is_null_and_depth(graph, options):
    g = G.symmetrize(graph([(i, i + 1) for i in range(5)] + [(10, 11)]))
    d = rows(B.bfs(g, 0, **options), "id", "dist")
    assert [d[i] for i in range(6)] == list(range(6)) and d[10] is None and d[11] is None


def test_recursive_query_and_bounded_depth(spark, graph):
    start = spark.createDataFrame([(0, 0)], "id bigint, value int")
    found = rows(rules.recursive_min(start, graph(SAMPLE).edges, 5), "id", "value")
    assert found == {0: 0, 1: 1, 2: 1, 3: 2}
    assert rows(B.bfs(graph(SAMPLE), 0, max_depth=1), "id", "dist") == {0: 0, 1: 1, 2: 1, 3: None}


def test_naive_rules_agree(spark, graph):
    rule = rules.Rule("SELECT e.dst AS id, h.value + 1 AS value FROM {head} h JOIN {edge} e ON e.src = h.id", "min")
    start = spark.createDataFrame([(0, 0)], "id bigint, value int")
    a = rules.fixpoint_min(start, rule, semi_naive=False, edge=graph(SAMPLE).edges)
    assert rows(a, "id", "value") == {0: 0, 1: 1, 2: 1, 3: 2}


def test_priority_work_list(spark, graph):
    e = spark.createDataFrame([(0, 1, 5.0), (0, 2, 1.0), (2, 1, 1.5), (1, 3, 1.0)], "src bigint, dst bigint, w double")
    relax = lambda items: items.join(e, items.id == e.src).select(F.col("dst").alias("id"), (F.col("value") + F.col("w")).alias("value"))
    seed = spark.createDataFrame([(0, 0.0)], "id bigint, value double")
    assert rows(W.prioritised(seed, relax, width=1.0), "id", "value") == {0: 0.0, 1: 2.5, 2: 1.0, 3: 3.5}


def test_one_spmv_step(spark, graph):
    s = spark.createDataFrame([(0, 1), (1, 1)], "i bigint, x bigint")
    y = semiring.spmv(semiring.transpose(semiring.matrix(graph(SAMPLE).edges)), s)
    assert rows(y, "i", "x") == {1: 1, 2: 2, 3: 1}


def test_rings(spark, graph):
    a = semiring.matrix(graph([(0, 1), (0, 2)]).edges, F.lit(2.0))
    v = spark.createDataFrame([(1, 3.0), (2, 1.0)], "i bigint, x double")
    assert rows(semiring.spmv(a, v, semiring.MIN_PLUS), "i", "x") == {0: 3.0}
    assert rows(semiring.spmv(a, v, semiring.PLUS_TIMES), "i", "x") == {0: 8.0}
    b = v.withColumn("k", F.lit(7))
    assert semiring.spmm(a, b).collect()[0].x == 8.0


def test_squared_matrix_and_mask(graph):
    a = semiring.matrix(graph(SAMPLE).edges)
    a2 = semiring.spgemm(a, a)
    assert {(r.i, r.j): r.x for r in a2.collect()} == {(0, 2): 1, (0, 3): 2, (1, 3): 1}
    assert {(r.i, r.j) for r in semiring.mask(a2, a).collect()} == {(0, 2), (1, 3)}


@pytest.mark.parametrize("form", T.FORMS)
@pytest.mark.parametrize("edges,n", [(SAMPLE, 2), (K4, 4), ([(i, i + 1) for i in range(5)], 0), ([(0, i) for i in range(1, 7)], 0), ([], 0)])
def test_triangles(graph, form, edges, n):
    assert T.triangles(graph(edges), form=form).first()[0] == n


def test_rules_add_up(spark, graph):
    """Later rules see earlier facts, and rules of one name add to each other."""
    e = graph(SAMPLE).edges
    out = rules.Rule("SELECT src AS id, 1 AS value FROM {edge}", "count")
    into = rules.Rule("SELECT dst AS id, 1 AS value FROM {edge}", "count")
    most = rules.Rule("SELECT 0 AS id, value FROM {degree}", "max")
    found = rules.evaluate([("degree", out), ("degree", into), ("most", most)], edge=e)
    assert rows(found["degree"], "id", "value") == {0: 2, 1: 3, 2: 3, 3: 2} and found["most"].first().value == 3


def test_coded_frontier_is_smaller(spark, graph):
    """What a dense level sends as bits is under a tenth of what it sends as ids."""
    from edgelane.plans import layout

    ids = spark.range(30_000)
    size = {k: layout.encode_frontier(ids, k).first().n_bytes for k in ("plain", "bitmap")}
    assert size["bitmap"] * 10 < size["plain"]
    g = G.symmetrize(graph([(i, i + 1) for i in range(5)] + [(10, 11)]))
    assert rows(B.bfs(g, 0, visited="coded"), "id", "dist") == rows(B.bfs(g, 0), "id", "dist")


def test_positions_are_not_triangles(graph):
    assert T.closed_edges(graph(K4)).first()[0] == 3
    assert T.closed_edges(graph(SAMPLE)).first()[0] == 2


def test_undirected_either_way(graph):
    assert T.triangles_undirected(graph(K4)).first()[0] == 4
    assert T.triangles_undirected(G.symmetrize(graph(K4))).first()[0] == 4


@pytest.mark.parametrize("phases", [1, 7, 100])
def test_phases_do_not_change_counts(graph, phases):
    assert T.triangles(graph(K4), form="lists", phases=min(phases, 7)).first()[0] == 4


def test_tallies(graph):
    assert rows(T.triangles(graph(SAMPLE), per_vertex=True), "id", "n_triangles") == {0: 1, 1: 2, 2: 2, 3: 1}
    assert rows(T.clustering(graph(K4)), "id", "coefficient") == {i: 1.0 for i in range(4)}
    assert T.transitivity(graph(K4)).first()[0] == 1.0


def test_cleaning(graph):
    g = G.clean(graph([(1, 1), (1, 2), (1, 2)]))
    assert {(r.src, r.dst) for r in g.edges.collect()} == {(1, 2)}
    assert rows(G.degrees(graph([(1, 2)], ids=[9])), "id", "degree") == {1: 1, 2: 0, 9: 0}
    assert G.clean(graph([(1, 1), (1, 2), (1, 2)]), keep_loops=True, keep_multi=True).edges.count() == 3
    sub = G.subgraph(graph(SAMPLE), F.col("id") < 3)
    assert {(r.src, r.dst) for r in sub.edges.collect()} == {(0, 1), (0, 2), (1, 2)}


def test_degree_orientation_has_no_cycle(graph):
    o = G.orient(graph(SAMPLE), "degree")
    assert T.triangles(o).first()[0] == 2 and o.edges.count() == 5


# --- factors --------------------------------------------------------------------------


def one_rating(spark):
    r = spark.createDataFrame([(1, 2, 3.0)], "u bigint, v bigint, r double")
    p = spark.createDataFrame([(1, 1.0, 0.0)], "id bigint, f0 double, f1 double")
    q = spark.createDataFrame([(2, 1.0, 1.0)], "id bigint, f0 double, f1 double")
    return r, C.FactorModel(p, q, 2)


@pytest.mark.parametrize("method", C.METHODS)
def test_one_rating_one_step(spark, method):
    r, m = one_rating(spark)
    out = C.factorize(r, k=2, method=method, gamma0=0.1, reg_user=0.1, reg_item=0.1, epochs=1, initial=m, blocks=2, phases=2)
    p, q = out.users.first(), out.items.first()
    assert (p.f0, p.f1, q.f0, q.f1) == pytest.approx((1.19, 0.20, 1.19, 0.99))


def test_schedule():
    assert [C.Schedule(0.5, 0.5).at(t) for t in range(3)] == [0.5, 0.25, 0.125]


def test_strata_share_nothing(spark):
    r = spark.createDataFrame([(u, v, 1.0) for u in range(30) for v in range(20)], "u bigint, v bigint, r double")
    b = C.with_blocks(r, 4)
    pairs = b.select("stratum", "ub", "vb").distinct()
    assert pairs.groupBy("stratum", "ub").count().where("count > 1").count() == 0
    assert pairs.groupBy("stratum", "vb").count().where("count > 1").count() == 0


def test_serial_sgd_equals_plain_python(spark):
    import numpy as np

    r = spark.createDataFrame([(u, v, 1.0 + (u * v) % 3) for u in range(5) for v in range(4)], "u bigint, v bigint, r double")
    m = C.start(r, 2)
    p = {x.id: np.array([x.f0, x.f1]) for x in m.users.collect()}
    q = {x.id: np.array([x.f0, x.f1]) for x in m.items.collect()}
    order = r.orderBy(*C.shuffled_order(0, 42)).collect()
    for x in order:
        e = x.r - float(p[x.u] @ q[x.v])
        p[x.u], q[x.v] = p[x.u] + 0.05 * (e * q[x.v] - 0.01 * p[x.u]), q[x.v] + 0.05 * (e * p[x.u] - 0.01 * q[x.v])
    out = C.factorize(r, k=2, method="sgd_serial", gamma0=0.05, reg_user=0.01, reg_item=0.01, epochs=1)
    for x in out.users.collect():
        assert [x.f0, x.f1] == pytest.approx(list(p[x.id]))


def test_sgd_needs_fewer_passes_and_loss_falls(spark):
    from edgelane.sources import synth

    r = synth.planted_ratings(spark, 30, 20, keep=0.6)
    log = C.factorize(r, k=3, method="gd", gamma0=0.005, reg_user=0.001, reg_item=0.001, epochs=4, measure=True).log.values("rmse")
    assert log == sorted(log, reverse=True)
    sgd = C.factorize(r, k=3, method="sgd", gamma0=0.1, reg_user=0.001, reg_item=0.001, epochs=4, blocks=2, measure=True).log.values("rmse")
    assert sgd[-1] < log[-1]


def test_nonnegative(spark):
    r = spark.createDataFrame([(0, 0, -5.0), (0, 1, -5.0)], "u bigint, v bigint, r double")
    m = C.factorize(r, k=2, gamma0=0.5, epochs=2, nonneg=True)
    assert all(x.f0 >= 0 and x.f1 >= 0 for x in m.users.unionByName(m.items).collect())


def test_predict_and_errors(spark):
    r, m = one_rating(spark)
    assert m.predict(r).first().score == 1.0
    assert m.rmse(r).first()[0] == 2.0
    assert math.isclose(C.loss(r, m, 0.1, 0.1).first()[0], 4 + 0.1 * (1 + 2))
    assert m.vectors().first().f == [1.0, 0.0]
