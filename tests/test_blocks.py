"""Triangles by blocks of sources, on tables whose wedges would be too many to exchange."""

import pytest

from edgelane import workloads
from edgelane.operators import graph as G
from edgelane.operators import triangles as T
from edgelane.sources import fixtures as X


@pytest.mark.parametrize("form", T.FORMS)
def test_blocks_count_all_triangles(spark, sf_dir, form):
    g = workloads._settled_edges(X.copurchase(spark, sf_dir))
    assert T.in_blocks(g, form, 3_000).groupBy().sum("n").first()[0] == 125968


def test_blocks_of_other_counts(spark, sf_dir, monkeypatch):
    g = workloads._settled_edges(X.copurchase(spark, sf_dir))
    monkeypatch.setattr(T, "MAX_WEDGES", 0)
    assert T.closed_edges(g).first()[0] == 8492
    assert T.triangles_undirected(g).first()[0] == T.triangles_undirected(G.symmetrize(g)).first()[0] == 125968
    assert T.triangles(g, order="degree").first()[0] == 125968


def test_block_plan_exchanges_no_wedges(spark, sf_dir):
    e = workloads._settled_edges(X.copurchase(spark, sf_dir)).edges
    plan = T._block_join(e, e)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan and plan.count("BroadcastHashJoin") >= 2


def test_no_edges_no_blocks(spark):
    assert T.in_blocks(G.from_edges(spark.createDataFrame([], "src bigint, dst bigint")), "join").count() == 0
