"""Layouts, loops, plans, measures, streams."""

import time

import pytest

from edgelane import measures as M
from edgelane.operators import bfs as B
from edgelane.operators import factorize as C
from edgelane.operators import graph as G
from edgelane.operators import pagerank as P
from edgelane.operators import triangles as T
from edgelane.plans import iterate, layout, planner
from edgelane.plans.scratch import settle
from edgelane.sources import fixtures as X
from edgelane.sources import readers, sinks, synth
from pyspark.sql import functions as F


def ids(spark, values):
    return spark.createDataFrame([(v,) for v in values], "id bigint")


def test_bitmaps(spark):
    some = [0, 7, 8, 32767, 32768, 100000]
    b = layout.bitmap(ids(spark, some))
    assert sorted(r.id for r in layout.bitmap_ids(b).collect()) == some
    left = layout.not_in_bitmap(ids(spark, [7, 9, 32768, 70000]), b)
    assert sorted(r.id for r in left.collect()) == [9, 70000]


def test_delta_round_trip(spark):
    df = spark.createDataFrame([(1, 5), (1, 9), (1, 300), (2, 4)], "k bigint, id bigint")
    coded = layout.delta_encode(df, "k")
    assert sorted(r.delta for r in coded.collect()) == [4, 4, 5, 291]
    placed = coded.withColumn("place", F.col("id"))
    assert sorted(r.id for r in layout.delta_decode(placed, "k").collect()) == [4, 5, 9, 300]


def test_frontier_codings(spark):
    f = ids(spark, range(1000))
    size = {k: layout.encode_frontier(f, k).first().n_bytes for k in ("plain", "delta", "bitmap")}
    assert size == {"plain": 8000, "delta": 1000, "bitmap": 4096}


def test_varint(spark):
    df = ids(spark, [0, 127, 128, 16384])
    assert [r[0] for r in df.orderBy("id").select(layout.varint_bytes("id")).collect()] == [1, 1, 2, 3]


def test_partitions_keep_edges(spark, sf_dir):
    g = X.handoff(spark, sf_dir)
    n = g.edges.count()
    for parts in (layout.part_1d(g, 4), layout.part_1d_balanced(g, 4), layout.part_2d(g, 4), layout.replicate_hubs(g, 4, 3)):
        assert parts.count() == n and parts.select("src", "dst").distinct().count() == n
    with pytest.raises(ValueError):
        layout.part_2d(g, 5)


def test_salted_join_is_a_join(spark):
    a = spark.createDataFrame([(k, i) for k in (1, 1, 1, 2) for i in range(3)], "k int, x int")
    b = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c")], "k int, y string")
    plain = sorted(map(tuple, a.join(b, "k").collect()))
    assert sorted(map(tuple, planner.salt_hubs(a, b, "k", spark.createDataFrame([(1,)], "k int"), 4).collect())) == plain


def test_ranks_with_hubs_and_without_combining_agree(spark, sf_dir):
    g = X.handoff(spark, sf_dir)
    a = {r.id: round(r.rank, 9) for r in P.pagerank(g, max_iter=2).collect()}
    assert a == {r.id: round(r.rank, 9) for r in P.pagerank(g, max_iter=2, combine=False).collect()}
    assert sum(a.values()) == pytest.approx(len(a))


def test_each_step_of_ranks_has_one_exchange(spark, sf_dir):
    g = X.handoff(spark, sf_dir)
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for steps in (1, 3):
            df = P.pagerank(g, max_iter=steps)
            assert planner.exchange_count(df) == steps
            assert sum(r["rank"] for r in df.collect()) == pytest.approx(15)
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)


def test_a_hub_is_dealt_out(spark, tmp_path):
    """One source of a million edges: no bucket holds them all, and ranks and hops stay."""
    e = spark.range(1_000_000).select(F.lit(0).cast("bigint").alias("src"), (F.col("id") + 1).alias("dst"))
    e = settle(e.unionByName(spark.range(20_000).select((F.col("id") + 1).alias("src"), ((F.col("id") * 7919) % 900_000 + 1).alias("dst"))))
    g = G.Graph(settle(spark.range(1_000_001)), e)
    biggest = lambda df: df.groupBy(F.input_file_name()).count().agg(F.max("count")).first()[0]
    one, grid, hubs = (layout.spread(e, x, 16) for x in layout.LAYOUTS)
    assert biggest(one.edges) >= 1_000_000
    assert biggest(hubs.edges) < 5_000 and biggest(hubs.hub_edges) < 100_000 and hubs.hubs.count() == 1
    assert biggest(grid.edges) < 600_000 and grid.side == 4
    total = {x: P.pagerank(g, max_iter=2, layout=x).agg(F.sum(F.round("rank", 9)).cast("decimal(20,6)")).first()[0] for x in layout.LAYOUTS}
    assert len(set(total.values())) == 1
    far = {x: {r.dist: r.n for r in B.level_histogram(B.bfs(g, 0, layout=x)).collect()} for x in layout.LAYOUTS}
    assert far["hubs"] == far["2d"] == far["1d"] == {0: 1, 1: 1_000_000}
    o = G.orient(g)
    assert T.has_hubs(o) and T.triangles(o).first()[0] == T.triangles(o, form="fused", order="given").first()[0]


def test_blocks_are_sized_by_counts():
    assert C.grid_side(10) == 1 and C.grid_side(10, 8) == 3 and C.grid_side(18_000_001) == 4 and C.grid_side(18_000_000) == 3


def test_filters_and_columns_reach_the_scan(spark, sf_dir):
    df = readers.table(spark, sf_dir, "lineitem").where("l_quantity > 40").select("l_orderkey")
    assert "GreaterThan(l_quantity,40.0)" in planner.pushed_filters(df)[0]
    assert "l_comment" not in planner.read_schemas(df)[0] and "l_partkey" not in planner.read_schemas(df)[0]


def test_fused_form_makes_no_product(spark, sf_dir):
    g = X.copurchase(spark, sf_dir)
    g = G.Graph(settle(g.vertices), settle(g.edges))
    a, b = (planner.initial_plan(f(g, g.edges)).count("HashAggregate") for f in (T._fused, T._matrix))
    assert a < b
    m = g.edges.select(F.col("src").alias("i"), F.col("dst").alias("j"))
    assert planner.fuse_masked_product(m, m, m).count() == T.triangles(g).first()[0]


def test_choose_form():
    assert planner.choose_form(shared_memory=True, n_edges=1000) == "pull"
    assert planner.choose_form(shared_memory=False, n_edges=10**12) == "push"


def test_loop_stops_and_complains(spark):
    start = spark.createDataFrame([(1, 8.0)], "id bigint, x double")
    half = lambda s, t: s.select("id", (F.col("x") / 2).alias("x"))
    gap = lambda a, b: b.agg(F.max("x"))
    out = iterate.loop(start, half, max_iter=10, stop=gap, done=lambda x: x <= 1.0)
    assert out.first().x == 1.0
    with pytest.raises(iterate.DidNotConverge):
        iterate.loop(start, half, max_iter=1, stop=gap, done=lambda x: x <= 1.0, must_converge=True)


def test_generators_have_their_counts(spark):
    e = synth.rmat(spark, 10)
    d = e.where("src != dst").select("src", "dst").distinct()
    assert (e.count(), d.count()) == (16384, 12117)
    assert d.groupBy("src").count().agg(F.max("count")).first()[0] == 353
    assert synth.rmat_oriented(spark, 10).edges.count() == 14491
    assert T.triangles(synth.rmat_oriented(spark, 10, abc=synth.TRAVERSAL)).first()[0] == 77237
    assert synth.rmat_ratings(spark, 10, 64).count() == 12621
    # The other hash draws other graphs of the same shape.
    h = synth.rmat(spark, 10, mode="hash").where("src != dst").select("src", "dst").distinct()
    assert 11500 < h.count() < 12800
    uniform = synth.uniform_ratings(spark, 1024, 1024, 16384)
    assert uniform.groupBy("u").count().agg(F.max("count")).first()[0] < 60


def test_fixture_counts(spark, sf_dir):
    assert X.copurchase(spark, sf_dir).edges.count() == 8899
    assert X.copurchase(spark, sf_dir, 3).edges.count() == 433
    assert X.handoff(spark, sf_dir).edges.count() == 208
    assert X.part_ratings(spark, sf_dir).count() == 5382
    assert X.key_ratings(spark, sf_dir).count() == 739
    assert X.trade(spark, sf_dir).edges.count() == 250
    assert X.page_link_keys(spark, sf_dir).count() == 279
    assert X.nearest(spark, sf_dir).edges.count() == 2500
    assert T.triangles(X.copurchase(spark, sf_dir)).first()[0] == 125968
    assert T.closed_edges(X.copurchase(spark, sf_dir)).first()[0] == 8492


def test_sources_and_sinks(spark, tmp_path):
    e = spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")
    sinks.write_csv(e, f"{tmp_path}/c")
    sinks.write_orc(e, f"{tmp_path}/o")
    sinks.write_parquet(layout.part_1d(G.from_edges(e), 2), f"{tmp_path}/p", "part")
    e.write.json(f"{tmp_path}/j")
    for fmt, where, options in (("csv", "c", {"header": "true"}), ("orc", "o", {}), ("parquet", "p", {}), ("json", "j", {})):
        got = readers.read_edges(spark, f"{tmp_path}/{where}", fmt, **options)
        assert sorted(map(tuple, got.collect())) == [(1, 2), (2, 3)]
    (tmp_path / "a.txt").write_text("1 2 3\n\n2 3\n4\n")
    got = readers.read_adjacency_text(spark, f"{tmp_path}/a.txt")
    assert sorted(map(tuple, got.collect())) == [(1, 2), (1, 3), (2, 3)]


def test_published_figures(spark):
    s = {r.algorithm: r.speedup for r in M.speedup(M.transport(spark)).collect()}
    assert s == {"pagerank": 2.4, "triangles": 1.6}
    limits = spark.createDataFrame(M.NATIVE, "algorithm string, nodes int, resource string, achieved double, percent int")
    for r in M.efficiency(limits).collect():
        assert (84 < r.implied_limit < 88) if r.resource == "memory" else r.implied_limit == pytest.approx(5.5, abs=0.05)


def test_slowdowns(spark):
    runs = spark.createDataFrame([("a", "native", "x", 2.0), ("a", "m", "x", 4.0), ("a", "native", "y", 1.0), ("a", "m", "y", 8.0)], "algorithm string, form string, dataset string, seconds double")
    s = M.slowdown(runs)
    assert s.groupBy("form").agg(M.geomean("slowdown").alias("g")).first().g == pytest.approx(4.0)
    mem = spark.createDataFrame([("a", "native", 1.0, 1.0, 1.0, 2.0), ("a", "m", 2.0, 2.0, 1.0, 1.0)], "algorithm string, form string, reads double, writes double, footprint double, bandwidth double")
    assert M.predict_slowdown_mem(mem).first().predicted == 4.0


def test_run_log(spark):
    log = iterate.RunLog("pagerank", "push", "g")
    for t, s in enumerate((1.0, 3.0)):
        log.add(t, "seconds", s)
    df = log.frame(spark)
    assert M.per_iteration(df).first().seconds_per_iteration == 2.0
    assert M.total(df).first().seconds == 4.0


def test_event_log_measures(spark, tmp_path):
    import json

    task = {"Event": "SparkListenerTaskEnd", "Stage ID": 1, "Task Info": {"Launch Time": 0, "Finish Time": 1000}, "Task Metrics": {"Executor Run Time": 1000, "Executor CPU Time": 500_000_000, "Peak Execution Memory": 10, "Shuffle Write Metrics": {"Shuffle Bytes Written": 2000}}}
    (tmp_path / "log").write_text("\n".join(map(json.dumps, [{"Event": "x"}, task, task])))
    t = M.event_log(spark, str(tmp_path))
    assert M.cpu_percent(t, 2).first()[0] == pytest.approx(50.0)
    assert M.bytes_sent(t).first()[0] == 4000
    assert M.peak_rate(t).first()[0] == pytest.approx(4000.0)
    assert M.memory_percent(t, 100).first()[0] == pytest.approx(10.0)


def test_late_rows_are_dropped(spark, tmp_path):
    from edgelane.streaming import events as E

    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    row = "select {} as event_id, timestamp_ntz '{}' as ts, 1L as user_id, 'a' as event_type, 1.0D as value, '{{\"k\": 1}}' as props"
    base = f"{tmp_path}/s/events.parquet"
    for i, ts in enumerate(("2024-01-01 00:00:00", "2024-01-05 00:00:00", "2024-01-06 00:00:00", "2024-01-01 01:00:00", "2024-01-09 00:00:00")):
        spark.sql(row.format(i, ts)).coalesce(1).write.mode("append").parquet(base)
        time.sleep(1.1)  # files are taken in the order of their times
    now = spark.read.parquet(base)
    assert now.schema.simpleString().startswith("struct<event_id") and schema
    s = spark.readStream.schema(now.schema).option("maxFilesPerTrigger", 1).parquet(base)
    s = s.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), "event_type").withWatermark("ts", "1 hour")
    report: dict = {}
    out = E.flat(E.drain(E.windows(s, "tumbling"), "append", report=report))
    # The fourth file's row is late for its day; the last day never closes.
    assert sorted(r.n for r in out.collect()) == [1, 1, 1]
    assert report["late_rows"] == 1 and report["batches"] >= 5


def test_entry_imports_and_names():
    import __spark_entry__ as entry

    assert {"pagerank_push", "bfs_frontier", "triangles_fused", "cf_gd"} <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_experiments(spark, sf_dir):
    from edgelane import experiments as E

    for a in ("pagerank", "bfs", "triangles"):
        assert all(r.same for r in E.compare_forms(spark, sf_dir, a).collect())
    p = E.phases(spark, sf_dir, (1, 5)).collect()
    assert p[0].result == p[1].result
    size = {r.kind: r.n_bytes for r in E.compression(spark, sf_dir).collect()}
    assert size["delta"] < size["plain"]
    assert p[-1].result == p[-2].result and {r.algorithm for r in p} == {"triangles", "factorization"}
    assert {r.form for r in E.per_iteration(spark, sf_dir).collect()} == {"push", "pull"}
    s = E.single_node(spark, sf_dir, algorithms=("factorization",), scale=8)
    assert s.where("slowdown > 0").count() == 20
