"""Recommendations leave no item out that is among a user's best."""

from collections import defaultdict

import numpy as np

from edgelane.operators import factorize as C


def test_bounds_keep_the_best(spark):
    """Factors of both signs, many boxes, and users who rated the best items or nearly all."""
    rng = np.random.default_rng(7)
    p, q = rng.normal(size=(60, 3)), rng.normal(size=(90, 3))
    score = p @ q.T
    rated = {(u, int(v)) for u in range(60) for v in np.argsort(-score[u])[: 88 if u == 5 else u % 7]} | {(5, int(np.argmin(score[5])))}
    side = lambda x: spark.createDataFrame([(i, *map(float, r)) for i, r in enumerate(x)], "id bigint, f0 double, f1 double, f2 double")
    r = spark.createDataFrame([(u, v, 1.0) for u, v in sorted(rated)], "u bigint, v bigint, r double")
    m = C.FactorModel(side(p), side(q), 3)
    found = defaultdict(set)
    kept = C._best_of_blocks(r, m, 3, 4, rows=16, box_rows=4).collect()
    for x in kept:
        found[x.u].add(x.v)
    for u in range(60):
        want = sorted((v for v in range(90) if (u, v) not in rated), key=lambda v: -score[u, v])[:3]
        assert set(want) <= found[u], u
    assert not any((x.u, x.v) in rated for x in kept)


def test_few_pairs_are_scored(spark):
    """Of boxes of like users, most items fall by their bounds."""
    from edgelane.plans.scratch import settle

    r = spark.range(4_000).selectExpr("id as u", "id % 3000 as v", "1.0D as r")
    seen = []
    C.settle, old = (lambda df, *a: seen.append((a, settle(df, *a))) or seen[-1][1]), C.settle
    try:
        C._best_of_blocks(r, C.start(r, 2), 3, 4, box_rows=40)
    finally:
        C.settle = old
    left = next(df for a, df in seen if a == ("left",))
    assert left.count() < 0.3 * 100 * 3_000
