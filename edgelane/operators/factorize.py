"""Factors of rating matrices: r(u, v) is about p(u) . q(v).

Both gradients of an epoch use the values before it. The penalty stands inside the sum over
ratings, so a row with more ratings is held back more.
"""

from __future__ import annotations

import math
from collections.abc import Iterable, Sequence
from dataclasses import dataclass, field, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.operators import semiring
from edgelane.plans import layout
from edgelane.plans.iterate import RunLog, phase_of
from edgelane.plans.scratch import place, settle

METHODS = ("gd", "gd_blocks", "gd_spmv", "gd_vertex", "gd_replicated", "sgd", "sgd_serial", "worklist")
#: Ratings of one block that a task holds at once.
BLOCK_RATINGS = 2_000_000
#: Rows of the item side that may be shipped to every worker.
REPLICATED_ROWS = 1_000_000


@dataclass(frozen=True)
class Schedule:
    """Step sizes gamma0 * decay ** t, t from 0."""

    gamma0: float
    decay: float = 1.0

    def at(self, t: int) -> float:
        return self.gamma0 * self.decay**t


@dataclass(frozen=True)
class FactorModel:
    """``users`` (id, f0, ..) and ``items`` (id, f0, ..); ``vectors`` gives them as arrays."""

    users: DataFrame
    items: DataFrame
    k: int
    log: RunLog = field(default_factory=RunLog)

    def vectors(self, side: str = "users") -> DataFrame:
        df = self.users if side == "users" else self.items
        return df.select("id", F.array(*_cols(self.k)).alias("f"))

    def predict(self, pairs: DataFrame) -> DataFrame:
        return with_prediction(pairs, self).drop(*[f"p{i}" for i in range(self.k)], *[f"q{i}" for i in range(self.k)])

    def rmse(self, ratings: DataFrame) -> DataFrame:
        e = with_prediction(ratings, self)
        return e.agg(F.sqrt(F.avg((F.col("r") - F.col("score")) ** 2)).alias("rmse"))


def _cols(k: int, prefix: str = "f") -> list[str]:
    return [f"{prefix}{i}" for i in range(k)]


def hashed_start(ids: DataFrame, k: int, side: str, seed: int = 42, low: float = 0.1, high: float = 1.0) -> DataFrame:
    """(id, f0, ..): factors in [low, high) from a digest of side, id and place, the same in
    any SQL engine."""
    draw = lambda i: F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:{side}:"), F.col("id").cast("string"), F.lit(f":{i}"))), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return ids.select("id", *[(F.lit(low) + F.lit(high - low) * draw(i)).alias(f"f{i}") for i in range(k)])


def start(ratings: DataFrame, k: int, seed: int = 42) -> FactorModel:
    users = ratings.select(F.col("u").alias("id")).distinct()
    items = ratings.select(F.col("v").alias("id")).distinct()
    return FactorModel(hashed_start(users, k, "u", seed), hashed_start(items, k, "v", seed), k)


def with_prediction(ratings: DataFrame, m: FactorModel, broadcast_items: bool = False) -> DataFrame:
    p = m.users.select(F.col("id").alias("u"), *[F.col(c).alias(f"p{i}") for i, c in enumerate(_cols(m.k))])
    q = m.items.select(F.col("id").alias("v"), *[F.col(c).alias(f"q{i}") for i, c in enumerate(_cols(m.k))])
    score = sum((F.col(f"p{i}") * F.col(f"q{i}") for i in range(m.k)), F.lit(0.0))
    return ratings.join(F.broadcast(q) if broadcast_items else q, "v").join(p, "u").withColumn("score", score)


def loss(ratings: DataFrame, m: FactorModel, reg_user: float, reg_item: float) -> DataFrame:
    """(loss): squared errors and penalties, summed over ratings."""
    e = with_prediction(ratings, m)
    penal = sum((reg_user * F.col(f"p{i}") ** 2 + reg_item * F.col(f"q{i}") ** 2 for i in range(m.k)), F.lit(0.0))
    return e.agg(F.sum((F.col("r") - F.col("score")) ** 2 + penal).alias("loss"))


def rmse(ratings: DataFrame, m: FactorModel) -> DataFrame:
    return m.rmse(ratings)


def _apply(side: DataFrame, grad: DataFrame, k: int, gamma: float, nonneg: bool) -> DataFrame:
    new = side.join(grad, "id", "left")
    value = lambda i: F.col(f"f{i}") + F.lit(gamma) * F.coalesce(f"g{i}", F.lit(0.0))
    return new.select("id", *[(F.greatest(F.lit(0.0), value(i)) if nonneg else value(i)).alias(f"f{i}") for i in range(k)])


def _gradients(e: DataFrame, k: int, reg_user: float, reg_item: float) -> DataFrame:
    """(side, id, g0, ..): both sides' sums in one pass over the ratings; each rating adds a row
    to its user and one to its item, combined before the exchange."""
    err = F.col("r") - F.col("score")
    gu = [(err * F.col(f"q{i}") - reg_user * F.col(f"p{i}")).alias(f"g{i}") for i in range(k)]
    gv = [(err * F.col(f"p{i}") - reg_item * F.col(f"q{i}")).alias(f"g{i}") for i in range(k)]
    both = F.array(F.struct(F.lit("u").alias("side"), F.col("u").alias("id"), *gu), F.struct(F.lit("v").alias("side"), F.col("v").alias("id"), *gv))
    return e.select(F.explode(both).alias("x")).select("x.*").groupBy("side", "id").agg(*[F.sum(f"g{i}").alias(f"g{i}") for i in range(k)])


def _epoch_gd(r: DataFrame, m: FactorModel, gamma: float, ru: float, rv: float, nonneg: bool, replicated: bool, phases: int) -> FactorModel:
    ship = replicated and m.items.count() <= REPLICATED_ROWS
    g = None
    # With phases a part of the users send at a time; sums are kept, nothing is applied before
    # the end.
    for ph in range(phases):
        part = r if phases == 1 else r.where(phase_of("u", phases) == ph)
        own = settle(_gradients(with_prediction(part, m, ship), m.k, ru, rv), "gradients")
        g = own if g is None else g.unionByName(own)
    if phases > 1:
        g = g.groupBy("side", "id").agg(*[F.sum(f"g{i}").alias(f"g{i}") for i in range(m.k)])
    gu, gv = (g.where(F.col("side") == s).drop("side") for s in "uv")
    return replace(m, users=_apply(m.users, gu, m.k, gamma, nonneg), items=_apply(m.items, gv, m.k, gamma, nonneg))


def _epoch_spmv(r: DataFrame, m: FactorModel, gamma: float, ru: float, rv: float, nonneg: bool) -> FactorModel:
    """The error matrix times each factor column, one matrix-vector product for each of K."""
    e = with_prediction(r, m).select(F.col("u").alias("i"), F.col("v").alias("j"), (F.col("r") - F.col("score")).alias("x"))
    e = settle(e, "errors")
    n_u = r.groupBy(F.col("u").alias("id")).agg(F.count(F.lit(1)).alias("_n"))
    n_v = r.groupBy(F.col("v").alias("id")).agg(F.count(F.lit(1)).alias("_n"))
    gu = m.users.join(n_u, "id").select("id", "_n", *[F.col(c).alias(f"_{c}") for c in _cols(m.k)])
    gv = m.items.join(n_v, "id").select("id", "_n", *[F.col(c).alias(f"_{c}") for c in _cols(m.k)])
    et = semiring.transpose(e)
    for i in range(m.k):
        q = m.items.select(F.col("id").alias("i"), F.col(f"f{i}").alias("x"))
        p = m.users.select(F.col("id").alias("i"), F.col(f"f{i}").alias("x"))
        gu = gu.join(semiring.spmv(e, q).select(F.col("i").alias("id"), F.col("x").alias(f"s{i}")), "id", "left")
        gv = gv.join(semiring.spmv(et, p).select(F.col("i").alias("id"), F.col("x").alias(f"s{i}")), "id", "left")
    gu = gu.select("id", *[(F.col(f"s{i}") - ru * F.col("_n") * F.col(f"_f{i}")).alias(f"g{i}") for i in range(m.k)])
    gv = gv.select("id", *[(F.col(f"s{i}") - rv * F.col("_n") * F.col(f"_f{i}")).alias(f"g{i}") for i in range(m.k)])
    return replace(m, users=_apply(m.users, gu, m.k, gamma, nonneg), items=_apply(m.items, gv, m.k, gamma, nonneg))


def grid_side(n_ratings: int, parallelism: int = 1, most: int = BLOCK_RATINGS) -> int:
    """Blocks along a side of the grid of users and items: enough for every core, and so many
    that a block has about ``most`` ratings."""
    return max(1, math.isqrt(max(1, parallelism) - 1) + 1, math.isqrt(max(0, n_ratings - 1) // most) + 1)


def _epoch_gd_blocks(r: DataFrame, m: FactorModel, side: int, gamma: float, ru: float, rv: float, nonneg: bool) -> FactorModel:
    """Ratings stay where they are, by block of users and items. Each user's row goes to the
    blocks of its line and each item's to those of its column, and partial sums come back, so
    what moves is rows of factors, ``side`` times, and nothing for each rating."""
    k, cols = m.k, _cols(m.k)
    schema = "side string, id bigint, " + ", ".join(f"g{i} double" for i in range(k))
    other = F.explode(F.sequence(F.lit(0), F.lit(side - 1)))
    users = m.users.select(F.lit("u").alias("side"), "id", *cols, block_of("id", side).alias("_own"), other.alias("_other"))
    items = m.items.select(F.lit("v").alias("side"), "id", *cols, block_of("id", side).alias("_own"), other.alias("_other"))
    rows = users.withColumn("block", F.col("_own") * side + F.col("_other")).unionByName(items.withColumn("block", F.col("_other") * side + F.col("_own")))
    rows = rows.drop("_own", "_other")

    def gradient(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        parts = []
        own = {s: (x["id"].to_numpy(), x[cols].to_numpy()) for s, x in right.sort_values("id").groupby("side")}
        if len(left) and len(own) == 2:
            (pid, p), (qid, q) = own["u"], own["v"]
            a, b = np.searchsorted(pid, left["u"].to_numpy()), np.searchsorted(qid, left["v"].to_numpy())
            e = left["r"].to_numpy() - np.einsum("ij,ij->i", p[a], q[b])
            for s, ids, at, mine, theirs, reg in (("u", pid, a, p, q[b], ru), ("v", qid, b, q, p[a], rv)):
                n = np.bincount(at, minlength=len(ids))
                g = np.column_stack([np.bincount(at, weights=e * theirs[:, i], minlength=len(ids)) for i in range(k)])
                g -= reg * n[:, None] * mine
                keep = n > 0
                parts.append(pd.DataFrame({"side": s, "id": ids[keep]} | {f"g{i}": g[keep, i] for i in range(k)}))
        return pd.concat(parts) if parts else pd.DataFrame(columns=["side", "id", *[f"g{i}" for i in range(k)]])

    g = r.groupBy("block").cogroup(rows.groupBy("block")).applyInPandas(gradient, schema)
    g = settle(g.groupBy("side", "id").agg(*[F.sum(f"g{i}").alias(f"g{i}") for i in range(k)]), "gradients")
    gu, gv = (g.where(F.col("side") == s).drop("side") for s in "uv")
    return replace(m, users=_apply(m.users, gu, k, gamma, nonneg), items=_apply(m.items, gv, k, gamma, nonneg))


# --- stochastic -----------------------------------------------------------------------


def sgd_kernel(u: np.ndarray, v: np.ndarray, r: np.ndarray, p: np.ndarray, q: np.ndarray, gamma: float, ru: float, rv: float, nonneg: bool) -> None:
    """One rating after the other, in the order given; ``u`` and ``v`` are places of rows in
    ``p`` and ``q``, which change in place."""
    for a, b, x in zip(u.tolist(), v.tolist(), r.tolist(), strict=True):
        pu, qv = p[a], q[b]
        e = gamma * (x - float(pu @ qv))
        old = pu.copy()
        pu *= 1.0 - gamma * ru
        pu += e * qv
        qv *= 1.0 - gamma * rv
        qv += e * old
        if nonneg:
            np.maximum(pu, 0.0, out=pu)
            np.maximum(qv, 0.0, out=qv)


def shuffled_order(epoch: int, seed: int) -> list[Column]:
    """A seeded order of ratings, another in each epoch."""
    d = F.md5(F.concat_ws(":", F.col("u").cast("string"), F.col("v").cast("string"), F.lit(str(seed)), F.lit(str(epoch))))
    return [F.conv(F.substring(d, 1, 15), 16, 10).cast("bigint"), F.col("u"), F.col("v")]


def block_of(col: str, blocks: int) -> Column:
    return layout.hash_part(col, blocks)


def with_blocks(ratings: DataFrame, blocks: int) -> DataFrame:
    """Adds ub, vb and stratum: the chunks of a stratum share neither users nor items."""
    r = ratings.withColumn("ub", block_of("u", blocks)).withColumn("vb", block_of("v", blocks))
    return r.withColumn("stratum", F.pmod(F.col("vb") - F.col("ub"), F.lit(blocks)))


def _epoch_blocks(r: DataFrame, m: FactorModel, blocks: int, t: int, gamma: float, ru: float, rv: float, nonneg: bool, seed: int) -> FactorModel:
    """Sub-steps over the strata. In each, a task holds one chunk with its users' and its items'
    rows and writes to nobody else's."""
    k = m.k
    cols = _cols(k)
    users = m.users.withColumn("ub", block_of("id", blocks))
    items = m.items.withColumn("vb", block_of("id", blocks))
    schema = "side string, id bigint, " + ", ".join(f"{c} double" for c in cols)

    def chunk(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left = left.sort_values(["o", "u", "v"]) if len(left) else left
        right = right.sort_values(["side", "id"], ignore_index=True)
        n_u = int((right["side"] == "u").sum())
        ids, f = right["id"].to_numpy(), right[cols].to_numpy(copy=True)
        a, b = np.searchsorted(ids[:n_u], left["u"].to_numpy()), np.searchsorted(ids[n_u:], left["v"].to_numpy())
        sgd_kernel(a, b, left["r"].to_numpy(), f[:n_u], f[n_u:], gamma, ru, rv, nonneg)
        right[cols] = f
        return right[["side", "id", *cols]]

    for s in range(blocks):
        now = r.where(F.col("stratum") == s).select("ub", "u", "v", "r", shuffled_order(t, seed)[0].alias("o"))
        # In stratum s, user block b meets item block b + s.
        own = users.select(F.col("ub").alias("b"), F.lit("u").alias("side"), "id", *cols)
        met = items.select(F.pmod(F.col("vb") - s, F.lit(blocks)).alias("b"), F.lit("v").alias("side"), "id", *cols)
        done = now.groupBy("ub").cogroup(own.unionByName(met).groupBy("b")).applyInPandas(chunk, schema)
        done = settle(done, "stratum")
        users = done.where("side = 'u'").select("id", *cols).withColumn("ub", block_of("id", blocks))
        items = done.where("side = 'v'").select("id", *cols).withColumn("vb", block_of("id", blocks))
    return replace(m, users=users.select("id", *cols), items=items.select("id", *cols))


def _epoch_serial(r: DataFrame, m: FactorModel, t: int, gamma: float, ru: float, rv: float, nonneg: bool, seed: int) -> FactorModel:
    """All ratings in one task, one after the other: the method's definition, for small inputs."""
    one = with_blocks(r, 1)
    return _epoch_blocks(one, m, 1, t, gamma, ru, rv, nonneg, seed)


def _epoch_worklist(r: DataFrame, m: FactorModel, t: int, gamma: float, ru: float, rv: float, nonneg: bool, seed: int) -> FactorModel:
    """A work item for each rating, in the seeded order. In a round every user and every item
    gives its turn to its first open rating; a rating that has both is worked on, all of them
    at once, since they share nothing. Each rating thus sees what the serial pass would show
    it, and the rounds are as many as the longest chain of ratings that wait for each other."""
    cols = _cols(m.k)
    order = F.struct(*[c.alias(f"o{i}") for i, c in enumerate(shuffled_order(t, seed))])
    open_items = settle(r.withColumn("_o", order), "work")
    users, items = m.users, m.items
    while not open_items.isEmpty():
        first_u = open_items.groupBy("u").agg(F.min("_o").alias("_o"))
        first_v = open_items.groupBy("v").agg(F.min("_o").alias("_o"))
        now = settle(open_items.join(first_u, ["u", "_o"], "left_semi").join(first_v, ["v", "_o"], "left_semi"), "turn")
        e = with_prediction(now, FactorModel(users, items, m.k))
        err = F.lit(gamma) * (F.col("r") - F.col("score"))
        step = lambda a, b, reg, i: F.col(f"{a}{i}") * F.lit(1.0 - gamma * reg) + err * F.col(f"{b}{i}")
        keep = lambda c: F.greatest(F.lit(0.0), c) if nonneg else c
        done = settle(e.select("u", "v", *[keep(step("p", "q", ru, i)).alias(f"np{i}") for i in range(m.k)], *[keep(step("q", "p", rv, i)).alias(f"nq{i}") for i in range(m.k)]), "steps")
        put = lambda rows, key, n: settle(rows.join(done.select(F.col(key).alias("id"), *[f"{n}{i}" for i in range(m.k)]), "id", "left").select("id", *[F.coalesce(f"{n}{i}", c).alias(c) for i, c in enumerate(cols)]), "rows")  # noqa: E731, B023
        users, items = put(users, "u", "np"), put(items, "v", "nq")
        open_items = settle(open_items.join(now.select("u", "v"), ["u", "v"], "left_anti"), "work")
    return replace(m, users=users, items=items)


def factorize(
    ratings: DataFrame,
    *,
    k: int = 8,
    method: str = "gd",
    gamma0: float = 0.002,
    decay: float = 1.0,
    reg_user: float = 0.05,
    reg_item: float = 0.05,
    epochs: int = 10,
    seed: int = 42,
    blocks: int | None = None,
    phases: int = 10,
    nonneg: bool = False,
    target_rmse: float | None = None,
    measure: bool = False,
    initial: FactorModel | None = None,
) -> FactorModel:
    """Factors after ``epochs``, or once the error on the ratings is at most ``target_rmse``.
    ``blocks`` along a side of the grid follow from the number of ratings unless given."""
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    r = settle(ratings.select("u", "v", F.col("r").cast("double").alias("r")), "ratings")
    m = initial or start(r, k, seed)
    steps, log = Schedule(gamma0, decay), RunLog("factorization", method)
    if method in ("sgd", "gd_blocks"):
        blocks = blocks or grid_side(r.count(), r.sparkSession.sparkContext.defaultParallelism)
    if method == "sgd":
        # Each sub-step reads its own stratum's files.
        r = settle(with_blocks(r, blocks).repartition("stratum", "ub"), "chunks", "stratum")
    elif method == "gd_blocks":
        cell = block_of("u", blocks) * blocks + block_of("v", blocks)
        r = place(r.withColumn("block", cell), "block", "ratings")
    for t in range(epochs):
        gamma = steps.at(t)
        if method == "sgd":
            m = _epoch_blocks(r, m, blocks, t, gamma, reg_user, reg_item, nonneg, seed)
        elif method == "gd_blocks":
            m = _epoch_gd_blocks(r, m, blocks, gamma, reg_user, reg_item, nonneg)
        elif method == "worklist":
            m = _epoch_worklist(r, m, t, gamma, reg_user, reg_item, nonneg, seed)
        elif method == "sgd_serial":
            m = _epoch_serial(r, m, t, gamma, reg_user, reg_item, nonneg, seed)
        elif method == "gd_spmv":
            m = _epoch_spmv(r, m, gamma, reg_user, reg_item, nonneg)
        else:
            m = _epoch_gd(r, m, gamma, reg_user, reg_item, nonneg, method == "gd_replicated", phases if method == "gd_vertex" else 1)
        # Each side stands twice in the next epoch's plan: it is written once.
        m = replace(m, users=settle(m.users, "users"), items=settle(m.items, "items"), log=log)
        if measure or target_rmse is not None:
            e = m.rmse(r).first()[0]
            log.add(t, "rmse", e if e is not None else float("nan"))
            if target_rmse is not None and e is not None and e <= target_rmse:
                break
    return replace(m, log=log)


def iterations_to(ratings: DataFrame, target_rmse: float, **options) -> int | None:
    """Epochs until the error is at most ``target_rmse``; None if it never is."""
    log = factorize(ratings, target_rmse=target_rmse, **options).log.values("rmse")
    return len(log) if log and log[-1] <= target_rmse else None


def sweep(ratings: DataFrame, grid: Iterable[dict], **options) -> list[tuple[dict, float]]:
    """(parameters, error) of each point of a coarse grid, the best first."""
    found = [(p, factorize(ratings, measure=True, **(options | p)).log.values("rmse")[-1]) for p in grid]
    return sorted(found, key=lambda x: (not x[1] == x[1], x[1]))


def recommend(ratings: DataFrame, m: FactorModel, n: int, candidates: DataFrame | None = None, digits: int = 4) -> DataFrame:
    """(u, v, score, position): the n best items of each user that it hasn't rated.

    Without ``candidates`` (u, v) all items are scored for all users, a block of items against a
    block of users at a time; a block hands on the ``n`` best of each user.
    """
    if candidates is None:
        candidates = _best_of_blocks(ratings, m, n, digits)
    new = candidates.join(ratings.select("u", "v"), ["u", "v"], "left_anti")
    s = m.predict(new).select("u", "v", F.round("score", digits).alias("score"))
    order = Window.partitionBy("u").orderBy(F.desc("score"), "v")
    return s.withColumn("position", F.row_number().over(order).cast("bigint")).where(F.col("position") <= n)


def _boxes(m: FactorModel, rows: int) -> DataFrame:
    """Users with ``_box``: cuts of each factor at its quantiles make boxes of about ``rows`` users
    whose factors are alike."""
    cols = _cols(m.k)
    side = max(1, round((m.users.count() / rows) ** (1 / m.k)))
    box = F.lit(0).cast("bigint")
    if side > 1:
        cuts = m.users.agg(*[F.percentile_approx(c, [i / side for i in range(1, side)]).alias(c) for c in cols]).first()
        for c in cols:
            box = box * side + sum(((F.col(c) > float(x)).cast("int") for x in cuts[c]), F.lit(0))
    return m.users.withColumn("_box", box.cast("bigint"))


def _best_of_blocks(ratings: DataFrame, m: FactorModel, n: int, digits: int, rows: int = 4_096, box_rows: int = 512) -> DataFrame:
    """(u, v): for each user, the ``n`` best items that the user hasn't rated, ties at the last
    place and all.

    Users of like factors share a box. An item's score for any user of a box lies between two
    bounds; enough items whose lower bounds reach a limit, even if one user has rated all that
    a user of the box has, leave out every item whose upper bound is below it. What is left is
    scored for each user, a block of items at a time.
    """
    k, cols = m.k, _cols(m.k)
    width = 2 * 10.0**-digits  # scores that round alike are ordered by id later, so a rounding's width is kept
    users = settle(_boxes(m, box_rows), "boxes")
    most = users.join(ratings.groupBy(F.col("u").alias("id")).agg(F.count(F.lit(1)).alias("_n")), "id", "left")
    ends = [f(c).alias(f"{p}{i}") for i, c in enumerate(cols) for f, p in ((F.min, "lo"), (F.max, "hi"))]
    boxes = settle(most.groupBy("_box").agg((F.coalesce(F.max("_n"), F.lit(0)) + n).cast("int").alias("_need"), *ends), "bounds")
    n_boxes, n_items = boxes.count(), m.items.count()
    side_a, side_b = max(1, -(-n_boxes // (rows // 16))), max(1, -(-n_items // (rows * 16)))
    low, high = [f"lo{i}" for i in range(k)], [f"hi{i}" for i in range(k)]
    blank = lambda names, kind="double": [F.lit(None).cast(kind).alias(c) for c in names]
    deal = lambda c, side: F.pmod(F.xxhash64(c), F.lit(side)).cast("int")
    copies = lambda side: F.explode(F.sequence(F.lit(0), F.lit(side - 1)))
    items = m.items.select("id", *cols, *blank(["_need"], "int"), *blank([*low, *high]), copies(side_a).alias("_a"), deal("id", side_b).alias("_b"))

    def met(b: DataFrame, limited: bool) -> DataFrame:
        b = b.withColumn("_limit", F.lit(None).cast("double")) if not limited else b
        b = b.select(F.col("_box").alias("id"), *blank(cols), "_need", *low, *high, deal("_box", side_a).alias("_a"), copies(side_b).alias("_b"), "_limit")
        return b.unionByName(items.withColumn("_limit", F.lit(None).cast("double"))).groupBy("_a", "_b")

    def bounds(block: pd.DataFrame) -> tuple[pd.DataFrame, pd.DataFrame]:
        is_box = block["_need"].notna()
        return block[is_box], block[~is_box]

    def lower(block: pd.DataFrame) -> pd.DataFrame:
        box, item = bounds(block)
        out, q = [pd.DataFrame({"_box": [], "_s": []}).astype({"_box": "int64"})], item[cols].to_numpy()
        for at, need, lo, hi in zip(box["id"], box["_need"].astype(int), box[low].to_numpy(), box[high].to_numpy(), strict=True):
            s = np.minimum(q * lo, q * hi).sum(axis=1)
            need = min(need, len(s))
            if need:
                out.append(pd.DataFrame({"_box": at, "_s": np.partition(s, len(s) - need)[len(s) - need :]}))
        return pd.concat(out)

    def upper(block: pd.DataFrame) -> pd.DataFrame:
        box, item = bounds(block)
        out, q, ids = [pd.DataFrame({"_box": [], "v": []}, dtype="int64")], item[cols].to_numpy(), item["id"].to_numpy()
        for at, limit, lo, hi in zip(box["id"], box["_limit"], box[low].to_numpy(), box[high].to_numpy(), strict=True):
            out.append(pd.DataFrame({"_box": at, "v": ids[np.maximum(q * lo, q * hi).sum(axis=1) >= limit - 2 * width]}))
        return pd.concat(out)

    order = F.row_number().over(Window.partitionBy("_box").orderBy(F.desc("_s")))
    limits = met(boxes, False).applyInPandas(lower, "_box bigint, _s double").withColumn("_place", order)
    limits = limits.join(boxes.select("_box", "_need"), "_box").where("_place = _need").select("_box", F.col("_s").alias("_limit"))
    # A box that needs more items than there are has no limit.
    limited = boxes.join(limits, "_box", "left").withColumn("_limit", F.coalesce("_limit", F.lit(float("-inf"))))
    left = settle(met(limited, True).applyInPandas(upper, "_box bigint, v bigint"), "left")
    parts = left.groupBy("_box").agg(F.ceil(F.count(F.lit(1)) / (rows * 4)).cast("int").alias("_parts"))
    at_b = F.pmod(F.xxhash64("v"), F.col("_parts")).cast("int").alias("_b")
    v = left.join(parts, "_box").join(m.items.withColumnRenamed("id", "v"), "v")
    v = v.select(F.lit("v").alias("side"), F.col("v").alias("id"), *cols, F.lit(-1).cast("bigint").alias("of"), "_box", at_b)
    u = users.join(parts, "_box").select(F.lit("u").alias("side"), "id", *cols, F.lit(-1).cast("bigint").alias("of"), "_box", F.explode(F.sequence(F.lit(0), F.col("_parts") - 1)).alias("_b"))
    rated = ratings.select("u", "v").join(users.select(F.col("id").alias("u"), "_box"), "u").join(left, ["_box", "v"], "left_semi").join(parts, "_box")
    rated = rated.select(F.lit("r").alias("side"), F.col("v").alias("id"), *blank(cols), F.col("u").alias("of"), "_box", at_b)

    def best(block: pd.DataFrame) -> pd.DataFrame:
        part = {s: x.sort_values("id") for s, x in block.groupby("side")}
        out = [pd.DataFrame({"u": [], "v": []}, dtype="int64")]
        if "u" not in part or "v" not in part:
            return out[0]
        users, items = part["u"]["id"].to_numpy(), part["v"]["id"].to_numpy()
        p, q = part["u"][cols].to_numpy(), part["v"][cols].to_numpy()
        of = np.searchsorted(users, part["r"]["of"].to_numpy()) if "r" in part else np.empty(0, "int64")
        what = np.searchsorted(items, part["r"]["id"].to_numpy()) if "r" in part else np.empty(0, "int64")
        for start in range(0, len(users), 256):
            own = p[start : start + 256]
            score = sum((np.outer(own[:, i], q[:, i]) for i in range(k)), np.zeros((len(own), len(items))))
            here = (of >= start) & (of < start + 256)
            score[of[here] - start, what[here]] = -np.inf
            last = np.partition(score, max(0, len(items) - n), axis=1)[:, max(0, len(items) - n)]
            at_u, at_v = np.nonzero((score >= last[:, None] - width) & (score > -np.inf))
            out.append(pd.DataFrame({"u": users[start + at_u], "v": items[at_v]}))
        return pd.concat(out)

    return u.unionByName(v).unionByName(rated).groupBy("_box", "_b").applyInPandas(best, "u bigint, v bigint")


def mean_predictor(ratings: DataFrame) -> DataFrame:
    """(mean, rmse) of always saying the mean."""
    return ratings.agg(F.avg("r").alias("mean"), F.stddev_pop("r").alias("rmse"))


def bias_predictor(ratings: DataFrame) -> DataFrame:
    """(u, v, score): mean, and how far the user and the item lie from it."""
    mean = ratings.agg(F.avg("r").alias("_m"))
    r = ratings.join(F.broadcast(mean))  # one row
    bu = r.groupBy("u").agg(F.avg(F.col("r") - F.col("_m")).alias("bu"))
    bv = r.groupBy("v").agg(F.avg(F.col("r") - F.col("_m")).alias("bv"))
    return r.join(bu, "u").join(bv, "v").select("u", "v", (F.col("_m") + F.col("bu") + F.col("bv")).alias("score"))


def als(ratings: DataFrame, k: int = 8, epochs: int = 10, reg: float = 0.05, nonneg: bool = True, seed: int = 42) -> FactorModel:
    """Alternating least squares, as a comparator; ids must fit 32 bits."""
    from pyspark.ml.recommendation import ALS

    fit = ALS(rank=k, maxIter=epochs, regParam=reg, nonnegative=nonneg, seed=seed, userCol="u", itemCol="v", ratingCol="r").fit(ratings)
    out = lambda d: d.select(F.col("id").cast("bigint").alias("id"), *[F.col("features")[i].cast("double").alias(f"f{i}") for i in range(k)])
    return FactorModel(out(fit.userFactors), out(fit.itemFactors), k)


def as_rows(m: FactorModel, digits: int = 4) -> DataFrame:
    """(side, id, f0, ..) of both sides."""
    cols: Sequence[Column] = [F.round(c, digits).alias(c) for c in _cols(m.k)]
    return m.users.select(F.lit("u").alias("side"), "id", *cols).unionByName(m.items.select(F.lit("v").alias("side"), "id", *cols))
