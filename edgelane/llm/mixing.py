"""Mixing sources to target weights by Sainte-Laguë apportionment.

Sizes are words, and the mix is counted in blocks of equal words. Sources get whole
numbers of blocks by the highest quotients target / (2k + 1); each source's quota is
dealt to its hash shards by the same rule. In a (source, shard) cell the documents
stand end to end in a seeded order, cut into blocks. A quota above the cell's words
takes all of them as often as they fit; the rest is a run of blocks from a seeded
start, over the end of the cell to its first block if need be, the last one cut where
the quota ends. So blocks are never listed, and a document takes part in words.

Defined results: a NULL text has no words; NULL sources are one source, after all
others; documents without words are kept and give none; repeated rows have places
of their own; an empty table gives no rows; extra columns are ignored. All of it is
DataFrame work.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from edgelane.llm.common import ROW, key_text, n_words, numbered, pick_name, repeated, row_keyed, settle, spared

WEIGHTS = (3.0, 1.0, 2.0)
TOTAL_SHARE = 1.5
MAX_REPEAT = 2
BLOCK_WORDS = 32
SEED = 7


def source_targets(
    sizes: DataFrame, weights: Sequence[float], total_share: float, max_repeat: float
) -> DataFrame:
    """(source, source_size, target) from (source, source_size).

    Targets are min(max_repeat * size, level * weight) where the level makes them
    sum to the total: sources fill up in the order of the level at which they stop.
    No task sees all sources, which may be millions of hosts.
    """
    t = numbered(sizes, [F.col("source").asc_nulls_last()], "_at")
    w = F.element_at(F.array(*[F.lit(float(x)) for x in weights]), (F.pmod(F.col("_at") - 1, F.lit(len(weights))) + 1).cast("int"))
    t = t.withColumn("_w", w).withColumn("_cap", F.col("source_size") * F.lit(float(max_repeat)))
    t = settle(t.withColumn("_stop", F.col("_cap") / F.col("_w")), "sources")
    total = float(t.agg(F.sum("source_size")).first()[0] or 0) * float(total_share)
    # The level only rises, and with it the sources that are full; one row comes to the driver.
    level = -1.0
    while True:
        is_full = F.col("_stop") <= F.lit(level)
        given, free = t.agg(F.sum(F.when(is_full, F.col("_cap"))), F.sum(F.when(~is_full, F.col("_w")))).first()
        if free is None:
            break
        after = (total - (given or 0.0)) / free
        if after <= level:
            break
        level = after
    target = F.when(is_full, F.col("_cap")).otherwise(F.least(F.col("_cap"), F.lit(level) * F.col("_w")))
    return t.select("source", "source_size", target.alias("target"))


def apportion(
    claims: DataFrame, ids: Sequence[str], claim: str, seats: Column, within: Sequence[str] = ()
) -> DataFrame:
    """Adds ``quota``: ``seats`` (the same for all rows of a group ``within``) dealt by the
    highest quotients claim / (2k + 1), ties by ``ids``.

    Rounding each exact share to the nearest integer is what the method gives for the
    divisor total / seats; it misses the number of seats by at most half the number n of
    rows. The quotients that can still change hands are so few that each row lists its
    next or last (miss + n) * share + 2 only, about 3n in all, instead of every seat.
    """
    if within:
        every = Window.partitionBy(*within)
        t = claims.withColumn("_sum", F.sum(claim).over(every)).withColumn("_n", F.count(F.lit(1)).over(every))
    else:
        claims = settle(claims, "claims")
        every = claims.agg(F.sum(claim).alias("_sum"), F.count(F.lit(1)).alias("_n")).first()
        t = claims.withColumn("_sum", F.lit(every["_sum"])).withColumn("_n", F.lit(every["_n"]))
    t = t.withColumn("_seats", seats.cast("long"))
    share = F.when(F.col("_sum") > 0, F.col(claim) / F.col("_sum")).otherwise(F.lit(0.0))
    t = t.withColumn("_share", share).withColumn("_near", F.floor(F.col("_share") * F.col("_seats") + 0.5))
    near = F.sum("_near").over(every) if within else F.lit(t.agg(F.sum("_near")).first()[0])
    t = t.withColumn("_miss", F.when(F.col("_sum") > 0, F.col("_seats") - near).otherwise(0))
    span = F.floor((F.abs("_miss") + F.col("_n")) * F.col("_share")) + 2
    lo = F.when(F.col("_miss") < 0, F.greatest(F.lit(0), F.col("_near") - span)).otherwise(F.col("_near"))
    hi = F.when(F.col("_miss") < 0, F.col("_near") - 1).otherwise(F.col("_near") + span)
    ks = F.when((F.col("_miss") != 0) & (F.col(claim) > 0) & (hi >= lo), F.sequence(lo, hi))
    q = t.select(*ids, claim, "_miss", F.explode(ks).alias("_k"))
    q = q.withColumn("_q", F.col(claim) / (2 * F.col("_k") + 1))
    best = [F.desc("_q"), *[F.col(c).asc_nulls_last() for c in ids]]
    if within:
        q = q.withColumn("_up", F.row_number().over(every.orderBy(*best))).withColumn("_m", F.count(F.lit(1)).over(every))
    else:
        q = settle(numbered(q, best, "_up"), "quotients")
        q = q.withColumn("_m", F.lit(q.count()))
    q = q.withColumn("_down", F.col("_m") - F.col("_up") + 1)
    moved = F.when(F.col("_up") <= F.col("_miss"), 1).when(F.col("_down") <= -F.col("_miss"), -1).otherwise(0)
    q = q.groupBy(*ids).agg(F.sum(moved).alias("_moved"))
    joined = t.alias("t").join(q.alias("q"), _same("t", "q", *ids), "left")
    keep = [F.col(f"t.{c}") for c in claims.columns]
    return joined.select(*keep, (F.col("_near") + F.coalesce(F.col("_moved"), F.lit(0))).alias("quota"))


def _same(a: str, b: str, *names: str) -> list[Column]:
    return [F.col(f"{a}.{k}").eqNullSafe(F.col(f"{b}.{k}")) for k in names]


def mix(
    docs: DataFrame,
    weights: Sequence[float] = WEIGHTS,
    total_share: float = TOTAL_SHARE,
    max_repeat: int = MAX_REPEAT,
    block_words: int = BLOCK_WORDS,
    seed: int = SEED,
    carry: Sequence[str] = (),
) -> DataFrame:
    """(doc_id, source, crc, size, source_size, target, taken) and the columns ``carry``, a
    row for each row of ``docs``; crc is the unsigned CRC-32 of the text. No exchange moves
    texts."""
    text = F.coalesce(F.col("text"), F.lit(""))
    place = F.md5(F.concat(F.lit(f"{seed}:"), key_text("doc_id")))
    # The last digit of a seeded place names the shard, its first two the range.
    sized = docs.select(
        "doc_id",
        "source",
        n_words("text").alias("size"),
        F.crc32(text.cast("binary")).alias("crc"),
        place.alias("_place"),
        F.substring(place, 32, 1).alias("_shard"),
        F.substring(place, 1, 2).alias("_range"),
        *carry,
    )
    sized = settle(sized, "mix")

    # Words of the ranges of each cell, and from them of cells and sources.
    spans = sized.groupBy("source", "_shard", "_range").agg(F.sum("size").alias("_w"))
    spans = settle(spans, "mix-spans")
    cells = spans.groupBy("source", "_shard").agg(F.sum("_w").alias("_words"))
    sizes = spans.groupBy("source").agg(F.sum("_w").alias("source_size"))
    t = source_targets(sizes, weights, total_share, max_repeat)
    total = spans.agg(F.sum("_w")).first()[0] or 0
    blocks = F.floor(F.lit(total) * F.lit(min(float(total_share), float(max_repeat)) / block_words) + 0.5)
    t = apportion(t, ["source"], "target", blocks).withColumnRenamed("quota", "_blocks")
    c = cells.alias("c").join(t.alias("t"), _same("c", "t", "source"))
    c = c.select("c.source", "_shard", "_words", "source_size", "target", "_blocks")
    c = apportion(c, ["source", "_shard"], "_words", F.col("_blocks"), ["source"])
    words = F.least(F.col("quota") * block_words, F.col("_words") * max_repeat)
    c = c.withColumn("_rounds", F.when(F.col("_words") > 0, F.floor(words / F.col("_words"))).otherwise(F.lit(0)))
    c = c.withColumn("_rest", words - F.col("_rounds") * F.col("_words"))
    start = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:block:"), key_text("source"), F.lit(":"), F.col("_shard"))), 1, 12), 16, 10).cast("long")
    n_blocks = F.ceil(F.col("_words") / block_words)
    c = c.withColumn("_at", F.when(n_blocks > 0, F.pmod(start, n_blocks) * block_words).otherwise(F.lit(0)))

    upto = Window.partitionBy("source", "_shard").orderBy("_range")
    upto = upto.rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.withColumn("_from", F.coalesce(F.sum("_w").over(upto), F.lit(0)))
    cell = c.alias("c").join(spans.alias("s"), _same("c", "s", "source", "_shard"))
    cell = cell.select("c.source", "c._shard", "_range", "_words", "source_size", "target", "_rounds", "_rest", "_at", "_from")

    # Equal rows are counted and set out again: a row repeated without bound is one row here.
    row = ["doc_id", "source", "size", "crc", "_place", "_shard", "_range", *carry]
    d = sized.groupBy(*row).agg(F.count(F.lit(1)).alias("_copies"))
    inside = Window.partitionBy("source", "_shard", "_range").orderBy("_place", "doc_id", "size", "crc", *carry)
    inside = inside.rowsBetween(Window.unboundedPreceding, -1)
    d = d.withColumn("_in", F.coalesce(F.sum(F.col("size") * F.col("_copies")).over(inside), F.lit(0)))
    d = d.alias("d").join(cell.alias("k"), _same("d", "k", "source", "_shard", "_range"))
    d = d.select(*carry, "doc_id", "d.source", "crc", "size", "source_size", "target", "_words", "_rounds", "_rest", "_at", (F.col("_from") + F.col("_in")).alias("_start"), "_copies")
    d = repeated(d, "_copies", "_i")
    d = d.withColumn("_start", F.col("_start") + F.col("_i") * F.col("size"))
    end, stop = F.col("_start") + F.col("size"), F.col("_at") + F.col("_rest")
    inner = F.greatest(F.lit(0), F.least(end, stop, F.col("_words")) - F.greatest(F.col("_start"), F.col("_at")))
    wrapped = F.greatest(F.lit(0), F.least(end, stop - F.col("_words")) - F.col("_start"))
    taken = F.col("_rounds") * F.col("size") + inner + wrapped
    return d.select(*carry, "doc_id", "source", "crc", "size", "source_size", "target", taken.cast("long").alias("taken"))


def apply_mix(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: each row of ``docs`` as often as the mix takes it. Only the rows at
    the ends of a run of blocks are taken in part; they count as whole from one half on."""
    names, docs = docs.columns, spared(docs, ROW)
    keyed, n = row_keyed(docs), pick_name(docs, "_copies")
    takes = mix(keyed, carry=ROW, **options)
    copies = F.floor(F.col("taken") / F.col("size") + 0.5).cast("int")
    takes = takes.where(F.col("size") > 0).select(*ROW, copies.alias(n)).where(F.col(n) > 0)
    return repeated(keyed.join(takes, ROW), n, pick_name(docs, "_i")).select(*docs.columns).toDF(*names)


def mix_documents(docs: DataFrame) -> DataFrame:
    """The digest of the mixing query."""
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken", "source")
