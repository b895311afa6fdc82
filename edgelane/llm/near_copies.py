"""Near copies at a Jaccard similarity, from SimHash links and min-hash bands.

A text's node is its set of word shingles; equal sets are one node. Two nodes are near
copies if their sets have a Jaccard similarity of 0.8 or more, and a group is a component
of all such pairs. Every link is verified on whole sets. Candidates come from

* SimHash: fingerprints of the sets within two bits, by the multi-index join of ``simhash``;
* bands: at a similarity of 0.8 SimHash bits differ in 15 %, which no Hamming ball of use
  reaches, so each set also has ``BANDS`` keys of ``BAND_ROWS`` least hashes. A pair at
  exactly 0.8 shares no key with a probability of (1 - 0.8**5)**32 = 3.0e-6, one above it
  with less.

A large group fills buckets, and its pairs are as many as the square of its members. So
the rows of a bucket are first linked to its least node, verified and contracted. What
remains are pairs of one bucket in different components: the components don't change by
others. They are compared by odd sketches, whose differing bits are never more than the
differing shingles, so that no near copy is left out; what is left is verified. A bucket of
many rows is compared in tiles, each a task's share.

Defined results: NULL and empty texts are one node without shingles; texts shorter than a
shingle are one shingle; how often a shingle repeats doesn't count; the row with the least
id of a group stays, NULL ids last, and of equal ids one row; an empty table gives no rows;
extra columns pass through, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.llm.common import ROW, row_keyed, settle, sliced, spared
from edgelane.llm.simhash import SEED, components, fingerprint_of, link

#: Words of a shingle and the least Jaccard similarity.
SHINGLE, SIMILARITY = 5, 0.8
BANDS, BAND_ROWS = 32, 5
#: Rows of a bucket that are compared with as many others in one step.
TILE = 4096
#: Row addresses (two bigints each) that may be broadcast.
BROADCAST_ROWS = 500_000

_SEEDS = [xxhash.xxh64_intdigest(i.to_bytes(4, "big"), SEED) for i in range(BANDS * BAND_ROWS)]
_XOR = np.array([x >> 32 for x in _SEEDS], dtype=np.uint32)
_MUL = np.array([x & 0xFFFFFFFF | 1 for x in _SEEDS], dtype=np.uint32)
_MIX = np.array([x | 1 for x in _SEEDS[:BAND_ROWS]], dtype=np.uint64)
_BAND = np.array(_SEEDS[BAND_ROWS : BAND_ROWS + BANDS], dtype=np.uint64)


def shingle_set(text: bytes | None, k: int = SHINGLE) -> np.ndarray:
    """The hashes of a text's different shingles, in order: words are hashed, and their hashes
    mixed by their places in the shingle."""
    words = (text or b"").lower().split()
    n = len(words)
    if not n:
        return np.empty(0, dtype=np.uint64)
    w = np.fromiter(map(xxhash.xxh64_intdigest, words), dtype=np.uint64, count=n)
    k = min(k, n)
    h = np.zeros(n - k + 1, dtype=np.uint64)
    for j in range(k):
        h = (h ^ (h >> np.uint64(29)) ^ w[j : n - k + 1 + j]) * np.uint64(0x9E3779B97F4A7C15)
    h = np.sort((h ^ (h >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9))
    return h[np.r_[True, h[1:] != h[:-1]]]


def node_of(own: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(own.tobytes(), SEED)


def band_keys(own: np.ndarray) -> np.ndarray:
    """uint64[BANDS] of a set of hashes; nothing for the empty set."""
    if not len(own):
        return np.empty(0, dtype=np.uint64)
    v = (own >> np.uint64(32)).astype(np.uint32)[:, None]
    least = np.full(BANDS * BAND_ROWS, 0xFFFFFFFF, dtype=np.uint32)
    space = np.empty((min(len(v), 256), BANDS * BAND_ROWS), dtype=np.uint32)
    for at in range(0, len(v), 256):
        part = v[at : at + 256]
        x = np.bitwise_xor(part, _XOR, out=space[: len(part)])
        np.multiply(x, _MUL, out=x)
        np.minimum(least, x.min(axis=0), out=least)
    key = (least.astype(np.uint64).reshape(BANDS, BAND_ROWS) * _MIX).sum(axis=1, dtype=np.uint64) + _BAND
    return (key ^ (key >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)


def odd_sketch(own: np.ndarray) -> np.ndarray:
    """Bits (as bytes) that are set where an odd number of hashes fall, four times as many
    bits as hashes or more."""
    bits = 64
    while bits < 4 * len(own):
        bits *= 2
    return np.packbits((np.bincount((own & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(bool))


def least_size(n: np.ndarray | int) -> np.ndarray:
    """The least size of a set that is similar to a larger one of ``n``."""
    return np.ceil(SIMILARITY * np.asarray(n) - 1e-6).astype(np.int64)


def most_different(n: np.ndarray | int) -> np.ndarray:
    """Shingles that just one of two similar sets of ``n`` together has, at most."""
    return np.floor((1 - SIMILARITY) / (1 + SIMILARITY) * np.asarray(n) + 1e-6).astype(np.int64)


def _lists(parts: list[np.ndarray], kind: np.dtype) -> pa.ListArray:
    ends = pa.array(np.cumsum([0, *map(len, parts)]).astype(np.int32))
    flat = np.concatenate([*parts, np.empty(0, dtype=np.uint64)]).astype(np.uint64, copy=False)
    return pa.ListArray.from_arrays(ends, pa.array(flat.view(kind)))


def with_signatures(rows: DataFrame, k: int) -> DataFrame:
    """``rows`` with ``text`` replaced by ``node``, the fingerprint ``fp`` and ``keys``."""
    names = [c for c in rows.columns if c != "text"]
    kinds = dict(rows.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in names) + ", node bigint, fp bigint, keys array<bigint>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            nodes, prints, keys = [], [], []
            for t in b.column("text"):
                own = shingle_set(t.as_py(), k)
                nodes.append(node_of(own))
                prints.append(fingerprint_of(own))
                keys.append(band_keys(own))
            new = [pa.array(np.array(x, dtype=np.uint64).view(np.int64)) for x in (nodes, prints)]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in names], *new, _lists(keys, np.int64)], names=[*names, "node", "fp", "keys"])

    return rows.withColumn("text", F.col("text").cast("binary")).mapInArrow(run, schema)


def shingle_sets(texts: DataFrame, k: int) -> DataFrame:
    """(node, shingles) from (node, text): the hashes of a text's different shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            sets = [shingle_set(t.as_py(), k) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([b.column("node"), _lists(sets, np.int64)], names=["node", "shingles"])

    return texts.mapInArrow(run, "node bigint, shingles array<bigint>")


def sketches(texts: DataFrame, k: int) -> DataFrame:
    """(node, n, sketch, bands) from (node, text); bands are the keys' last 32 bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            sets = [shingle_set(t.as_py(), k) for t in b.column("text")]
            n = pa.array([len(x) for x in sets], pa.int64())
            odd = pa.array([odd_sketch(x).tobytes() for x in sets], pa.binary())
            bands = pa.array([band_keys(x).astype(np.uint32).tobytes() for x in sets], pa.binary())
            yield pa.RecordBatch.from_arrays([b.column("node"), n, odd, bands], names=["node", "n", "sketch", "bands"])

    return texts.mapInArrow(run, "node bigint, n bigint, sketch binary, bands binary")


def similar(pairs: DataFrame, sets: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """The pairs (a, b) whose shingle sets have a Jaccard similarity of ``least`` or more."""
    left = sets.select(F.col("node").alias("a"), F.col("shingles").alias("_p"))
    right = sets.select(F.col("node").alias("b"), F.col("shingles").alias("_q"))
    both = pairs.join(left, "a").join(right, "b")
    both = both.withColumn("_n", F.size(F.array_intersect("_p", "_q")))
    union = F.size("_p") + F.size("_q") - F.col("_n")
    return both.where((union == 0) | (F.col("_n") >= F.lit(least) * union)).select("a", "b")


def _bounded(rows: DataFrame) -> DataFrame:
    """Row addresses marked for broadcast if they are few enough, by their count."""
    rows = settle(rows, "addresses")
    return F.broadcast(rows) if rows.count() <= BROADCAST_ROWS else rows


def _pair(x: str, y: str) -> list:
    return [F.least(x, y).alias("a"), F.greatest(x, y).alias("b")]


def print_links(nodes: DataFrame) -> DataFrame:
    """(a, b): each node and the first of its fingerprint, and the firsts of fingerprints
    within two bits."""
    first = settle(nodes.groupBy("fp").agg(F.min("node").alias("first")), "fingerprints")
    same = nodes.select("fp", "node").join(first, "fp").where("node != first").select(*_pair("node", "first"))
    a = first.select(F.col("fp").alias("a"), F.col("first").alias("x"))
    b = first.select(F.col("fp").alias("b"), F.col("first").alias("y"))
    return same.unionByName(link(first.select("fp")).join(a, "a").join(b, "b").select(*_pair("x", "y")))


def buckets(nodes: DataFrame) -> DataFrame:
    """(key, node, head, size): the rows of buckets with more than one node, with the
    bucket's least node and its number of rows."""
    rows = nodes.select(F.explode("keys").alias("key"), "node")
    heads = rows.groupBy("key").agg(F.min("node").alias("head"), F.count(F.lit(1)).alias("size"))
    return settle(rows.join(heads.where("size > 1"), "key"), "buckets")


def tiles(rows: DataFrame, roots: DataFrame, most: int = TILE) -> DataFrame:
    """(key, i, j, node, root) of the buckets with nodes of several components. The rows of a
    bucket fall into blocks, and rows of blocks i <= j meet in the tile (i, j)."""
    rows = rows.select("key", "node", "size").join(roots, "node", "left")
    rows = settle(rows.withColumn("root", F.coalesce("root", "node")), "rooted")
    mixed = rows.groupBy("key").agg(F.min("root").alias("_lo"), F.max("root").alias("_hi")).where("_lo < _hi")
    rows = rows.join(mixed.select("key"), "key")
    n = F.ceil(F.col("size") / F.lit(most)).cast("int")
    rows = rows.withColumn("_n", n).withColumn("_own", F.pmod(F.xxhash64("node"), "_n").cast("int"))
    rows = rows.withColumn("_other", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))
    return rows.select("key", F.least("_own", "_other").alias("i"), F.greatest("_own", "_other").alias("j"), F.col("_own").alias("own"), "node", "root")


def _compare(tile: pa.Table) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions of pairs of a tile's rows, in different components and (but in tiles of one
    block) blocks, that their sizes and sketches let be similar and that share no earlier band."""
    key, i, j, own, root, n = (tile.column(c).to_numpy() for c in ("key", "i", "j", "own", "root", "n"))
    wide = tile.column("sketch").to_pylist()
    bands = np.stack([np.frombuffer(x, dtype=np.uint32) for x in tile.column("bands").to_pylist()])
    across = i[0] != j[0]
    band = int(np.flatnonzero(bands[0] == np.uint32(int(key[0]) & 0xFFFFFFFF))[0])
    width = np.array([len(x) for x in wide])
    order = np.lexsort((n, width))
    for w in np.unique(width):
        # Similar sets differ by a quarter in size, so by one step in width at most.
        narrow, double = order[width[order] == w], order[width[order] == 2 * w]
        at = np.concatenate([narrow, double])
        odd = np.frombuffer(b"".join(wide[x] for x in narrow), dtype=np.uint8).reshape(-1, w)
        if len(double):
            twice = np.frombuffer(b"".join(wide[x] for x in double), dtype=np.uint8).reshape(-1, 2, w)
            odd = np.concatenate([odd, twice[:, 0] ^ twice[:, 1]])
        odd = np.ascontiguousarray(odd).view(np.uint64)
        sizes, roots, blocks = n[at], root[at], own[at]
        for x in range(len(narrow)):
            to = x + 1 + np.flatnonzero((roots[x + 1 :] != roots[x]) & (least_size(sizes[x + 1 :]) <= sizes[x]))
            if across:
                to = to[blocks[to] != blocks[x]]
            if len(to):
                bits = np.bitwise_count(odd[to] ^ odd[x]).sum(axis=1, dtype=np.int64)
                to = to[bits <= most_different(sizes[to] + sizes[x])]
                to = to[~(bands[at[to], :band] == bands[at[x], :band]).any(axis=1)]
                if len(to):
                    yield np.full(len(to), at[x]), at[to]


def _apart(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows in the order of their tiles to the pairs (a, b) of ``_compare``."""

    def pairs(tile: pa.Table) -> Iterator[pa.RecordBatch]:
        node = tile.column("node").to_numpy()
        for x, y in _compare(tile):
            a, b = node[x], node[y]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    held, last = [], None
    for batch in batches:
        ids = np.column_stack([batch.column(c).to_numpy() for c in ("key", "i", "j")])
        cuts = [0, *(np.flatnonzero((ids[1:] != ids[:-1]).any(axis=1)) + 1).tolist(), len(ids)]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            if lo == hi:
                continue
            if held and tuple(ids[lo]) != last:
                yield from pairs(pa.Table.from_batches(held))
                held = []
            last = tuple(ids[lo])
            held.append(batch.slice(lo, hi - lo))
    if held:
        yield from pairs(pa.Table.from_batches(held))


def near_links(keyed: DataFrame, nodes: DataFrame, k: int = SHINGLE, tile: int = TILE) -> DataFrame:
    """(a, b): links of ``nodes`` (node, fp, keys, _row) at the similarity, whose components
    are those of all pairs at it. ``keyed`` has the nodes' texts by row."""

    def texts(members: DataFrame) -> DataFrame:
        where = members.distinct().join(nodes, "node").select("node", *[F.col(f"_row.{c}") for c in ROW])
        return keyed.select(*ROW, F.col("text").cast("binary").alias("text")).join(_bounded(where), ROW).select("node", "text")

    def verified(pairs: DataFrame, name: str) -> DataFrame:
        pairs = settle(pairs, name)
        sets = shingle_sets(texts(pairs.select(F.explode(F.array("a", "b")).alias("node"))), k)
        return settle(similar(pairs, settle(sets, "shingles")), "links")

    rows = buckets(nodes)
    heads = rows.where("node != head").select(*_pair("node", "head"))
    links = verified(heads.unionByName(print_links(nodes)).distinct(), "candidates")
    rows = settle(tiles(rows, components(links), tile), "tiles")
    own = settle(sketches(texts(rows.select("node")), k), "sketches")
    met = rows.join(own, "node").repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    return links.unionByName(verified(met.mapInArrow(_apart, "a bigint, b bigint"), "apart"))


def drop_near_copies(docs: DataFrame, k: int = SHINGLE, tile: int = TILE) -> DataFrame:
    """``docs`` with one row of each group of near copies, the one with the least id."""
    names, docs = docs.columns, spared(docs, ROW)
    keyed = row_keyed(docs)
    prints = settle(with_signatures(keyed.select(*ROW, "doc_id", "text"), k), "signatures")
    own = prints.groupBy("node").agg(F.first("fp").alias("fp"), F.first("keys").alias("keys"), F.min(F.struct(*ROW)).alias("_row"))
    roots = components(near_links(keyed, settle(own, "nodes"), k, tile))
    # By nodes first: however many copies a node has, it is one row among its group's.
    rank = F.struct(F.col("doc_id").isNull().alias("n"), "doc_id", *ROW)
    nodes = prints.groupBy("node").agg(F.min(rank).alias("_r"), F.count(F.lit(1)).alias("_n"))
    nodes = nodes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    nodes = settle(nodes, "ranked")
    first = nodes.groupBy("root").agg(F.min("_r").alias("_first"), F.sum("_n").alias("_all"))
    first = settle(first.where("_all > 1"), "heads")
    # Groups of one lose nothing: only the others go back to the rows. Both sides of that join
    # are plain exchanges, so a hot node is split.
    first = settle(nodes.join(first, "root").select("node", "_first"), "first")
    lost = prints.drop("fp", "keys").join(first, "node").where(rank != F.col("_first")).select(*ROW)
    return keyed.join(_bounded(lost), ROW, "left_anti").select(*docs.columns).toDF(*names)
