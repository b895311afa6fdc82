"""SimHash near-duplicates by multi-index hashing.

A text's fingerprint has bit i set if more than half of its word shingles' hashes have.
Fingerprints within ``2`` differing bits are linked without comparing all pairs: a
fingerprint is cut into a head of 16 bits and a tail of 48, and a link differs either

* in one bit of the head and at most one of the tail: the head's Hamming ball of radius one
  is enumerated, and one half of the tail agrees;
* in no bit of the head: one third of the tail agrees; or
* in two bits of the head: the whole tail agrees.

So each case is an equi-join on 32 to 48 bits, and complete distances are verified in it.
In the first case one of the two has a 0 where they differ, so flipping zeros to ones is
enough. Components are contracted by alternating large and small stars.

Defined results: NULL and empty texts have fingerprint zero, linked like any other;
texts shorter than a shingle are one shingle; copies share a fingerprint and are joined
once; NULL ids are kept and never a component's least id unless it has no other; an empty
table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.llm.common import settle, sliced

SHINGLE = 3
SEED = 42
MAX_BITS = 2
_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1).astype(np.int64)
_CHUNK = 250_000


def shingle_hashes(text: bytes | None, k: int = SHINGLE) -> list[int]:
    words = (text or b"").lower().split()
    if not words:
        return []
    if len(words) <= k:
        return [xxhash.xxh64_intdigest(b" ".join(words), SEED)]
    joined = map(b" ".join, zip(*[words[i:] for i in range(k)], strict=False))
    return list(map(xxhash.xxh64_intdigest, joined, repeat(SEED)))


def _majority(h: np.ndarray, doc: np.ndarray, n: int) -> np.ndarray:
    """Per document the word whose bits are those that most of its hashes set."""
    size = np.bincount(doc, minlength=n)[:, None]
    out = np.zeros(n, dtype=np.uint64)
    for j in range(8):
        byte = ((h >> np.uint64(56 - 8 * j)) & np.uint64(255)).astype(np.int64)
        table = np.bincount(doc * 256 + byte, minlength=n * 256).reshape(n, 256)
        bits = 2 * (table @ _BITS) > size
        for i in range(8):
            out |= bits[:, i].astype(np.uint64) << np.uint64(63 - 8 * j - i)
    return out


def fingerprints(texts: list[bytes | None], k: int = SHINGLE) -> np.ndarray:
    """uint64[len(texts)]."""
    out = np.zeros(len(texts), dtype=np.uint64)
    at = 0
    while at < len(texts):
        hashes, sizes, first = [], [], at
        while at < len(texts) and len(hashes) < _CHUNK and at - first < 1000:
            own = shingle_hashes(texts[at], k)
            hashes += own
            sizes.append(len(own))
            at += 1
        h = np.array(hashes, dtype=np.uint64)
        doc = np.repeat(np.arange(len(sizes)), sizes)
        out[first:at] = _majority(h, doc, len(sizes))
    return out


def fingerprint_of(hashes: np.ndarray) -> int:
    """The fingerprint of one text's hashes, uint64; of none it is zero."""
    if not len(hashes):
        return 0
    set_bits = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), 4096):
        part = hashes[at : at + 4096].astype(">u8").view(np.uint8).reshape(-1, 8)
        set_bits += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * set_bits > len(hashes)).tobytes(), "big")


def with_fingerprints(rows: DataFrame, k: int = SHINGLE) -> DataFrame:
    """``rows`` with ``text`` replaced by the bigint ``fp``."""
    names = [c for c in rows.columns if c != "text"]
    kinds = dict(rows.dtypes)
    schema = ", ".join(f"`{c}` {kinds[c]}" for c in names) + ", fp bigint"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches, 1000):
            fp = fingerprints(b.column("text").to_pylist(), k).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column(c) for c in names] + [pa.array(fp)], names=[*names, "fp"])

    return rows.withColumn("text", F.col("text").cast("binary")).mapInArrow(run, schema)


_HEAD = "shiftrightunsigned(fp, 48)"
_TAIL = f"(fp & {(1 << 48) - 1}L)"
_HALVES = (f"shiftrightunsigned({_TAIL}, 24)", f"(fp & {(1 << 24) - 1}L)")
_THIRDS = tuple(f"(shiftrightunsigned(fp, {s}) & 65535L)" for s in (32, 16, 0))


def _key(tag: int, *parts: str) -> str:
    """A key's case in the top bits, so that all cases are one join."""
    return f"({tag}L << 48 | {' | '.join(parts)})"


def link(prints: DataFrame) -> DataFrame:
    """(a, b), a < b: all pairs of the distinct bigints ``fp`` within two bits."""
    heads = [_key(i, f"{_HEAD} << 24", h) for i, h in enumerate(_HALVES)]
    exact = [_key(2 + i, f"{_HEAD} << 16", t) for i, t in enumerate(_THIRDS)] + [_key(5, _TAIL)]
    balls = [
        f"transform(filter(sequence(0, 15), i -> (shiftright({_HEAD}, i) & 1L) = 0), i -> {_key(t, f'({_HEAD} | shiftleft(1L, i)) << 24', h)})"
        for t, h in enumerate(_HALVES)
    ]
    asks = F.expr(f"explode(concat({', '.join(balls)}, array({', '.join(exact)})))")
    holds = F.expr(f"explode(array({', '.join([*heads, *exact])}))")
    q = prints.select(F.col("fp").alias("x"), asks.alias("_key"))
    t = prints.select(F.col("fp").alias("y"), holds.alias("_key"))
    near = F.bit_count(F.col("x").bitwiseXOR(F.col("y"))) <= MAX_BITS
    # Tags 0 and 1 meet a pair from one side only; the others would from both.
    once = (F.col("_key") < F.lit(2 << 48)) | (F.col("x") < F.col("y"))
    pairs = q.join(t, "_key").where(near & once)
    return pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root): every node of ``edges`` (a, b) with the least node it reaches.

    Each round points nodes at smaller ones, first those above, then those below, and is
    written to the shared folder. Nothing but two sums comes to the driver.
    """
    e = settle(edges, "edges")
    state = None
    while True:
        both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least("a", F.min("b")).alias("m"))
        large = both.join(least, "a").where(F.col("b") > F.col("a")).select(F.col("b").alias("hi"), F.col("m").alias("lo"))
        large = large.where("hi != lo").distinct()
        least = large.groupBy("hi").agg(F.min("lo").alias("m"))
        small = large.join(least, "hi")
        small = small.select(F.col("lo").alias("hi"), F.col("m").alias("lo")).where("hi != lo")
        e = settle(small.unionByName(least.select("hi", F.col("m").alias("lo"))).select(F.col("lo").alias("a"), F.col("hi").alias("b")).distinct(), "edges")
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == state:
            break
        state = now
    node = e.select(F.col("b").alias("node"), F.col("a").alias("root"))
    return node.unionByName(node.select(F.col("root").alias("node"), "root").distinct())


def groups(prints: DataFrame) -> DataFrame:
    """(fp, component_id) for each fingerprint of ``prints`` (doc_id, fp); component_id is
    the least doc_id that links reach."""
    own = settle(prints.groupBy("fp").agg(F.min("doc_id").alias("_id")), "prints")
    roots = components(link(own.select("fp"))).withColumnRenamed("node", "fp")
    rooted = own.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("_id").alias("component_id"))
    return rooted.join(least, "root").select("fp", "component_id")


def group_documents(docs: DataFrame, k: int = SHINGLE) -> DataFrame:
    """The digest of the near-duplicate query."""
    prints = settle(with_fingerprints(docs.select("doc_id", "text"), k), "simhash")
    out = prints.join(groups(prints), "fp", "left")
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
