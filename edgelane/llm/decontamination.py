"""Benchmark decontamination: every training passage queries an index of the test items.

Items, cut into pieces of at most ``PIECE`` tokens, are indexed by BM25 weights, divided by
the piece's score against itself: a score is the share of the piece's weight that a passage
has. Passages are overlapping windows over whole texts. Block-max WAND retrieves all pieces
at or above ``MIN_SCORE``; it starts from ranges of pieces whose bound, the sum of the largest
weights of a passage's terms, reaches that, taken for all passages of a text at once. Every passage that
retrieves an item is verified, overlapping ones as one place, by the five-token shingles around it:
most of the item must be there, and of both its question and its answer, the last sentence, a part.

The index is built from a block of items of a checked number; more items make more passes.

Defined results: NULL and empty texts and items match nothing; items shorter than a shingle
are one shingle; items of equal texts all match, a repeated item once; repeated rows have equal results; an empty table
gives no rows; NULL ids are kept; extra columns pass through ``drop_contaminated``.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections import Counter
from collections.abc import Iterator, Sequence
from functools import reduce
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from edgelane.llm.common import sliced

K1, B = 1.2, 0.75
PIECE = 32
PASSAGE, STRIDE = 64, 32
MIN_SCORE = 0.5
SHINGLE = 5
#: Least shares of an item's shingles: of all, and of its question and its answer. A changed
#: word takes five shingles with it; these leave room for a few.
MIN_OVERLAP = 0.6
MIN_QUESTION = 0.3
MIN_ANSWER = 0.3
ITEMS_PER_PASS = 10_000
BLOCK = 16
#: Ranges of pieces for which whole texts are bounded at once.
RANGES = 64
SEGMENT = 128 * STRIDE

tokens = re.compile(r"\w+").findall
_EPS = 1e-9


def shingles(words: Sequence[str], n: int = SHINGLE) -> set[tuple[str, ...]]:
    if not words:
        return set()
    return {tuple(words[i : i + n]) for i in range(max(1, len(words) - n + 1))}


def shingle_of(words: Sequence[str]) -> int:
    """Words of a shingle of a part of an item: a short part is compared word by word."""
    return SHINGLE if len(words) >= 2 * SHINGLE else 1


def question_and_answer(text: str) -> tuple[list[str], list[str]]:
    """Tokens before the last sentence and of it; one sentence is cut at three quarters."""
    sentences = [s for s in (tokens(x) for x in re.split(r"[.?!\n]+", text.lower())) if s]
    if len(sentences) > 1:
        return [w for s in sentences[:-1] for w in s], sentences[-1]
    words = sentences[0] if sentences else []
    cut = max(1, len(words) * 3 // 4)
    return words[:cut], words[cut:]


def places(starts: Sequence[int]) -> list[tuple[int, int]]:
    """(start, end) of the stretches that overlapping passages make, from starts in order."""
    out: list[tuple[int, int]] = []
    for s in starts:
        if out and s < out[-1][1]:
            out[-1] = (out[-1][0], s + PASSAGE)
        else:
            out.append((s, s + PASSAGE))
    return out


class Index:
    """Postings by term: pieces in order, weights, and the largest weight of each block."""

    def __init__(self, items: Sequence[tuple[object, str | None]]):
        self.items, self.pieces, texts = [], [], []
        for item_id, text in items:
            words = tokens((text or "").lower())
            if not words:
                continue
            q, a = question_and_answer(text)
            n_q, n_a = shingle_of(q), shingle_of(a)
            self.items.append((item_id, shingles(words), shingles(q, n_q), n_q, shingles(a, n_a), n_a, len(words)))
            n = -(-len(words) // PIECE)
            for i in range(n):
                self.pieces.append(len(self.items) - 1)
                texts.append(Counter(words[len(words) * i // n : len(words) * (i + 1) // n]))
        df = Counter(w for t in texts for w in t)
        mean = sum(sum(t.values()) for t in texts) / max(1, len(texts))
        self.term = {w: i for i, w in enumerate(sorted(df), 1)}
        self.docs: list[list[int]] = [[] for _ in range(len(df) + 1)]
        self.weights: list[list[float]] = [[] for _ in range(len(df) + 1)]
        for d, t in enumerate(texts):
            length = sum(t.values())
            own = {}
            for w, tf in t.items():
                idf = math.log(1 + (len(texts) - df[w] + 0.5) / (df[w] + 0.5))
                own[w] = idf * tf * (K1 + 1) / (tf + K1 * (1 - B + B * length / mean))
            total = sum(own.values())
            for w, x in own.items():
                self.docs[self.term[w]].append(d)
                self.weights[self.term[w]].append(x / total)
        self.block_max = [[max(x[i : i + BLOCK]) for i in range(0, len(x), BLOCK)] for x in self.weights]
        self.most = [max(x, default=0.0) for x in self.weights]
        # Largest weights by term and range of pieces, for the bounds of whole texts.
        self.width = max(1, -(-len(texts) // RANGES))
        self.range_max = np.zeros((len(df) + 1, max(1, -(-len(texts) // self.width))), dtype=np.float32)
        for t, (ds, ws) in enumerate(zip(self.docs, self.weights, strict=True)):
            np.maximum.at(self.range_max[t], [d // self.width for d in ds], ws)

    def search(self, terms: list[int], lo: int = 0, hi: int = 1 << 60) -> list[tuple[int, float]]:
        """(piece, score) of the pieces in [lo, hi) with MIN_SCORE or more, by block-max WAND."""
        docs, most, need = self.docs, self.most, MIN_SCORE - _EPS
        found: list[tuple[int, float]] = []

        def advance(c: list[int], to: int) -> bool:
            c[2] = bisect_left(docs[c[1]], to, c[2])
            if c[2] >= len(docs[c[1]]):
                return False
            c[0] = docs[c[1]][c[2]]
            return True

        cursors = [c for t in terms if advance(c := [0, t, 0], lo)]
        while cursors:
            cursors.sort()
            total, p = 0.0, -1
            for i, c in enumerate(cursors):
                total += most[c[1]]
                if total >= need:
                    p = i
                    break
            if p < 0 or cursors[p][0] >= hi:
                break
            pivot = cursors[p][0]
            while p + 1 < len(cursors) and cursors[p + 1][0] == pivot:
                p += 1
            head, tail = cursors[: p + 1], cursors[p + 1 :]
            bound, end = 0.0, hi
            for c in head:
                d = docs[c[1]]
                j = bisect_left(d, pivot, c[2])
                if j < len(d):
                    bound += self.block_max[c[1]][j // BLOCK]
                    end = min(end, d[min(len(d), (j // BLOCK + 1) * BLOCK) - 1])
            if bound < need:
                # Nothing up to the nearest block's end, nor before the next cursor, can do.
                to = max(pivot + 1, min([end + 1, *[c[0] for c in tail[:1]]]))
                cursors = [c for c in head if advance(c, to)] + tail
            elif cursors[0][0] == pivot:
                score = sum(self.weights[c[1]][c[2]] for c in head)
                if score >= need:
                    found.append((pivot, score))
                cursors = [c for c in head if advance(c, pivot + 1)] + tail
            else:
                cursors = [c for c in head if c[0] == pivot or advance(c, pivot)] + tail
        return found

    def bounds(self, ids: np.ndarray) -> np.ndarray:
        """float[passage, range]: no piece of the range scores more against the passage.

        Passages are two strides long, so a term counts in the first stride of one if it
        is new since the passage's start, and in the second likewise.
        """
        n_strides = max(2, -(-len(ids) // STRIDE))
        at = np.flatnonzero(ids)
        own = ids[at]
        order = np.argsort(own, kind="stable")
        same = own[order[1:]] == own[order[:-1]]
        last = np.full(len(at), -1)
        last[order[1:][same]] = at[order[:-1][same]]
        stride = at // STRIDE
        cut = np.arange(n_strides)

        def sums(keep: np.ndarray) -> np.ndarray:
            """By stride, over the tokens that are kept."""
            out = np.zeros((n_strides, self.range_max.shape[1]), dtype=np.float32)
            at_stride = stride[keep]
            if len(at_stride):
                heads = np.searchsorted(at_stride, cut)
                full = np.flatnonzero(np.diff(np.r_[heads, len(at_stride)]))
                out[full] = np.add.reduceat(self.range_max[own[keep]], heads[full], axis=0)
            return out

        start = stride * STRIDE
        return sums(last < start)[:-1] + sums(last < start - STRIDE)[1:]

    def retrieve(self, words: list[str]) -> dict[int, tuple[float, list[int]]]:
        """item position -> (best score, starts of all its passages in order)."""
        n = len(words)
        ids = np.fromiter(map(self.term.get, words, repeat(0)), dtype=np.int64, count=n)
        best: dict[int, float] = {}
        starts: dict[int, set[int]] = {}
        # Long texts go by segments that share a stride, so that memory stays bounded.
        for first in range(0, max(1, n - STRIDE), SEGMENT):
            part = ids[first : first + SEGMENT + STRIDE]
            passes = self.bounds(part) >= MIN_SCORE - 0.01
            for k, r in zip(*np.nonzero(passes), strict=True):
                s = first + int(k) * STRIDE
                own = np.unique(ids[s : s + PASSAGE])
                lo = int(r) * self.width
                for piece, score in self.search(own[own > 0].tolist(), lo, lo + self.width):
                    item = self.pieces[piece]
                    best[item] = max(score, best.get(item, 0.0))
                    starts.setdefault(item, set()).add(s)
        return {item: (score, sorted(starts[item])) for item, score in best.items()}

    def check(self, text: str | None) -> list[tuple[object, float, float, float]]:
        """(item_id, score, question overlap, answer overlap) of the items found in a text."""
        words = tokens(text.lower()) if text else []
        if not words:
            return []
        hits = []
        for item, (score, starts) in self.retrieve(words).items():
            item_id, every, q, n_q, a, n_a, length = self.items[item]
            passed = []
            for first, end in places(starts):
                around = words[max(0, first - length) : end + length]
                overlap = len(every & shingles(around, min(SHINGLE, length))) / len(every)
                q_part = len(q & shingles(around, n_q)) / len(q)
                a_part = len(a & shingles(around, n_a)) / len(a) if a else 1.0
                if overlap >= MIN_OVERLAP and q_part >= MIN_QUESTION and a_part >= MIN_ANSWER:
                    passed.append((overlap, q_part, a_part))
            if passed:
                hits.append((item_id, score, *max(passed)[1:]))
        return sorted(hits, key=lambda h: str(h[0]))


def indexes(benchmark: DataFrame, per_pass: int = ITEMS_PER_PASS) -> Iterator[Index]:
    """The different items in blocks that a checked count bounds, each as an index."""
    benchmark = benchmark.select("item_id", "text").distinct()
    n_blocks = max(1, -(-benchmark.count() // per_pass))
    block = F.pmod(F.xxhash64("item_id", "text"), F.lit(n_blocks))
    for i in range(n_blocks):
        rows = benchmark.where(block == i).collect()
        yield Index(sorted(((r.item_id, r.text) for r in rows), key=str))


def find_leaks(docs: DataFrame, benchmark: DataFrame, per_pass: int = ITEMS_PER_PASS) -> DataFrame:
    """(doc_id, item_id, score, question_overlap, answer_overlap): all verified leaks."""
    kind, item_kind = dict(docs.dtypes)["doc_id"], dict(benchmark.dtypes)["item_id"]
    schema = f"doc_id {kind}, item_id {item_kind}, score double, question_overlap double, answer_overlap double"
    item_type = to_arrow_type(benchmark.schema["item_id"].dataType)

    def one(index: Index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches):
                found = [(i, *h) for i, t in enumerate(b.column("text").to_pylist()) for h in index.check(t)]
                cols = list(zip(*found, strict=True)) or [[], [], [], [], []]
                yield pa.RecordBatch.from_arrays(
                    [
                        b.column("doc_id").take(pa.array(cols[0], pa.int64())),
                        pa.array(cols[1], item_type),
                        *[pa.array(c, pa.float64()) for c in cols[2:]],
                    ],
                    names=["doc_id", "item_id", "score", "question_overlap", "answer_overlap"],
                )

        return docs.select("doc_id", "text").mapInArrow(run, schema)

    return reduce(DataFrame.unionByName, map(one, indexes(benchmark, per_pass)))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, per_pass: int = ITEMS_PER_PASS) -> DataFrame:
    """``docs`` without the rows that hold a test item; rows are judged where they are."""
    at = docs.columns.index("text")

    def one(df: DataFrame, index: Index) -> DataFrame:
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in sliced(batches):
                yield b.filter(pa.array([not index.check(t) for t in b.column(at).to_pylist()], pa.bool_()))

        return df.mapInArrow(run, docs.schema)

    return reduce(one, indexes(benchmark, per_pass), docs)
