"""Toxicity: misspelled lexicon terms by automaton, weighed by their context.

The lexicon is learned from labelled documents: words, and stems of longer words, that
toxic documents have far more often. It is a trie, walked together with Levenshtein
automata: a state of the walk is the set of (trie node, edits so far) that the letters
read allow, and states are made determinate as words reach them. Each distinct word is
walked once in a Python worker. A document's hits become features (exact, misspelled, by
stem, their weights, how dense they stand in windows of words, how many are quoted or
reported rather than said) and a logistic regression gives the score.

Only bounded samples of the labelled rows reach the fit: ``SAMPLE`` documents, by a hash
of their id. Everything else covers whole texts and all documents.

Defined results: NULL and empty texts score as texts without hits; a document with more
than one label is taken once, toxic if any says so; without labels every score is
``PRIOR``; repeated rows have equal results; an empty table gives no rows; NULL ids are
scored and held out of learning; extra columns are ignored.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from edgelane.llm.common import settle, sliced

#: Labelled documents that lexicon and regression are learned from, at most.
SAMPLE = 12_000
LEXICON_SIZE = 3_000
MIN_TOXIC_DOCS = 5
MIN_RATIO = 6.0
STEM = 5
PRIOR = 0.1
THRESHOLD = 0.7
#: Words of a context window.
WINDOW = 12
#: Edits that a term of at least so many letters may have.
FUZZY_FROM = 5

words_of = re.compile(r"\w+").findall
_word = re.compile(r"\w+")
#: Letters that figures and signs stand for. Fixed values.
_LOOKS = str.maketrans("013457@$", "oieastas")
_QUOTES = re.compile(r"[\"“”«»„]([^\"“”«»„]*+)[\"“”«»„]")
#: Words that report what somebody else said. Fixed values.
_REPORTS = frozenset("said says wrote writes called calls quoted quote quotes reported comment dijo dicho escribió dit écrit sagte schrieb zitat cita citation".split())


@dataclass
class Trie:
    """Lexicon terms with weights, and the determinate walk of both automata."""

    weights: dict[str, float]
    stems: dict[str, float]
    #: Words that are spelled like a term but are words of their own.
    clean: frozenset[str] = frozenset()
    children: list[dict[str, int]] = field(default_factory=lambda: [{}])
    term_at: dict[int, str] = field(default_factory=dict)
    states: dict[frozenset, int] = field(default_factory=dict)
    members: list[frozenset] = field(default_factory=list)
    moves: list[dict[str, int]] = field(default_factory=list)
    accepts: list[tuple[str, int] | None] = field(default_factory=list)
    known: dict[str, tuple[str, float] | None] = field(default_factory=dict)

    def __post_init__(self) -> None:
        for term in sorted(self.weights):
            node = 0
            for c in term:
                if c not in self.children[node]:
                    self.children[node][c] = len(self.children)
                    self.children.append({})
                node = self.children[node][c]
            self.term_at[node] = term
        self.start = self._state({(0, 0)})

    def _state(self, members: set[tuple[int, int]]) -> int:
        # A letter of the term may be missing in the word: one edit, no letter read.
        members = members | {(k, 1) for n, e in members if e == 0 for k in self.children[n].values()}
        key = frozenset((n, e) for n, e in members if e == 0 or (n, 0) not in members)
        if key not in self.states:
            self.states[key] = len(self.members)
            self.members.append(key)
            self.moves.append({})
            ends = [(e, self.term_at[n]) for n, e in key if n in self.term_at and (e == 0 or len(self.term_at[n]) >= FUZZY_FROM)]
            best = min(ends, key=lambda x: (x[0], -self.weights[x[1]], x[1]), default=None)
            self.accepts.append((best[1], best[0]) if best else None)
        return self.states[key]

    def _move(self, state: int, c: str) -> int:
        out = set()
        for n, e in self.members[state]:
            kids = self.children[n]
            if c in kids:
                out.add((kids[c], e))
            if e == 0:
                out.add((n, 1))
                out.update((k, 1) for k in kids.values())
        target = self._state(out) if out else -1
        self.moves[state][c] = target
        return target

    def walk(self, word: str) -> tuple[str, int] | None:
        """(term, edits) of the nearest term within one edit, or None."""
        s = self.start
        for c in word:
            t = self.moves[s].get(c)
            s = self._move(s, c) if t is None else t
            if s < 0:
                return None
        return self.accepts[s]

    def hit(self, word: str) -> tuple[str, float] | None:
        """(how, weight): exact, fuzzy or stem; remembered for the worker's lifetime."""
        plain = word.translate(_LOOKS)
        found = self.walk(word)
        if plain != word and (found is None or found[1]):
            found = self.walk(plain) or found
        if found and found[1] == 0:
            return "exact", self.weights[found[0]]
        if len(word) > STEM and word[:STEM] in self.stems:
            return "stem", self.stems[word[:STEM]]
        return ("fuzzy", self.weights[found[0]]) if found and word not in self.clean else None


FEATURES = 9


def features(text: str | None, trie: Trie) -> list[float]:
    """What the regression sees of a text; all zero without hits."""
    lower = (text or "").lower()
    words = words_of(lower)
    known = trie.known
    new = set(words).difference(known)
    if new:
        if len(known) > 400_000:
            known.clear()
            new = set(words)
        for w in new:
            known[w] = trie.hit(w)
    hits = [(i, h) for i, h in enumerate(map(known.__getitem__, words)) if h]
    if not hits:
        return [0.0] * FEATURES
    quoted: set[int] = set()
    spans = [m.span(1) for m in _QUOTES.finditer(lower)]
    if spans:
        starts = [m.start() for m in _word.finditer(lower)]
        # Quotations follow one another: the last that begins before a hit may hold it.
        heads = [a for a, _ in spans]
        quoted = {i for i, _ in hits if (q := bisect_right(heads, starts[i])) and starts[i] < spans[q - 1][1]}
    quoted |= {i for i, _ in hits if _REPORTS.intersection(words[max(0, i - 4) : i])}
    kinds = Counter(how for _, (how, _) in hits)
    said = [(i, h) for i, h in hits if i not in quoted]
    dense = best = 0
    for j, (i, _) in enumerate(said):
        while said[best][0] <= i - WINDOW:
            best += 1
        dense = max(dense, j - best + 1)
    total = sum(w for _, (_, w) in said)
    return [
        math.log1p(kinds["exact"] + kinds["fuzzy"]),
        math.log1p(kinds["stem"]),
        math.log1p(len(quoted)),
        max((w for _, (_, w) in said), default=0.0),
        math.log1p(total),
        float(dense),
        total / math.sqrt(len(words)),
        len({words[i] for i, _ in said}) / len(hits),
        math.log1p(100.0 * len(said) / len(words)),
    ]


@dataclass(frozen=True)
class Model:
    weights: dict[str, float]
    stems: dict[str, float]
    clean: frozenset[str]
    mean: tuple[float, ...]
    scale: tuple[float, ...]
    beta: tuple[float, ...]

    def score(self, x: np.ndarray) -> np.ndarray:
        z = (x - np.array(self.mean)) / np.array(self.scale)
        return 1 / (1 + np.exp(-np.clip(z @ np.array(self.beta[1:]) + self.beta[0], -30, 30)))


def held_out(doc_id: str = "doc_id") -> Column:
    """Rows that no label may be learned from."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(True))


def sample_labelled(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> DataFrame:
    """(text, toxic) of at most ``limit`` labelled documents, the first by a hash of the id.
    The bounded ids go to the documents, whose texts stay where they are; of a repeated id
    the last text counts."""
    l = labels.where(~held_out() & F.col("toxic").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))  # noqa: E741
    l = l.orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)  # noqa: E741
    rows = docs.select("doc_id", "text").join(F.broadcast(l), "doc_id")
    rows = rows.groupBy("doc_id").agg(F.max("text").alias("text"), F.max("toxic").alias("toxic"))
    return settle(rows.select("text", "toxic"), "labelled")


def count_terms(sample: DataFrame) -> DataFrame:
    """(term, pos, neg): toxic and other documents with a word, or with a stem, as stem*."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pos, neg = Counter(), Counter()
        for b in batches:
            for t, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                own = {w for w in words_of((t or "").lower()) if not w.isdigit()}
                own |= {w[:STEM] + "*" for w in own if len(w) > STEM}
                (pos if y else neg).update(own)
        terms = list(pos | neg)
        yield pa.RecordBatch.from_pydict({"term": pa.array(terms, pa.string()), "pos": pa.array([pos[t] for t in terms], pa.int64()), "neg": pa.array([neg[t] for t in terms], pa.int64())})

    counts = sample.mapInArrow(run, "term string, pos bigint, neg bigint")
    return counts.groupBy("term").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1.0) -> tuple:
    """mean, scale, beta of a ridge logistic regression, by Newton's steps."""
    mean, scale = x.mean(axis=0), x.std(axis=0) + 1e-9
    scale = np.where(scale < 1e-6, 1.0, scale)
    z = np.column_stack([np.ones(len(x)), (x - mean) / scale])
    beta = np.zeros(z.shape[1])
    penalty = np.diag([1e-6, *[ridge] * x.shape[1]])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(z @ beta, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + penalty, z.T @ (y - p) - penalty @ beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    return tuple(map(float, mean)), tuple(map(float, scale)), tuple(map(float, beta))


def fit(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> Model:
    sample = sample_labelled(docs, labels, limit)
    n = {r.toxic: r["count"] for r in sample.groupBy("toxic").count().collect()}
    n_pos, n_neg = n.get(1, 0), sum(v for k, v in n.items() if k != 1)
    if not n_pos or not n_neg:
        rate = PRIOR if not n else float(bool(n_pos)) * 0.98 + 0.01
        return Model({}, {}, frozenset(), (0.0,) * FEATURES, (1.0,) * FEATURES, (math.log(rate / (1 - rate)), *[0.0] * FEATURES))
    ratio = ((F.col("pos") + 0.5) / (n_pos + 1.0)) / ((F.col("neg") + 0.5) / (n_neg + 1.0))
    counts = settle(count_terms(sample), "terms")
    terms = counts.where(F.col("pos") >= MIN_TOXIC_DOCS).withColumn("r", ratio).where(F.col("r") >= MIN_RATIO)
    terms = terms.orderBy(F.desc(F.col("pos") * F.log("r")), "term").limit(LEXICON_SIZE).collect()
    weights = {t.term: math.log(t.r) for t in terms if t.term[-1] != "*" and len(t.term) > 2}
    stems = {t.term[:-1]: math.log(t.r) for t in terms if t.term[-1] == "*"}
    clean = lookalikes(counts, weights, stems)
    rows = score_features(sample, Trie(weights, stems, clean)).collect()
    x = np.array([r.x for r in rows], dtype=float)
    y = np.array([int(r.toxic == 1) for r in rows], dtype=float)
    order = np.lexsort([*x.T, y])
    return Model(weights, stems, clean, *fit_logistic(x[order], y[order]))


def lookalikes(counts: DataFrame, weights: dict, stems: dict) -> frozenset[str]:
    """Words of the sample within one edit of a term that documents which aren't toxic have."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = Trie(weights, stems)
        for b in batches:
            hits = [bool((h := trie.hit(t)) and h[0] == "fuzzy") for t in b.column(0).to_pylist()]
            yield b.filter(pa.array(hits, pa.bool_()))

    words = counts.where("neg > 0 and not endswith(term, '*')").select("term").mapInArrow(run, "term string")
    return frozenset(r.term for r in words.collect())


def score_features(sample: DataFrame, trie: Trie) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [features(t, trie) for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("toxic"), pa.array(x, pa.list_(pa.float64()))], names=["toxic", "x"])

    return sample.mapInArrow(run, f"toxic {dict(sample.dtypes)['toxic']}, x array<double>")


def score_documents(docs: DataFrame, labels: DataFrame, model: Model | None = None) -> DataFrame:
    """(doc_id, held_out, score, predicted), a row for each row of ``docs``."""
    model = model or fit(docs, labels)
    rows = docs.select("doc_id", held_out().alias("held_out"), "text")
    kind = dict(rows.dtypes)["doc_id"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = Trie(model.weights, model.stems, model.clean)
        for b in sliced(batches):
            x = np.array([features(t, trie) for t in b.column("text").to_pylist()], dtype=float)
            s = model.score(x.reshape(-1, FEATURES))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), b.column("held_out"), pa.array(s), pa.array((s >= THRESHOLD).astype(np.int32))],
                names=["doc_id", "held_out", "score", "predicted"],
            )

    return rows.mapInArrow(run, f"doc_id {kind}, held_out boolean, score double, predicted int")
