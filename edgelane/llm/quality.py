"""Quality rules with cross-document line frequency.

Each document's lines are normalised (lower case, single spaces) and hashed. For every
host, here the column ``source``, the documents that have a line are counted (or, with
``each_text``, the different texts). Lines above the limits are removed, and a document
that loses too much is rejected, as is one that fails the base rules. A line is left alone
if such lines make up most of the documents that have it: then it isn't the host's
boilerplate that is repeated but the documents, and copies and near copies would wear each
other down.

Defined results: a NULL text has no words and fails; NULL hosts are one host; a line
that a document repeats counts once; a repeated row is one more document, with equal results; an empty table
gives no rows; NULL ids and extra columns pass through ``clean``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.llm.common import key_text, pick_name, settle, sliced

MIN_WORDS = 20
WINDOW = 8
MAX_REPEAT_PERCENT = 30
#: A line goes if at least so many documents of its host have it ...
LINE_MIN_TEXTS = 10
#: ... and more than this share of them, or
LINE_MAX_SHARE = 0.1
#: at least so many, however large the host is.
LINE_MAX_TEXTS = 40
#: Lines stay that are found in documents of which more than this share, on average, would go.
COPIES_SHARE = 0.5
#: A document is depleted if it keeps less than this share of its words.
MIN_KEPT_SHARE = 0.3

_WS = b" \t\n\r\x0b\x0c"
_SYMBOLS = b"#*$%&|<>"
#: Odd multipliers of a window's words; any odd numbers do.
_MUL = np.array([0x9E3779B97F4A7C15 * (2 * i + 1) * (2 * i + 3) % 2**64 | 1 for i in range(WINDOW)], dtype=np.uint64)


def repeated_words(words: list[bytes]) -> int:
    """Words that lie in some window of ``WINDOW`` words which occurs at least twice."""
    n = len(words)
    if n <= WINDOW:
        return 0
    h = np.fromiter(map(hash, words), dtype=np.int64, count=n).view(np.uint64)
    m = n - WINDOW + 1
    w = h[:m] * _MUL[0]
    for j in range(1, WINDOW):
        w += (h[j : j + m] ^ (h[j : j + m] >> np.uint64(29))) * _MUL[j]
    s = np.sort(w)
    twice = s[1:][s[1:] == s[:-1]]
    if not len(twice):
        return 0
    at = np.flatnonzero(np.isin(w, twice))
    # Union of [i, i + WINDOW): what each start adds up to the next start.
    return int(np.minimum(np.diff(at, append=at[-1] + WINDOW), WINDOW).sum())


def line_key(line: bytes) -> tuple[int, int]:
    """Hash of the normalised line and its number of words."""
    words = line.split()
    return xxhash.xxh64_intdigest(b" ".join(words).decode().lower().encode()), len(words)


def _signed(h: int) -> int:
    return h - (1 << 64) if h >> 63 else h


def measure(text: bytes) -> tuple[int, int, int, int, int, dict[int, int]]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, words by line hash."""
    words = text.split()
    chars = len(text.translate(None, _WS).decode("utf-8"))
    symbols = len(text) - len(text.translate(None, _SYMBOLS))
    lines = [x for x in text.split(b"\n") if x.strip()]
    by_line: dict[int, int] = {}
    for x in lines:
        h, n = line_key(x)
        h = _signed(h)
        by_line[h] = by_line.get(h, 0) + n
    return len(words), chars, symbols, len(lines) - len(set(lines)), repeated_words(words), by_line


def _measure_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    line = pa.list_(pa.struct([("h", pa.int64()), ("w", pa.int64())]))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    for b in sliced(batches):
        rows = [measure(t or b"") for t in b.column("text").to_pylist()]
        cols = {"doc_id": b.column("doc_id"), "host": b.column("host"), "content": b.column("content")}
        for i, n in enumerate(names):
            cols[n] = pa.array([r[i] for r in rows], pa.int64())
        cols["lines"] = pa.array([[{"h": h, "w": w} for h, w in r[5].items()] for r in rows], line)
        yield pa.RecordBatch.from_pydict(cols)


def digest(docs: DataFrame, host: str = "source") -> DataFrame:
    """One row of measures for each document, written once and read twice."""
    rows = docs.select(
        "doc_id",
        key_text(host).alias("host"),
        F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("content"),
        F.col("text").cast("binary").alias("text"),
    )
    kind = dict(docs.dtypes)["doc_id"]
    schema = f"doc_id {kind}, host string, content string, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, lines array<struct<h:bigint,w:bigint>>"
    return settle(rows.mapInArrow(_measure_batches, schema), "quality")


def frequent_lines(
    rows: DataFrame,
    each_text: bool = False,
    min_texts: int = LINE_MIN_TEXTS,
    max_share: float = LINE_MAX_SHARE,
    max_texts: int = LINE_MAX_TEXTS,
) -> DataFrame:
    """(host, _drop): the hashes of each host's lines above the limits. A host has at most
    a ``max_texts``-th as many as its documents have lines, or those above ``max_share``."""
    texts = rows.groupBy("host", "content").agg(F.first("lines").alias("lines"), F.count(F.lit(1)).alias("_w"))
    texts = texts.withColumn("_h", F.col("lines.h")).withColumn("_w", F.lit(1) if each_text else F.col("_w"))
    n = texts.groupBy("host").agg(F.sum("_w").alias("_texts"))
    seen = texts.select("host", "_w", F.explode("_h").alias("_h")).groupBy("host", "_h").agg(F.sum("_w").alias("_n"))
    often = seen.where(F.col("_n") >= min_texts).join(n, "host")
    often = often.where((F.col("_n") > F.col("_texts") * F.lit(float(max_share))) | (F.col("_n") >= max_texts))
    often = settle(often.groupBy("host").agg(F.collect_set("_h").alias("_often")), "often")
    hit = texts.join(often, "host").withColumn("_hit", F.expr("filter(lines, x -> array_contains(_often, x.h))"))
    words = lambda c: F.aggregate(c, F.lit(0).cast("bigint"), lambda a, x: a + x["w"])
    share = words("_hit") / F.greatest(words("lines"), F.lit(1))
    lines = hit.where(F.size("_hit") > 0).select("host", "_w", share.alias("_s"), F.explode("_hit.h").alias("_h"))
    mean = F.sum(F.col("_s") * F.col("_w")) / F.sum("_w")
    lines = lines.groupBy("host", "_h").agg(mean.alias("_s")).where(F.col("_s") <= COPIES_SHARE)
    return settle(lines.groupBy("host").agg(F.collect_set("_h").alias("_drop")), "lines")


def judge(docs: DataFrame, host: str = "source", each_text: bool = False) -> DataFrame:
    """The digest of the quality query: measures, base verdict and verdict of each row."""
    rows = digest(docs, host)
    drop = frequent_lines(rows, each_text)
    lost = F.expr("aggregate(filter(lines, x -> array_contains(coalesce(_drop, cast(array() as array<bigint>)), x.h)), 0L, (a, x) -> a + x.w)")
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    left = F.col("n_words") - F.col("n_removed_words")
    enough = left >= F.col("n_words") * F.lit(MIN_KEPT_SHARE)
    return (
        rows.join(drop, "host", "left")
        .withColumn("n_removed_words", lost)
        .withColumn("base_failed", failed)
        .withColumn("kept", ~F.col("base_failed") & enough)
        .select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_removed_words")
    )


def clean(docs: DataFrame, host: str = "source", each_text: bool = False) -> DataFrame:
    """``docs`` without rejected documents, and without the removed lines in the others; an
    ``n_chars`` column follows its text. Texts meet their host's frequent lines and nothing else."""
    drop = frequent_lines(digest(docs, host), each_text)
    mark, own, names = pick_name(docs, "_drop"), pick_name(docs, "_host"), docs.columns
    hosts = drop.select(F.col("host").alias(own), F.col("_drop").alias(mark))
    joined = docs.join(hosts, key_text(host) == F.col(own), "left").select(*names, mark)
    at, count = names.index("text"), names.index("n_chars") if "n_chars" in names else None

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # A host's lines are unpacked once for a slice, not for each of its texts.
        for b in sliced(batches):
            keep, texts, sets = [], [], {}
            lists = b.column(len(names))
            flat, ends = lists.values.to_numpy(), lists.offsets.to_numpy()
            for t, lo, hi in zip(b.column(at).to_pylist(), ends[:-1].tolist(), ends[1:].tolist(), strict=True):
                own = flat[lo:hi].tobytes()
                if own not in sets:
                    sets[own] = set(flat[lo:hi].tolist())
                gone = sets[own]
                raw = (t or "").encode()
                words = raw.split()
                n = len(words)
                ok = n >= MIN_WORDS and 100 * repeated_words(words) <= MAX_REPEAT_PERCENT * n
                if ok and gone:
                    lines = [x for x in raw.split(b"\n") if not (x.strip() and _signed(line_key(x)[0]) in gone)]
                    left = sum(len(x.split()) for x in lines)
                    ok = left >= n * MIN_KEPT_SHARE
                    if left < n:
                        t = b"\n".join(lines).decode()
                keep.append(ok)
                texts.append(t)
            mask = pa.array(keep, pa.bool_())
            cols = [b.column(i) for i in range(len(names))]
            cols[at] = pa.array(texts, cols[at].type)
            if count is not None:
                cols[count] = pa.array([len(t or "") for t in texts], pa.int64()).cast(cols[count].type)
            yield pa.RecordBatch.from_arrays(cols, names=names).filter(mask)

    return joined.mapInArrow(apply, docs.schema)
