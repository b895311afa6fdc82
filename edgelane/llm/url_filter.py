"""URL rules as a sort-merge range join.

A rule is a host and a path prefix; it fits the host and its subdomains. Hosts are
written backwards by label, ``com.example.``, so that a rule's host and path become one
prefix and a prefix one interval of keys. A URL has such a key for each of its parent
domains at a depth that some rule has. Keys are sorted and swept together with the sorted
rules; a stack holds the nested rules whose intervals are open, its top the longest.

The sort is by Arrow batch, so urls are never exchanged and no host is too hot; rules are
shipped in blocks of a checked number, one pass over the urls for each block.

Defined results: a NULL URL or one without ``://`` has neither host nor path and gets the
default verdict; of equal rules the last wins; rules of equal length go to the one with
the longer host; repeated rows have equal results; an empty table gives no rows; extra
columns are ignored.
"""

from __future__ import annotations

import string
from collections.abc import Iterator, Sequence
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

DEFAULT = "allow"
#: Rules that one pass ships to the executors.
RULES_PER_PASS = 200_000

#: The rules of the query, as (verdict, host, path).
RULES: tuple[tuple[str, str, str], ...] = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)

Rule = tuple[str, str, str]
_END = "\x00"


def backwards(host: str) -> str:
    return "".join(f"{x}." for x in reversed(host.split("."))) if host else ""


def depth(host: str) -> int:
    return host.count(".") + 1 if host else 0


def sweep(keys: list[tuple[str, int]], rules: list[tuple[str, Rule]]) -> Iterator[tuple[int, Rule]]:
    """(position, rule) for the longest rule whose prefix each key has; both sorted."""
    open_rules: list[tuple[str, Rule]] = []
    at = 0
    for key, position in keys:
        while at < len(rules) and rules[at][0] <= key:
            while open_rules and not rules[at][0].startswith(open_rules[-1][0]):
                open_rules.pop()
            open_rules.append(rules[at])
            at += 1
        while open_rules and not key.startswith(open_rules[-1][0]):
            open_rules.pop()
        if open_rules:
            yield position, open_rules[-1][1]


def _rank(rule: Rule) -> tuple[int, int]:
    return len(rule[1]) + len(rule[2]), len(rule[1])


def match(hosts: list[str], paths: list[str], rules: list[tuple[str, Rule]], depths: set[int]) -> list[Rule | None]:
    """The longest rule for each URL; ``rules`` as (prefix, rule), sorted."""
    keys = []
    for i, (host, path) in enumerate(zip(hosts, paths, strict=True)):
        if not host and not path:
            continue
        labels = host.split(".")
        for d in depths:
            if d == 0 or host and d <= len(labels):
                keys.append((backwards(".".join(labels[len(labels) - d :])) + _END + path, i))
    keys.sort()
    best: list[Rule | None] = [None] * len(hosts)
    for i, rule in sweep(keys, rules):
        if best[i] is None or _rank(rule) > _rank(best[i]):
            best[i] = rule
    return best


def split_url(url: str = "url"):
    """Columns host and path."""
    rest = F.coalesce(F.col(url), F.lit(""))
    host = F.regexp_extract(rest, "://([^/?#]*)", 1)
    ascii_lower = F.translate(host, string.ascii_uppercase, string.ascii_lowercase)
    return ascii_lower.alias("host"), F.regexp_extract(rest, "://[^/?#]*([^?#]*)", 1).alias("path")


def _prepared(rules: Sequence[Rule]) -> tuple[list[tuple[str, Rule]], set[int]]:
    unique = {backwards(host) + _END + path: (verdict, host, path) for verdict, host, path in rules}
    return sorted(unique.items()), {depth(h) for _, h, _ in unique.values()}


def filter_urls(
    pages: DataFrame, rules: Sequence[Rule] = RULES, default: str = DEFAULT, per_pass: int = RULES_PER_PASS
) -> DataFrame:
    """(page_id, host, path, rule, verdict), a row for each row of ``pages``."""
    urls = pages.select("page_id", *split_url())
    kind = dict(urls.dtypes)["page_id"]
    blocks = [rules[i : i + per_pass] for i in range(0, len(rules), per_pass)] or [[]]

    def apply(df: DataFrame, block: Sequence[Rule]) -> DataFrame:
        sorted_rules, depths = _prepared(block)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                found = match(b.column("host").to_pylist(), b.column("path").to_pylist(), sorted_rules, depths)
                rule, verdict = b.column("rule").to_pylist(), b.column("verdict").to_pylist()
                size, own = b.column("_size").to_pylist(), b.column("_host_size").to_pylist()
                for i, r in enumerate(found):
                    # Later passes hold later rules: on equal rank the later wins.
                    if r is not None and _rank(r) >= (size[i], own[i]):
                        rule[i], verdict[i], (size[i], own[i]) = r[1] + r[2], r[0], _rank(r)
                cols = [b.column(c) for c in ("page_id", "host", "path")]
                cols += [pa.array(rule, pa.string()), pa.array(verdict, pa.string()), pa.array(size, pa.int32()), pa.array(own, pa.int32())]
                yield pa.RecordBatch.from_arrays(cols, names=b.schema.names)

        return df.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string, _size int, _host_size int")

    start = urls.select(
        "*",
        F.lit(None).cast("string").alias("rule"),
        F.lit(default).alias("verdict"),
        F.lit(-1).alias("_size"),
        F.lit(-1).alias("_host_size"),
    )
    return reduce(apply, blocks, start).drop("_size", "_host_size")
