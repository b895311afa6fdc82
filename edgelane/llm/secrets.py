"""Secret scans over an incremental ledger of content-addressed blobs.

A path has many versions and many paths share a version, so texts are addressed by
SHA-256 and scanned once per rule version. The ledger holds which (blob, rule
version) pairs were scanned and what was found; a run scans only pairs that it
lacks, and findings go back to every path by the blob's address.

Defined results: a NULL text counts as empty; an empty text is a blob without
findings; repeated rows keep their own output rows; an empty table gives no rows;
NULL paths are kept; extra columns are ignored. All of it is DataFrame work.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgelane.llm.common import fresh
from edgelane.llm.spans import find_spans, literal


@dataclass(frozen=True)
class Rule:
    """``keep`` is SQL over the matched string ``m``; ``needs`` is a pattern that
    any text with a match contains."""

    kind: str
    pattern: str
    needs: str | None = None
    keep: str | None = None
    base: bool = True


_ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""

RULES: tuple[Rule, ...] = (
    Rule("assign", _ASSIGN, r"(?i)(?:password|passwd|secret|token|api_?key)[\"'\x20]*[:=]", f"length(regexp_extract(m, {literal(_ASSIGN)}, 2)) >= 6"),
    Rule("access", r"AKIA[A-Z0-9]++", "AKIA", "length(m) >= 20"),
    Rule("hex", r"[0-9a-f]{24,}+"),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----[A-Za-z0-9+/=\s]++(?:-----END [A-Z ]*PRIVATE KEY-----)?", "PRIVATE KEY", None, False),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]{8,}+", "eyJ", None, False),
    Rule("prefixed", r"(?:gh[pousr]_[A-Za-z0-9]{36,}+|xox[abprs]-[A-Za-z0-9-]{10,}+|sk_live_[A-Za-z0-9]{16,}+)", "gh[pousr]_|xox[abprs]-|sk_live_", None, False),
)
RULE_VERSION = "2"


_BLOB = "blob"


def content_address(versions: DataFrame, text: str = "text") -> DataFrame:
    """Adds ``blob``, the address of the version's bytes; a column of that name goes."""
    return versions.withColumn(_BLOB, F.sha2(F.coalesce(F.col(text), F.lit("")), 256))


def unseen_blobs(
    addressed: DataFrame, scanned: DataFrame | None, rule_version: str, text: str = "text"
) -> DataFrame:
    """One (blob, text) row for each address that the ledger lacks for this version."""
    todo = addressed.select("blob", F.coalesce(F.col(text), F.lit("")).alias("text"))
    if scanned is not None:
        done = scanned.where(F.col("rule_version") == rule_version).select("blob")
        todo = todo.join(done, "blob", "left_anti")
    # Copies fall together before the exchange; any of them is the same text.
    return todo.groupBy("blob").agg(F.first("text").alias("text"))


def scan(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(blob, found): every finding as struct(s, k, e, kind), k the rule's place."""
    parts = []
    for k, r in enumerate(rules):
        kept = "filter(%s, x -> %s)" % (find_spans("text", r.pattern, r.needs), r.keep.replace("(m", "(x.m") if r.keep else "true")  # noqa: UP031
        parts.append(f"transform({kept}, x -> named_struct('s', x.s, 'k', {k}, 'e', x.e, 'kind', {literal(r.kind)}))")
    return blobs.select("blob", F.expr(f"array_sort(concat({', '.join(parts)}))").alias("found"))


def join_back(addressed: DataFrame, findings: DataFrame, path: str) -> DataFrame:
    """(path, found) for every path row; ``findings`` has a row for each blob.
    A hot blob is a skewed key of a plain equi-join, which adaptive execution splits."""
    return addressed.select(path, "blob").join(findings, "blob", "left")


class SecretLedger:
    """A Parquet table ``findings`` below ``root``, a folder that all executors share: a row for
    each scanned pair of blob and rule version. A pair's row holds what was found, so a run that
    dies leaves no pair marked without its findings."""

    SCHEMA = "blob string, rule_version string, run string, found array<struct<s:int,k:int,e:int,kind:string>>"

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.path = spark, f"{root}/findings"
        # An empty write makes the folder readable on any store, and keeps what it holds.
        spark.createDataFrame([], self.SCHEMA).write.mode("append").parquet(self.path)

    def rows(self) -> DataFrame:
        return self.spark.read.schema(self.SCHEMA).parquet(self.path)

    def update(self, versions: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES, rule_version: str = RULE_VERSION) -> int:
        """Scans the pairs that the ledger lacks and appends them; returns how many those were."""
        run = uuid.uuid4().hex
        new = scan(unseen_blobs(content_address(versions, text), self.rows(), rule_version, text), rules)
        new = new.select(_BLOB, F.lit(rule_version).alias("rule_version"), F.lit(run).alias("run"), "found")
        new.write.mode("append").parquet(self.path)
        return self.rows().where(F.col("run") == run).count()

    def findings(self, rule_version: str = RULE_VERSION) -> DataFrame:
        return self.rows().where(F.col("rule_version") == rule_version).select(_BLOB, "found")


def _spelled(spans: str) -> str:
    return f"concat_ws(',', transform({spans}, x -> concat(x.kind, ':', x.s, ':', x.e)))"


def digest(rows: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Counts and spans of each row as the query returns them."""
    n_base = sum(r.base for r in rules)
    base = f"filter(found, x -> x.k < {n_base})"
    counts = [F.expr(f"cast(size(filter(found, x -> x.k = {k})) as bigint)").alias(f"n_{r.kind}") for k, r in enumerate(rules) if r.base]
    return rows.select(
        "doc_id",
        *counts,
        F.sha2(F.expr(_spelled(base)), 256).alias("base_sha256"),
        F.expr(_spelled("found")).alias("spans"),
    )


def scan_documents(docs: DataFrame, ledger: SecretLedger | None = None) -> DataFrame:
    """The digest of the secrets query: a run over ``docs``, with document ids as paths, of
    ``ledger``, by default a new one in the shared folder."""
    paths = docs.select("doc_id", "text")
    ledger = ledger or SecretLedger(docs.sparkSession, fresh(docs.sparkSession, "ledger"))
    ledger.update(paths)
    # The ledger is a table: the join back has plain exchanges on both sides, and a blob that
    # many paths share is a skewed key that gets split.
    return digest(join_back(content_address(paths), ledger.findings(), "doc_id"))
