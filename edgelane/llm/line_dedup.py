"""Line dedup by site-relative frequency.

A page's lines are what stands between its block tags. For each host the share of its
pages that contain a line is counted; lines above the boilerplate ratio are dropped.

Defined results: a page without URL or host belongs to the host ''; NULL or empty HTML
has no lines; a line that a page repeats counts once for the page; repeated rows are
pages of their own; an empty table gives no rows; NULL ids and extra columns pass
through. All of it is DataFrame work.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgelane.llm.common import settle

#: A line is boilerplate above this share of its host's pages ...
BOILERPLATE_RATIO = 0.1
#: ... if so many pages have it; else a host of one page would lose all lines.
MIN_PAGES = 3

#: What no reader sees; one left open reaches to the end.
HIDDEN = r"(?is)<!--.*?(?:-->|\z)|<script[^<>]*>.*?(?:</script[^<>]*>|\z)|<style[^<>]*>.*?(?:</style[^<>]*>|\z)"
BLOCK = r"(?i)</?(?:address|article|aside|blockquote|body|br|dd|div|dl|dt|figcaption|figure|footer|form|h[1-6]|head|header|hr|html|li|main|nav|ol|option|p|pre|section|table|tbody|td|tfoot|th|thead|title|tr|ul)(?:[\t\n\r /][^<>]*)?>|\n"
TAG = r"<[^<>]*>"
BLANK = r"[\t\n\x0B\f\r ]+"


def page_lines(html: str = "html"):
    """Column: the lines of a page, in order, without those that are blank."""
    pieces = F.split(F.regexp_replace(F.coalesce(F.col(html), F.lit("")), HIDDEN, " "), BLOCK, -1)
    bare = lambda x: F.trim(F.regexp_replace(F.regexp_replace(x, TAG, ""), BLANK, " "))
    return F.filter(F.transform(pieces, bare), lambda x: x != "")


def boilerplate(pages: DataFrame, ratio: float, min_pages: int) -> DataFrame:
    """(host, _drop): per host the hashes of its boilerplate lines, from (host, lines).

    A host has fewer than (lines on its average page) / ratio of them, so the array stays
    small however many pages the host has. Counts combine before the exchange.
    """
    total = pages.groupBy("host").agg(F.count(F.lit(1)).alias("_pages"))
    line = F.explode(F.array_distinct(F.transform("lines", lambda x: F.xxhash64(x))))
    seen = pages.select("host", line.alias("_line")).groupBy("host", "_line").agg(F.count(F.lit(1)).alias("_n"))
    often = seen.where(F.col("_n") >= min_pages).join(total, "host")
    often = often.where(F.col("_n") > F.col("_pages") * F.lit(float(ratio)))
    # Written, its size is known: Catalyst broadcasts it below its limit, and pages stay put.
    return settle(often.groupBy("host").agg(F.collect_set("_line").alias("_drop")), "boilerplate")


def dedup_lines(
    pages: DataFrame,
    ratio: float = BOILERPLATE_RATIO,
    min_pages: int = MIN_PAGES,
) -> DataFrame:
    """(page_id, host, n_lines, n_dropped, text): the page's lines that stay, in order."""
    host = F.lower(F.regexp_extract(F.coalesce(F.col("url"), F.lit("")), "://([^/?#]*)", 1))
    # Parsing is the dear part: it is done once, and its result read twice.
    parsed = settle(pages.select("page_id", host.alias("host"), page_lines().alias("lines")), "lines")
    drop = boilerplate(parsed, ratio, min_pages)
    kept = F.when(F.col("_drop").isNull(), F.col("lines")).otherwise(
        F.filter("lines", lambda x: ~F.array_contains(F.col("_drop"), F.xxhash64(x)))
    )
    rows = parsed.join(drop, "host", "left").withColumn("_kept", kept)
    return rows.select(
        "page_id",
        "host",
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size("_kept")).cast("long").alias("n_dropped"),
        F.concat_ws("\n", "_kept").alias("text"),
    )
