"""Line deduplication by site-relative frequency, with DataFrame functions only.

The lines of a page are its visible text cut at block elements. For each host, the number of pages that contain a line, the page
at hand apart, is divided by the number of the host's pages; lines above RATIO are boilerplate and go. One rule holds for hosts of
every size: a page is no evidence against its own lines, so a host's only page keeps all of them, and for large hosts the rule is
the plain share of pages. A host can't have more such lines than its pages have on average divided by RATIO, so the list of a host
is short, however many pages it has, and pages meet it by host in one plain join that adaptive execution can split.

Defined results: a null or empty html has no lines; a page without url belongs to the host ""; a line counts once for each page;
rows that repeat a page_id are pages of their own; an empty table gives no rows; only page_id, url and html are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tupleforge.llm.common import keep_table
from tupleforge.llm.html_extract import host_of

#: Share of a host's pages, those that hold a line beside the page at hand, above which the line is boilerplate.
RATIO = 0.3
#: What is not visible, what ends a line, and any other markup.
UNSEEN = r"(?is)<(script|style|noscript)[^>]*>.*?</(script|style|noscript)>|<!--.*?-->"
BREAKS = r"(?i)</?(p|div|li|ul|ol|h[1-6]|article|section|nav|footer|header|aside|table|tr|td|th|br|hr|title|body|head|html|main|form|blockquote|pre)(\s[^>]*)?/?>"
MARKUP = r"<[^>]*>"


def visible_lines(html: Column) -> Column:
    text = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.coalesce(html, F.lit("")), UNSEEN, " "), BREAKS, "\n"), MARKUP, "")
    lines = F.transform(F.split(text, "\n"), lambda x: F.trim(F.regexp_replace(x, r"[ \t\r\f\x0B]+", " ")))
    return F.filter(lines, lambda x: x != "")


def _key(line: Column) -> Column:
    return F.struct(F.xxhash64(line, F.lit(1)).alias("a"), F.xxhash64(line, F.lit(2)).alias("b"))


def boilerplate(lines: DataFrame, ratio: float = RATIO) -> DataFrame:
    """(host, frequent): keys of the lines that stand on more than `ratio` of a host's pages, one page not counted."""
    totals = lines.groupBy("host").agg(F.count(F.lit(1)).alias("pages"))
    each = lines.select("host", F.explode(F.array_distinct("lines")).alias("line")).select("host", _key(F.col("line")).alias("key"))
    # A line's first page never counts, so lines of one page are no candidates.
    counts = each.groupBy("host", F.col("key.a").alias("a"), F.col("key.b").alias("b")).agg((F.count(F.lit(1)) - 1).alias("others")).filter("others > 0")
    # Written tables on both sides: a host with a third of all lines is split by adaptive execution.
    frequent = keep_table(counts).join(keep_table(totals), "host").filter(F.col("others") > F.lit(ratio) * F.col("pages"))
    return frequent.groupBy("host").agg(F.collect_list(F.struct("a", "b")).alias("frequent"))


def drop_boilerplate(pages: DataFrame, ratio: float = RATIO) -> DataFrame:
    """Per page: page_id, host, its lines, and those that are kept."""
    lines = keep_table(pages.select("page_id", host_of(F.col("url")).alias("host"), visible_lines(F.col("html")).alias("lines")))
    joined = lines.join(keep_table(boilerplate(lines, ratio)), "host", "left")
    kept = F.when(F.col("frequent").isNull(), F.col("lines")).otherwise(F.filter("lines", lambda x: ~F.array_contains(F.col("frequent"), _key(x))))
    return joined.select("page_id", "host", "lines", kept.alias("kept"))
