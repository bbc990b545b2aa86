"""Line dedup by site-relative frequency, in DataFrame functions.

The share of a line is the number of its host's pages that have it, over all pages of the host. Of the lines on `least`
pages or more, the host's boilerplate, which goes from all its pages, are those whose share is above `ratio`, and those
whose share stands out from the host's common lines: these are on one page of a hundred or more, and ordinary ones get rarer
by a constant factor with each step of the share, at the rate of the host's other common lines. A line stands out if fewer
than `CHANCE` lines of its share or above are to be expected of them. Shares don't depend on how many pages a host has.
A host has at most (mean lines a page) / COMMON common lines, so its list is short however many pages it has, and pages
are joined with the list of their host: few lists are broadcast, else a host of many pages is split.

Lines are compared trimmed; blank lines are no lines and stay. A null text has no lines and stays null, but its row counts
as a page. Null hosts are one host. A host's equal texts are one page, so that copies alone never make lines of their own
boilerplate; a line that goes, goes from all of them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphagg.llm.base import hot_join, materialise

RATIO, LEAST = 0.2, 10
#: The share from which on lines are common, and how many ordinary lines of a share are to be expected where one stands out.
COMMON, CHANCE = 0.01, 0.05
#: Lines (and eight times hosts) that are broadcast at most.
FEW_LINES = 1_000_000


def host_of(url: Column) -> Column:
    """The lower-case host of a URL, without user and port."""
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1))


def _hash(line: Column) -> Column:
    return F.xxhash64(F.trim(line))


def boilerplate(docs: DataFrame, host: Column, text_col: str = "text", ratio: float = RATIO, least: int = LEAST) -> DataFrame:
    """(host, line, pages, total): hashes of the lines to drop."""
    rows = docs.select(host.alias("host"), F.col(text_col).alias("text"))
    own = F.array_distinct(F.transform(F.filter(F.split("text", "\n"), lambda x: F.trim(x) != ""), _hash))
    page = F.xxhash64("text").alias("page")
    pages = rows.select("host", page, F.explode(own).alias("line")).distinct().groupBy("host", "line").agg(F.count(F.lit(1)).alias("pages"))
    totals = rows.select(F.col("host").alias("h"), page).distinct().groupBy("h").agg(F.count(F.lit(1)).alias("total"))
    common = pages.join(totals, F.col("host").eqNullSafe(F.col("h"))).filter(F.col("pages") >= COMMON * F.col("total"))
    several = F.collect_list(F.when(F.col("pages") >= least, F.struct("line", "pages")))
    by_host = common.groupBy("host", "total").agg(F.count(F.lit(1)).alias("n"), F.sum("pages").alias("sum"), several.alias("several"))
    each = by_host.select("host", "total", "n", "sum", F.inline("several"))
    # the mean excess of the other common lines, in pages; of one page at least
    excess = F.greatest((F.col("sum") - F.col("pages")) / F.greatest(F.col("n") - 1, F.lit(1)) - COMMON * F.col("total"), F.lit(1.0))
    expected = (F.col("n") - 1) * F.exp((COMMON * F.col("total") - F.col("pages")) / excess)
    stands_out = (F.col("n") > 1) & (expected < CHANCE)
    return each.filter((F.col("pages") > ratio * F.col("total")) | stands_out).select("host", "line", "pages", "total")


def without_boilerplate(docs: DataFrame, host: Column | None = None, text_col: str = "text", ratio: float = RATIO, least: int = LEAST, counts: bool = False) -> DataFrame:
    """docs with those lines taken from the texts; if counts, n_lines and n_dropped (long) after the columns of docs."""
    host = F.col("source") if host is None else host
    lists = materialise(boilerplate(docs, host, text_col, ratio, least).groupBy("host").agg(F.collect_list("line").alias("drop")))
    hidden = docs.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(docs.columns)), host.alias("host"))
    text = F.col(f"c{docs.columns.index(text_col)}")
    if lists.agg(F.coalesce(F.sum(F.size("drop") + 8), F.lit(0))).first()[0] <= FEW_LINES:
        both = hidden.join(F.broadcast(lists.withColumnRenamed("host", "h")), F.col("host").eqNullSafe(F.col("h")), "left")
    else:
        rows = hidden.groupBy("host").agg(F.count(F.lit(1)).alias("n"))
        known = rows.join(lists.withColumnRenamed("host", "h"), F.col("host").eqNullSafe(F.col("h")), "left").select("host", "n", "drop")
        both = hot_join(hidden, materialise(known), ["host"], "n", [f"c{docs.columns.index(text_col)}"], "left")
    both = both.withColumn("lines", F.split(text, "\n"))
    kept = F.when(F.col("drop").isNull(), F.col("lines")).otherwise(F.filter("lines", lambda x: (F.trim(x) == "") | ~F.array_contains("drop", _hash(x))))
    both = both.withColumn("kept", kept)
    cols = [(F.array_join("kept", "\n") if c == text_col else F.col(f"c{i}")).alias(c) for i, c in enumerate(docs.columns)]
    if counts:
        cols += [F.coalesce(F.size("lines"), F.lit(0)).cast("long").alias("n_lines"), F.coalesce(F.size("lines") - F.size("kept"), F.lit(0)).cast("long").alias("n_dropped")]
    return both.select(*cols)
