"""Line deduplication by site-relative frequency (operator 6).

Lines are grouped by host; a line that more than `ratio` of the host's pages contain, and at least
`min_pages` of them, is boilerplate there and is dropped from every page of that host. Lines are first
counted by a 64-bit hash, combined before the shuffle; only hashes over the limit are counted again by
the exact line, so a collision can drop nothing.

Defined cases: null text counts as empty and stays null; blank lines are never dropped; a line that
occurs twice in a page counts once; null hosts form one host; a page whose lines all go keeps its row
with an empty text; rows that repeat are each rewritten and each count as a page; a very long text is split within its own
row; an empty table gives an empty result; further columns stay with their rows, but n_lines and n_dropped are the operator's
own and take the place of columns of these names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import broadcast_if_small, materialise

#: Boilerplate lines of all hosts that are broadcast, beside their hosts; more go by the shuffled way.
BROADCAST_LINES = 5_000


def boilerplate_lines(docs: DataFrame, host_col: str, text_col: str, ratio: float, min_pages: int, copies_once: bool = False) -> DataFrame:
    """(host, line, pages_with, pages) of the lines over the limit."""
    base = docs.select(F.coalesce(F.col(host_col).cast("string"), F.lit("")).alias("host"), F.col(text_col).alias("text"))
    base = base.withColumn("page", F.xxhash64(F.coalesce("text", F.lit("")))) if copies_once else base.withColumn("page", F.lit(1))
    pages = F.count_distinct("page") if copies_once else F.count(F.lit(1))
    totals = broadcast_if_small(materialise(base.groupBy("host").agg(pages.alias("pages")), "host-pages"))
    lines = base.select("host", "page", F.explode(F.array_distinct(F.split(F.coalesce("text", F.lit("")), "\n"))).alias("line")).where(F.trim("line") != "")
    over = (F.col("pages_with") > ratio * F.col("pages")) & (F.col("pages_with") >= min_pages)
    hashed = lines.groupBy("host", F.xxhash64("line").alias("h")).agg(pages.alias("pages_with")).where(F.col("pages_with") >= min_pages)
    likely = materialise(hashed.join(totals, "host").where(over).select("host", "h"), "likely-lines")
    exact = lines.withColumn("h", F.xxhash64("line")).join(broadcast_if_small(likely), ["host", "h"], "left_semi")
    return exact.groupBy("host", "line").agg(pages.alias("pages_with")).join(totals, "host").where(over)


def drop_boilerplate(docs: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = 0.02, min_pages: int = 5, broadcast_lines: int = BROADCAST_LINES, copies_once: bool = False) -> DataFrame:
    """All rows and columns of docs with `text` rewritten, plus n_lines and n_dropped.

    copies_once: pages of a host with the same text (by a 64-bit hash) count as one page."""
    lines = materialise(boilerplate_lines(docs, host_col, text_col, ratio, min_pages, copies_once), "boilerplate")
    columns = [c for c in docs.columns if c not in ("n_lines", "n_dropped")]
    work = docs.select(F.coalesce(F.col(host_col).cast("string"), F.lit("")).alias("_host"), F.struct(*columns).alias("_row"))
    split = F.split(F.col("_row")[text_col], "\n")
    if lines.limit(broadcast_lines + 1).count() <= broadcast_lines:
        sets = lines.groupBy(F.col("host").alias("_host")).agg(F.collect_set("line").alias("_set"))
        work = work.join(F.broadcast(sets), "_host", "left")
    else:
        work = materialise(work.withColumn("_at", F.monotonically_increasing_id()), "line-rows")
        marked = lines.select(F.col("host").alias("_host"), F.col("line").alias("_line"))
        each = work.select("_host", "_at", F.explode(F.array_distinct(split)).alias("_line"))
        found = each.join(marked, ["_host", "_line"], "left_semi").groupBy("_at").agg(F.collect_set("_line").alias("_set"))
        work = work.join(found, "_at", "left")
    # Hashed once per page, so a page is held against its own few boilerplate lines, not against all of the host's.
    work = work.withColumn("_own", F.array_intersect(split, F.col("_set")))
    kept = F.when(F.coalesce(F.size("_own"), F.lit(0)) <= 0, split).otherwise(F.filter(split, lambda x: ~F.array_contains(F.col("_own"), x)))
    work = work.withColumn("_kept", kept)
    n = F.when(F.col("_kept").isNull(), 0).otherwise(F.size(split))
    left = F.when(F.col("_kept").isNull(), 0).otherwise(F.size("_kept"))
    out = [F.array_join("_kept", "\n").alias(c) if c == text_col else F.col("_row")[c].alias(c) for c in columns]
    return work.select(*out, n.cast("long").alias("n_lines"), (n - left).cast("long").alias("n_dropped"))
