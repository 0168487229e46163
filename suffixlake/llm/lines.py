"""Line deduplication by site-relative frequency, JVM-side only.

A page's lines are its text cut at line feeds. For each host the share of its pages that contain a line is counted over
all pages; lines whose share exceeds the ratio (and that occur on at least ``min_pages`` pages) are boilerplate of
that host and leave all its pages. Lines are compared trimmed and by 128 bits of hash.

Counting shuffles (host, hash) pairs after a map-side combine, never text, and the key is the line, so a host with a third
of all pages is no hot key. A host's boilerplate is bounded: with L distinct lines a page on average, at most L / ratio
lines can exceed the ratio. It returns to the pages as one array per host, broadcast only below a checked
number of lines, otherwise by a join that adaptive execution splits.

Blank lines are kept and never counted. A null text stays null; a null host is one host. Repeated rows count as pages
each. Extra columns pass through; helper columns carry reserved names that start with an underscore.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Boilerplate tables up to this many lines (16 bytes each) are broadcast.
BROADCAST_LINES = 200_000


def _line_key(line: Column) -> Column:
    t = F.trim(line)
    return F.struct(F.xxhash64(t).alias("a"), F.xxhash64(F.lit("line"), t).alias("b"))


def boilerplate(pages: DataFrame, host_col: str, text_col: str, ratio: float = 0.1, min_pages: int = 3) -> DataFrame:
    """``_host`` and ``_bad``: the keys of the lines that exceed the ratio on that host."""
    base = pages.select(F.col(host_col).alias("_host"), F.col(text_col).alias("_text"))
    totals = base.groupBy("_host").agg(F.count("*").alias("_total"))
    lines = F.array_distinct(F.transform(F.filter(F.split("_text", "\n"), lambda x: F.trim(x) != ""), _line_key))
    seen = base.select("_host", F.explode(lines).alias("_k")).groupBy("_host", "_k").agg(F.count("*").alias("_n")).where(F.col("_n") >= min_pages)
    common = seen.join(totals, seen["_host"].eqNullSafe(totals["_host"])).where(F.col("_n") > F.col("_total") * ratio)
    return common.groupBy(seen["_host"].alias("_host")).agg(F.collect_list("_k").alias("_bad"))


def drop_boilerplate(pages: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = 0.1, min_pages: int = 3, counts: bool = False) -> DataFrame:
    """The columns of ``pages`` with boilerplate lines taken out of ``text_col``; with ``counts`` also ``n_lines, n_dropped``, in place of columns
    of those names."""
    from .shared import cut_lineage

    bad = cut_lineage(boilerplate(pages, host_col, text_col, ratio, min_pages))
    small = (bad.agg(F.sum(F.size("_bad"))).first()[0] or 0) <= BROADCAST_LINES
    bad = bad.withColumnRenamed("_host", "_h")
    place_of = {c: f"c{i}" for i, c in enumerate(pages.columns)}
    base = pages.toDF(*place_of.values())  # own names, so that no column of the input can clash
    host, text = F.col(place_of[host_col]), F.col(place_of[text_col])
    joined = base.join(F.broadcast(bad) if small else bad, host.eqNullSafe(F.col("_h")), "left")
    kept = F.filter(F.col("_parts"), lambda x: (F.trim(x) == "") | ~F.array_contains(F.col("_bad"), _line_key(x)))
    done = joined.withColumn("_parts", F.split(text, "\n")).withColumn("_kept", F.when(F.col("_bad").isNull(), F.col("_parts")).otherwise(kept))
    out = [F.array_join("_kept", "\n").alias(c) if c == text_col else F.col(k).alias(c) for c, k in place_of.items()]
    if counts:
        out = [x for x, c in zip(out, place_of, strict=True) if c.lower() not in ("n_lines", "n_dropped")]
        n = F.coalesce(F.size("_parts"), F.lit(0))
        out += [F.when(text.isNull(), 0).otherwise(n).alias("n_lines"), F.when(text.isNull(), 0).otherwise(n - F.size("_kept")).alias("n_dropped")]
    return done.select(*out)
