"""Site-relative line removal.

Pages are grouped by host. A line's share is the number of the host's pages that contain it,
divided by all pages of the host; lines above ``ratio`` that stand on at least
``min_pages`` pages of it are boilerplate and go. Lines are counted as hashes of 96 bits under
(host, line), counts being summed before they are shuffled, so that a host with a third of all
rows and a line on all its pages are no single group. Hosts are few next to lines; the list
of boilerplate lines holds at most (lines a page / ratio) for each host and is broadcast only
behind a check of its size.

Lines are cut at U+000A; spaces, tabs and U+000D around a line don't count. Empty lines are
neither counted nor dropped. Cases: null texts have no lines and stay null; a null host is a host of
its own; rows with equal doc_id or equal rows are pages each; empty tables give no rows; all other
columns stay as they are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from kshell.llm import common

RATIO = 0.1
#: The ratio decides; on fewer than three pages, a line is no repeat of a host: two copies of one page would lose all theirs.
MIN_PAGES = 3
#: Tasks that meet the pages of one host where boilerplate is too large to be broadcast.
SALTS = 64


def _trimmed(line: Column) -> Column:
    return F.btrim(line, F.lit(" \t\r"))


def boilerplate_lines(pages: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """(host, key, pages, share): hashes of the lines above the ratio on their host."""
    base = pages.select(F.col(host).cast("string").alias("host"), F.col(text).cast("string").alias("text"))
    totals = base.groupBy("host").agg(F.count(F.lit(1)).alias("total"))
    lines = F.array_distinct(F.transform(F.split("text", "\n", -1), _trimmed))
    each = base.select("host", F.explode(lines).alias("line")).where("line <> ''")
    key = F.struct(F.xxhash64("line").alias("a"), F.hash("line").alias("b"))
    counted = each.select("host", key.alias("key")).groupBy("host", "key").agg(F.count(F.lit(1)).alias("pages")).where(F.col("pages") >= min_pages)
    joined = counted.join(totals, counted.host.eqNullSafe(totals.host)).select(counted.host, "key", "pages", (F.col("pages") / F.col("total")).alias("share"))
    return joined.where(F.col("share") > ratio)


def cut_lines(pages: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES) -> DataFrame:
    """(own, text, lines, dropped): the columns of ``pages`` as a struct, the text without its host's boilerplate lines, how many
    lines it had and how many went.

    A host has at most (mean lines of a page) / ``ratio`` boilerplate lines, so they are one short array a host. It is
    broadcast if all arrays are small together; else pages meet it by host, each host's pages in ``SALTS`` tasks."""
    found = common.stored(boilerplate_lines(pages, host, text, ratio, min_pages), "boilerplate-lines")
    known = common.stored(found.groupBy("host").agg(F.collect_set("key").alias("keys")).withColumnRenamed("host", "known"), "boilerplate-of-hosts")
    rows = common.apart(pages, host=F.col(f"`{host}`").cast("string"), text=F.col(f"`{text}`").cast("string"))
    light = common.small(known, 24 * F.size("keys"))
    same = F.col("host").eqNullSafe(F.col("known"))
    if light is known:
        rows = rows.withColumn("salt", F.pmod(F.xxhash64("text"), F.lit(SALTS)).cast("int"))
        known = known.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        rows = rows.join(known, same & (F.col("salt") == F.col("part")), "left")
    else:
        rows = rows.join(light, same, "left")
    lines = F.split("text", "\n", -1)
    key = lambda line: F.struct(F.xxhash64(_trimmed(line)).alias("a"), F.hash(_trimmed(line)).alias("b"))
    keep = F.filter(lines, lambda line: F.col("keys").isNull() | (_trimmed(line) == "") | ~F.array_contains("keys", key(line)))
    rows = rows.select("own", "text", keep.alias("kept"), F.size(lines).cast("long").alias("n"))
    gone = F.col("n") - F.size("kept")
    return rows.select("own", F.when(gone > 0, F.array_join("kept", "\n")).otherwise(F.col("text")).alias("text"), F.greatest("n", F.lit(0)).alias("lines"), F.when(F.col("text").isNull(), 0).otherwise(gone).cast("long").alias("dropped"))


def drop_boilerplate(pages: DataFrame, host: str = "source", text: str = "text", ratio: float = RATIO, min_pages: int = MIN_PAGES, chars: str | None = None) -> DataFrame:
    """``pages``, all its columns as they are, with boilerplate lines cut from ``text``; where some went, the column ``chars``, if
    named, is set to the code points that are left."""
    rows = cut_lines(pages, host, text, ratio, min_pages)
    changed = {text: F.col("text")}
    if chars:
        changed[chars] = F.when(F.col("dropped") > 0, F.length("text").cast(pages.schema[chars].dataType)).otherwise(F.col("own").getField(chars))
    return common.together(rows, pages, **changed)
