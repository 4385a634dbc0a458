"""Lines that a site repeats: which lines of a host stand in too many of its pages.

Shared by line dedup and the quality rules.  Only DataFrame functions are used.
A line, however long, is known by the 64-bit hash of its normalised form within its
host.  A line is frequent if the share of the host's pages that have it is above the
ratio by more than chance explains: with n of N pages and ratio r, n > rN and
(n - rN)^2 > Z2 r (1 - r) N, the score test of a proportion at 99 %, and n > 1.  On a
large host that is the ratio alone; on a host of fifty pages a line needs seven at a
ratio of 5 %, on one of five two.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import durable

#: Blank characters other than the line feed that separates lines.
EDGE = " \t\x0b\x0c\r"
#: Square of the 99 % quantile of the normal distribution.
Z2 = 5.41


def lines_of(text: Column) -> Column:
    return F.split(text, "\n")


def normal(line: Column) -> Column:
    return F.lower(F.btrim(line, F.lit(EDGE)))


def is_filled(line: Column) -> Column:
    """Lines that may be templates: not blank."""
    return F.btrim(line, F.lit(EDGE)) != ""


def line_key(line: Column) -> Column:
    return F.xxhash64(normal(line))


def text_key(text: Column) -> Column:
    """128-bit identity of a text."""
    return F.unhex(F.md5(text.cast("binary")))


def pages_of(docs: DataFrame, host: Column, text: Column, name: str) -> DataFrame:
    """``host``, ``text_id`` and the distinct ``line_keys`` of every row, written once."""
    keys = F.array_distinct(F.transform(F.filter(lines_of(text), is_filled), line_key))
    return durable(docs.select(host.alias("host"), text_key(text).alias("text_id"), keys.alias("line_keys")), name)


def frequent_lines(pages: DataFrame, ratio: float, distinct_texts: bool) -> DataFrame:
    """Per ``host`` an array ``frequent`` of line keys, from ``host``, ``text_id``, ``line_keys``.

    ``distinct_texts`` counts equal texts of a host once, so that copies of a page do
    not turn its body into a template; else every row is a page.  Counts are
    pre-aggregated before each shuffle.  A host's array has at most (mean lines per
    page) / ratio entries.
    """
    met = F.count_distinct("text_id") if distinct_texts else F.count(F.lit(1))
    totals = pages.groupBy("host").agg(met.cast("double").alias("total"))
    seen = pages.select("host", "text_id", F.explode("line_keys").alias("key"))
    counts = seen.groupBy("host", "key").agg(met.alias("n")).where("n > 1")
    excess, share = F.col("n") - F.col("total") * F.lit(ratio), F.lit(ratio)
    over = counts.join(totals, "host").where((excess > 0) & (excess * excess > F.lit(Z2) * share * (1 - share) * F.col("total")))
    return durable(over.groupBy("host").agg(F.array_sort(F.collect_list("key")).alias("frequent")), "frequent-lines")


def frequent_sql(n: str, total: str, ratio: float) -> str:
    """The condition of :func:`frequent_lines` in SQL."""
    r = f"CAST({ratio} AS DOUBLE)"
    excess = f"({n} - {total} * {r})"
    return f"{n} > 1 AND {excess} > 0 AND {excess} * {excess} > CAST({Z2} AS DOUBLE) * {r} * (1 - {r}) * {total}"
