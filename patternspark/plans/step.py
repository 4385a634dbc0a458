"""The pattern step: applying one triple pattern to an intermediate."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import POSITIONS, Graph, TriplePattern, is_var

#: Rows up to which a side whose row count is known is broadcast.
BROADCAST_ROWS = 200_000
#: A closing pair meets in lists unless the longer lists have more than so many times the members of the shorter.
LIST_RATIO = 32
#: Members of one list, about; the ends of a hub lie in several.
LIST_BLOCK = 65_536


def small(df: DataFrame, rows: int | None) -> DataFrame:
    """``df`` marked for broadcast if its known row count allows it."""
    return F.broadcast(df) if rows is not None and rows <= BROADCAST_ROWS else df


def merged(df: DataFrame) -> DataFrame:
    """``df`` marked for a sort-merge join, for tables whose rows are not counted.

    Spark judges a table by its files, however many rows are made from them, and would
    broadcast millions of rows through the driver.
    """
    return df.hint("merge")


def matches(g: Graph, tp: TriplePattern, pos: str = "p", allowed: Mapping[str, tuple[DataFrame, int | None]] | None = None) -> DataFrame:
    """Edges that match ``tp`` alone, one column per variable.

    ``pos`` names the layout to walk.  ``allowed`` maps variables to (ids, rows):
    edges whose value is not among the ids go before anything is joined.
    """
    edges = g.layout(pos)
    for at in POSITIONS:
        if not is_var(tp.at(at)):
            edges = edges.where(F.col(at) == tp.at(at))
    for v in tp.variables:
        places = [at for at in POSITIONS if tp.at(at) == v]
        for other in places[1:]:
            edges = edges.where(F.col(places[0]) == F.col(other))
    rows = edges.select(*[F.col(tp.where(v)).alias(v) for v in tp.variables]) if tp.variables else edges.select(F.lit(1).alias("_one"))
    for v in tp.variables:
        if allowed and v in allowed:
            ids, count = allowed[v]
            rows = rows.join(small(ids.select(F.col("id").alias(v)), count), v, "left_semi")
    return rows.select(*tp.variables) if tp.variables else rows


def pick_side(tp: TriplePattern, sizes: Mapping[str, int]) -> str:
    """The position with the smallest known statistic; the label where none is known."""
    return min(sizes, key=lambda pos: (sizes[pos], POSITIONS.index(pos)), default="p")


def apply(g: Graph, tp: TriplePattern, rows: DataFrame | None = None, pos: str = "p", allowed: Mapping[str, tuple[DataFrame, int | None]] | None = None, count: int | None = None) -> DataFrame:
    """``rows`` (a bag; None at the start) after the pattern: extended, constrained or seeded.

    A pattern without variables keeps all rows or none.  ``count`` is the number of
    ``rows`` if known.
    """
    found = matches(g, tp, pos, allowed)
    if rows is None:
        return found
    shared = [v for v in tp.variables if v in rows.columns]
    if not tp.variables:
        return rows.join(F.broadcast(found.limit(1)), how="left_semi")
    if not shared:
        return rows.crossJoin(found)
    if len(shared) == len(tp.variables):
        return rows.join(found, shared, "left_semi")
    return small(rows, count).join(found, shared).select(*rows.columns, *[v for v in tp.variables if v not in shared])


def size(g: Graph, tp: TriplePattern, rows: DataFrame | None, pos: str = "p", count: int | None = None) -> int:
    """The most rows that ``rows`` can have after the pattern, without making them.

    Exact where the pattern brings new variables and shares one: the matches of each
    value are counted on both sides and the products summed.
    """
    found = matches(g, tp, pos)
    if rows is None:
        return found.count()
    shared = [v for v in tp.variables if v in rows.columns]
    before = rows.count() if count is None else count
    if not shared:
        return before * (found.count() if tp.variables else 1)
    if len(shared) == len(tp.variables):
        return before
    return meeting(rows, found, shared)[0]


def meeting(rows: DataFrame, found: DataFrame, shared: list[str]) -> tuple[int, int]:
    """The rows of a join, counted by value on both sides without making them, and the most matches of a value."""
    times = lambda df, name: df.groupBy(*shared).agg(F.count(F.lit(1)).cast("decimal(38,0)").alias(name))
    met = merged(times(rows, "ours")).join(times(found, "theirs"), shared)
    total, most = met.agg(F.coalesce(F.sum(F.col("ours") * F.col("theirs")), F.lit(0)), F.coalesce(F.max("theirs"), F.lit(0))).first()
    return int(total), int(most)


def closing(tp: TriplePattern, then: TriplePattern, columns) -> tuple[str, str, str] | None:
    """``v``, ``x``, ``y`` if ``tp`` brings ``v`` to column ``x`` and ``then`` ties it to another column ``y``."""
    if len(tp.variables) != 2 or len(then.variables) != 2:
        return None
    fresh = [v for v in tp.variables if v not in columns]
    if len(fresh) != 1 or fresh[0] not in then.variables:
        return None
    x, y = (next(u for u in p.variables if u != fresh[0]) for p in (tp, then))
    return (fresh[0], x, y) if y in columns and x != y else None


def close_pair(rows: DataFrame, sides: list[tuple[DataFrame, str, tuple[int, int]]], v: str, count: int | None = None) -> DataFrame:
    """``rows`` after two patterns that tie a new ``v`` to two of their columns, without the rows between.

    ``sides`` has the matches, the column and the :func:`meeting` of each pattern.  The
    side with fewer rows is joined first.  Its matches stay a list beside each row and
    are cut to the list of the other side, so the product is never shuffled; where the
    other lists are far longer, it is small enough to be joined as rows.
    """
    (first, x, (few, most)), (second, y, (many, most_too)) = sorted(sides, key=lambda side: side[2][0])
    columns = rows.columns
    left = small(rows, count) if count is not None and count <= BROADCAST_ROWS else merged(rows)
    if many > LIST_RATIO * few:
        return merged(left.join(first, x).select(*columns, v)).join(second, [y, v], "left_semi").select(*columns, v)
    part = F.pmod(F.xxhash64(v), F.lit(max(most, most_too) // LIST_BLOCK + 1)).alias("_part")
    listed = lambda found, key, name: found.groupBy(key, part).agg(F.collect_list(v).alias(name))
    met = merged(left.join(listed(first, x, "_few"), x)).join(listed(second, y, "_many"), [y, "_part"])
    return met.select(*columns, F.explode(F.array_intersect("_many", "_few")).alias(v))
