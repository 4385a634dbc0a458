"""Plain-Python answers on small graphs."""

from __future__ import annotations

from itertools import product

from patternspark.model import Graph, TriplePattern, is_var


def answers(triples: set[tuple[int, int, int]], bgp: list[TriplePattern]) -> list[dict[str, int]]:
    found = [{}]
    for tp in bgp:
        grown = []
        for row, t in product(found, triples):
            new = dict(row)
            if all(new.setdefault(x, value) == value if is_var(x) else x == value for x, value in zip((tp.s, tp.p, tp.o), t, strict=True)):
                grown.append(new)
        found = grown
    return found


def bag(rows: list[dict], variables) -> list[tuple]:
    return sorted(tuple(r[v] for v in variables) for r in rows)


def graph(spark, triples) -> Graph:
    return Graph(spark.createDataFrame(sorted(set(triples)) or [], "s long, p long, o long"))


def got(df, variables) -> list[tuple]:
    return sorted(tuple(r[v] for v in variables) for r in df.collect())
