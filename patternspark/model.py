"""Graphs, triple patterns and their motifs.

A graph is a *set* of triples of 64-bit ids.  Predicates, vertices and literals
share one id space, so a variable may stand in any position of a pattern.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .storage import durable

#: Ids of table rows are tag * 2^48 + key; literals come from a dictionary.
TAGS = {
    "region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "user": 7, "event": 8,
    "document": 9, "page": 10, "conversation": 11, "host": 12, "vector": 13, "item": 14, "class": 20, "predicate": 21, "literal": 32,
}
SPAN = 1 << 48
POSITIONS = "spo"


def term(kind: str, key: int) -> int:
    return TAGS[kind] * SPAN + key


def is_var(x: int | str) -> bool:
    return isinstance(x, str)


@dataclass(frozen=True)
class TriplePattern:
    """Three elements, each an id or the name of a variable without its mark."""

    s: int | str
    p: int | str
    o: int | str

    def at(self, pos: str) -> int | str:
        return getattr(self, pos)

    @property
    def variables(self) -> tuple[str, ...]:
        """Distinct variables in the order s, p, o."""
        return tuple(dict.fromkeys(x for x in (self.s, self.p, self.o) if is_var(x)))

    def where(self, variable: str) -> str:
        """The first position of ``variable``."""
        return next(pos for pos in POSITIONS if self.at(pos) == variable)


Bgp = list[TriplePattern]


def variables_of(bgp: Bgp) -> tuple[str, ...]:
    return tuple(dict.fromkeys(v for tp in bgp for v in tp.variables))


def motif(tp: TriplePattern, seen) -> str:
    """One letter per position: C constant, V variable not seen yet, M variable seen."""
    return "".join("C" if not is_var(x) else "M" if x in seen else "V" for x in (tp.s, tp.p, tp.o))


MOTIFS = [a + b + c for a in "CVM" for b in "CVM" for c in "CVM" if a + b + c != "CCC"]


@dataclass
class Graph:
    """Triples with up to three layouts, vertex degrees and label counts.

    ``by_s``, ``by_p`` and ``by_o`` hold the same triples, clustered on one
    position each; a walk from a position reads the layout of that position.
    """

    edges: DataFrame
    by_s: DataFrame | None = None
    by_p: DataFrame | None = None
    by_o: DataFrame | None = None
    terms: DataFrame | None = None
    names: dict[str, int] = field(default_factory=dict)

    def layout(self, pos: str) -> DataFrame:
        found = {"s": self.by_s, "p": self.by_p, "o": self.by_o}[pos]
        return self.edges if found is None else found

    # Statistics are written once and scanned with pushed-down filters afterwards.
    @cached_property
    def degrees(self) -> DataFrame:
        from .plans import stats

        return durable(stats.degrees(self.edges).sortWithinPartitions("v"), "degrees")

    @cached_property
    def labels(self) -> DataFrame:
        from .plans import stats

        return durable(stats.pred_counts(self.edges), "labels")

    @cached_property
    def typed_degrees(self) -> DataFrame:
        from .plans import stats

        return durable(stats.typed_degrees(self.edges), "typed-degrees")

    @cached_property
    def size(self) -> int:
        return int(self.labels.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0])

    @property
    def spark(self):
        return self.edges.sparkSession
