"""The experiment workloads on the given tables."""

from __future__ import annotations

import random

from pyspark.sql import SparkSession

from .model import Bgp, Graph, TriplePattern, term
from .sources import graphs
from .sources.graphs import NAMES


def star_graph(spark: SparkSession, sf_dir: str) -> Graph:
    return graphs.kept(graphs.build_star, spark, sf_dir)


def events_graph(spark: SparkSession, sf_dir: str, label: str = "type") -> Graph:
    return graphs.kept(graphs.build_events, spark, sf_dir, label)


def _bgp(*rows: str) -> Bgp:
    """Patterns from 's p o' with ?variables, class and predicate names, or kind/key."""

    def element(x: str) -> int | str:
        if x.startswith("?"):
            return x[1:]
        kind, _, key = x.partition("/")
        return term(kind, int(key)) if key else NAMES[x]

    return [TriplePattern(*map(element, r.split())) for r in rows]


STAR: dict[str, Bgp] = {
    "w01": _bgp("?o a Order", "?o contains part/17"),
    "w02": _bgp("?c a Customer", "?s a Supplier", "?n a Nation", "?c inNation ?n", "?s inNation ?n", "?c boughtFrom ?s"),
    "w03": _bgp("?o a Order", "?o placedBy customer/7"),
    "w04": _bgp("?c a Customer", "?c inNation nation/3", "?c name ?n", "?c segment ?g", "?c acctbal ?b"),
    "w05": _bgp("?x a Party", "?x inNation nation/3"),
    "w06": _bgp("?x a Party"),
    "w07": _bgp("?c a Customer", "?p a Part", "?c bought ?p", "supplier/3 supplies ?p"),
    "w08": _bgp("?c a Customer", "?n a Nation", "?c inNation ?n", "?n inRegion region/1", "?c acctbal ?b"),
    "w09": _bgp("?c a Party", "?s a Supplier", "?p a Part", "?c boughtFrom ?s", "?s supplies ?p", "?c bought ?p"),
    "w10": _bgp("?x a Party", "?x bought part/11"),
    "w11": _bgp("?o placedBy ?c", "?c inNation ?n"),
}
PATH_A = ["click", "view", "purchase", "error"]
PATH_B = [3, 17, 29, 42, 58, 69, 81]


def path(labels: list[int]) -> Bgp:
    """A path query over predicate ids: v0 -> v1 -> ... ."""
    return [TriplePattern(f"v{i}", p, f"v{i + 1}") for i, p in enumerate(labels)]


def event_path(labels: list[str | int]) -> Bgp:
    return path([graphs.event_label(x) for x in labels])


def click_and_view() -> Bgp:
    return [TriplePattern("u", graphs.event_label("click"), "w"), TriplePattern("u", graphs.event_label("view"), "w")]


def random_label_sequences(n_labels: int, k: int, count: int, seed: int = 42) -> list[list[int]]:
    rng = random.Random(seed)
    return [[rng.randrange(n_labels) for _ in range(k)] for _ in range(count)]
