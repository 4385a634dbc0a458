"""Legal orders of a basic graph pattern: the next pattern shares a variable with those before."""

from __future__ import annotations

import math
import random
from collections.abc import Iterator

from ..model import Bgp, variables_of


def is_legal(bgp: Bgp, order: tuple[int, ...]) -> bool:
    seen: set[str] = set()
    for place, i in enumerate(order):
        if place and not seen & set(bgp[i].variables):
            return False
        seen |= set(bgp[i].variables)
    return True


def enumerate_orders(bgp: Bgp) -> Iterator[tuple[int, ...]]:
    """All legal orders, in lexicographic order of pattern indices."""

    def grow(order: tuple[int, ...], seen: frozenset[str]) -> Iterator[tuple[int, ...]]:
        if len(order) == len(bgp):
            yield order
        for i in range(len(bgp)):
            if i not in order and (not order or seen & set(bgp[i].variables)):
                yield from grow((*order, i), seen | set(bgp[i].variables))

    yield from grow((), frozenset())


def sample(bgp: Bgp, m: int, seed: int = 0) -> list[tuple[int, ...]]:
    """``m`` distinct legal orders drawn uniformly, or all of them if there are no more."""
    if math.factorial(len(bgp)) <= 50_000:
        every = list(enumerate_orders(bgp))
        return every if len(every) <= m else sorted(random.Random(seed).sample(every, m))
    rng, found = random.Random(seed), set()
    for _ in range(200 * m):
        order = tuple(rng.sample(range(len(bgp)), len(bgp)))
        if is_legal(bgp, order):
            found.add(order)
        if len(found) == m:
            break
    return sorted(found)


def components(bgp: Bgp) -> list[list[int]]:
    """Indices of the patterns of each connected part."""
    left, parts = list(range(len(bgp))), []
    while left:
        part = [left.pop(0)]
        seen = set(bgp[part[0]].variables)
        while more := [i for i in left if seen & set(bgp[i].variables)]:
            part += more
            seen |= set(variables_of([bgp[i] for i in more]))
            left = [i for i in left if i not in more]
        parts.append(sorted(part))
    return parts
