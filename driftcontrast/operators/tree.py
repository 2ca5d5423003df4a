"""The search space: elements (values of categorical features, whole continuous features) and their sets.

Support only falls as sets grow, so every order of the walk finds the same sets. The engine walks by levels, one job for
each; the ordered walk is here for what it prunes and how much it holds.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from itertools import combinations
from typing import NamedTuple


class Element(NamedTuple):
    """A value of a categorical feature, or (value None) a continuous feature."""

    feature: str
    value: str | None = None


class Node(NamedTuple):
    number: int
    elements: tuple[Element, ...]


def compatible(elements: Sequence[Element]) -> bool:
    """Two values of one feature never meet."""
    return len({e.feature for e in elements}) == len(elements)


def reverse_depth_first(elements: Sequence[Element]) -> Iterator[tuple[Element, ...]]:
    """Each element alone, then joined to every earlier set in turn: all subsets of a set come before it."""
    seen: list[tuple[Element, ...]] = []
    for e in elements:
        new = [(e,)] + [(*s, e) for s in seen if compatible((*s, e))]
        yield from new
        seen += new


def breadth_first(elements: Sequence[Element]) -> Iterator[tuple[Element, ...]]:
    for size in range(1, len(elements) + 1):
        yield from (c for c in combinations(elements, size) if compatible(c))


def depth_first(elements: Sequence[Element]) -> Iterator[tuple[Element, ...]]:
    def below(prefix: tuple[Element, ...], rest: Sequence[Element]) -> Iterator[tuple[Element, ...]]:
        for k, e in enumerate(rest):
            if compatible((*prefix, e)):
                yield (*prefix, e)
                yield from below((*prefix, e), rest[k + 1 :])

    yield from below((), elements)


ORDERS = {"reverse_depth_first": reverse_depth_first, "breadth_first": breadth_first, "depth_first": depth_first}


def traverse(elements: Sequence[Element], order: str = "reverse_depth_first", keep: Callable[[tuple[Element, ...]], bool] | None = None) -> list[Node]:
    """Numbered nodes (the root is 1). A node that keep refuses stays, but no set above it is visited."""
    refused: list[frozenset[Element]] = []
    out = []
    for number, s in enumerate(ORDERS[order](elements), 2):
        if any(r <= set(s) for r in refused):
            continue
        out.append(Node(number, s))
        if keep and not keep(s):
            refused.append(frozenset(s))
    return out


def supersets(nodes: Sequence[Node], number: int) -> list[int]:
    """The numbers of the nodes that go when one is pruned."""
    base = set(next(n for n in nodes if n.number == number).elements)
    return [n.number for n in nodes if n.number != number and base < set(n.elements)]


def grow(frequent: Sequence[tuple[Element, ...]]) -> list[tuple[Element, ...]]:
    """Sets one longer whose subsets are all frequent, from frequent ones of one length (sorted by feature and value)."""
    have = set(frequent)
    out = []
    by: dict[tuple, list[tuple[Element, ...]]] = {}
    for s in sorted(have, key=str):
        by.setdefault(s[:-1], []).append(s)
    for group in by.values():
        for a, b in combinations(group, 2):
            new = tuple(sorted((*a, b[-1]), key=lambda e: (e.feature, e.value or "")))
            if compatible(new) and all(tuple(x for x in new if x != e) in have for e in new):
                out.append(new)
    return out
