"""What becomes of stored bins when a pane brings new ones: kept, moved, or beside them new candidates."""

from __future__ import annotations

from collections.abc import Sequence

from driftcontrast.functions.expressions import moved_face, shared_length
from driftcontrast.functions.stats import chi2_critical
from driftcontrast.schema import INF, Item, Pattern

Box = tuple[tuple[float, float], ...]


def clip(box: Box, ranges: Sequence[tuple[float, float]]) -> Box:
    """Infinite faces end at the data."""
    return tuple((max(lo, a) if lo == -INF else lo, min(hi, b) if hi == INF else hi) for (lo, hi), (a, b) in zip(box, ranges, strict=True))


def overlap(a: Box, b: Box) -> bool:
    """Whether the boxes meet on every axis, borders included."""
    return all(x[0] <= y[1] and y[0] <= x[1] for x, y in zip(a, b, strict=True))


def ratio(a: Box, b: Box) -> float:
    """The shared volume by the smaller one's."""
    shared = va = vb = 1.0
    for (l1, h1), (l2, h2) in zip(a, b, strict=True):
        shared *= shared_length(l1, h1, l2, h2)
        va *= h1 - l1
        vb *= h2 - l2
    least = min(va, vb)
    return shared / least if least > 0 else float(a == b)


def moved(old: Box, new: Box, days: int) -> Box:
    """Each face goes its own way to the new one, the less the longer the bin was known."""
    return tuple((moved_face(a[0], b[0], days), moved_face(a[1], b[1], days)) for a, b in zip(old, new, strict=True))


def box_of(pattern: Pattern) -> Box:
    return tuple((i.lo, i.hi) for i in pattern.items if i.value is None)


def with_box(pattern: Pattern, box: Box) -> Pattern:
    sides = iter(box)
    return Pattern.of(i if i.value is not None else Item(i.feature, None, *next(sides)) for i in pattern.items)


def values_of(pattern: Pattern) -> tuple:
    return tuple((i.feature, i.value) for i in pattern.items if i.value is not None)


def conforms(counts: Sequence[int], n: int, supports: Sequence[float], population: float, alpha: float) -> bool:
    """Whether a pane's counts on a combination's stored itemsets agree with the stored supports.

    Cells are the itemsets and all that is elsewhere. Each is compared as a two-sample test of its two sizes.
    """
    cells = [(c, s * population) for c, s in zip(counts, supports, strict=True)]
    cells.append((max(0.0, n - sum(counts)), max(0.0, population - sum(s for _, s in cells))))
    stat, used = 0.0, 0
    for c, s in cells:
        both = c + s
        if both <= 0:
            continue
        used += 1
        for seen, size in ((c, n), (s, population)):
            expected = both * size / (n + population)
            stat += (seen - expected) ** 2 / expected if expected else 0.0
    return used < 2 or stat <= chi2_critical(alpha, used - 1)


def match(old: Sequence[Pattern], new: Sequence[Pattern], ranges: dict[str, tuple[float, float]], threshold: float) -> tuple[list[tuple[Pattern, Pattern]], list[Pattern]]:
    """(old, new) pairs that are drift, each old one with the new one it overlaps most; and the new ones that match none.

    Only itemsets with the same category values are compared.
    """
    pairs: list[tuple[float, Pattern, Pattern]] = []
    for a in old:
        for b in new:
            if values_of(a) == values_of(b) and a.combo_id == b.combo_id:
                axes = [ranges[i.feature] for i in a.items if i.value is None]
                x, y = clip(box_of(a), axes), clip(box_of(b), axes)
                if overlap(x, y) and (r := ratio(x, y)) >= threshold:
                    pairs.append((r, a, b))
    taken_old: set[str] = set()
    taken_new: set[str] = set()
    drift = []
    for _, a, b in sorted(pairs, key=lambda p: (-p[0], p[1].id, p[2].id)):
        if a.id not in taken_old and b.id not in taken_new:
            taken_old.add(a.id)
            taken_new.add(b.id)
            drift.append((a, b))
    return drift, [b for b in new if b.id not in taken_new]
