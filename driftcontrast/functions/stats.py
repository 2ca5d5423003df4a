"""Chi-squared tests, their critical values, and levels adjusted for many tests."""

from __future__ import annotations

import math
from collections.abc import Sequence
from functools import lru_cache
from statistics import NormalDist

from pyspark.sql import Column
from pyspark.sql import functions as F


def gamma_tail(a: float, x: float) -> float:
    """The upper regularised incomplete gamma function: by a series below a + 1, by a continued fraction above."""
    if x <= 0:
        return 1.0
    front = math.exp(a * math.log(x) - x - math.lgamma(a))
    if x < a + 1:
        term = total = 1 / a
        n = a
        while term > total * 1e-16:
            n += 1
            term *= x / n
            total += term
        return max(0.0, 1.0 - total * front)
    tiny = 1e-300
    b = x + 1 - a
    c, d = 1 / tiny, 1 / b
    h = d
    for k in range(1, 10_000):
        ak = -k * (k - a)
        b += 2
        d = 1 / (ak * d + b or tiny)
        c = b + ak / c or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return front * h


def chi2_pvalue(stat: float, dof: int) -> float:
    """The probability of a statistic as large or larger. No degree of freedom: nothing can differ."""
    return 1.0 if dof < 1 else gamma_tail(dof / 2, stat / 2)


@lru_cache
def chi2_critical(alpha: float, dof: int = 1) -> float:
    """The statistic whose p-value is alpha."""
    if dof < 1:
        return math.inf
    if dof == 1:
        return NormalDist().inv_cdf(1 - alpha / 2) ** 2
    low, high = 0.0, 10.0 * dof + 100
    while chi2_pvalue(high, dof) > alpha:
        high *= 2
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi2_pvalue(mid, dof) > alpha else (low, mid)
    return (low + high) / 2


def level_alpha(alpha: float, level: int, n_candidates: int, before: float | None = None) -> float:
    """The level of a test among n_candidates itemsets of a length; never more than that of shorter ones."""
    own = alpha / (2**level * max(1, n_candidates))
    return own if before is None else min(own, before)


def chi2_table(table: Sequence[Sequence[float]]) -> tuple[float, int, float]:
    """Of a contingency table: statistic, degrees of freedom, least expected count. Empty rows and columns do not count."""
    rows = [r for r in table if sum(r) > 0]
    columns = [c for c in zip(*rows, strict=True) if sum(c) > 0] if rows else []
    if len(rows) < 2 or len(columns) < 2:
        return 0.0, 0, 0.0
    total = sum(map(sum, columns))
    sums = [sum(r) for r in zip(*columns, strict=True)]
    stat, least = 0.0, math.inf
    for c in columns:
        for seen, r in zip(c, sums, strict=True):
            expected = r * sum(c) / total
            least = min(least, expected)
            stat += (seen - expected) ** 2 / expected
    return stat, (len(rows) - 1) * (len(columns) - 1), least


def chi2_2x2(a: Column, n1: Column, b: Column, n2: Column) -> Column:
    """The statistic of an itemset that a of n1 and b of n2 rows have. 0 where nothing can differ."""
    a, n1, b, n2 = (c.cast("double") for c in (a, n1, b, n2))
    both, total = a + b, n1 + n2
    bottom = n1 * n2 * both * (total - both)
    return F.when(bottom > 0, total * F.pow(a * (n2 - b) - b * (n1 - a), F.lit(2)) / bottom).otherwise(F.lit(0.0))


def chi2_many(counts: Sequence[Column], sizes: Sequence[Column]) -> Column:
    """The statistic of an itemset over many groups: present or absent by group. Degrees of freedom: groups less 1."""
    counts, sizes = [c.cast("double") for c in counts], [c.cast("double") for c in sizes]
    have, total = sum(counts[1:], counts[0]), sum(sizes[1:], sizes[0])
    share = F.try_divide(have, total)
    terms = [F.try_divide(F.pow(c - n * share, F.lit(2)), n * share * (1 - share)) for c, n in zip(counts, sizes, strict=True)]
    return F.coalesce(sum((F.coalesce(t, F.lit(0.0)) for t in terms[1:]), F.coalesce(terms[0], F.lit(0.0))), F.lit(0.0))


def chi2_upper_bound(counts: Sequence[Column], sizes: Sequence[Column]) -> Column:
    """The largest statistic that any superset can reach: some groups keep their count, the others lose all (at most 8 groups)."""
    if len(counts) > 8:
        raise ValueError("at most 8 groups")
    corners = []
    for mask in range(1, 1 << len(counts)):
        kept = [c if mask >> k & 1 else F.lit(0.0) for k, c in enumerate(counts)]
        corners.append(chi2_many(kept, sizes))
    return F.greatest(*corners) if len(corners) > 1 else corners[0]


def is_large(s1: Column, s2: Column, delta: float) -> Column:
    return F.abs(s1 - s2) > F.lit(delta)


def wilcoxon_signed_rank(differences: Sequence[float]) -> dict[str, float]:
    """W, z and p of paired differences: zeros are left out, ties share their mean rank, normal approximation."""
    d = sorted((x for x in differences if x), key=abs)
    n = len(d)
    if not n:
        return {"n": 0, "w": 0.0, "z": 0.0, "p": 1.0}
    ranks, k, ties = [0.0] * n, 0, 0.0
    while k < n:
        end = k
        while end < n and abs(d[end]) == abs(d[k]):
            end += 1
        ranks[k:end] = [(k + 1 + end) / 2] * (end - k)
        ties += (end - k) ** 3 - (end - k)
        k = end
    plus = sum(r for r, x in zip(ranks, d, strict=True) if x > 0)
    w = min(plus, n * (n + 1) / 2 - plus)
    var = n * (n + 1) * (2 * n + 1) / 24 - ties / 48
    z = (w - n * (n + 1) / 4) / math.sqrt(var) if var else 0.0
    return {"n": n, "w": w, "z": z, "p": math.erfc(abs(z) / math.sqrt(2))}
