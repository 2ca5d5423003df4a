"""The engine's formulas as columns: supports, updates, scores, box algebra, printing."""

from __future__ import annotations

import math
from collections.abc import Sequence

import xxhash
from pyspark.sql import Column
from pyspark.sql import functions as F

from driftcontrast.config import Config


def _least(a, b):
    if isinstance(a, Column) or isinstance(b, Column):
        return F.least(*(x if isinstance(x, Column) else F.lit(x) for x in (a, b)))
    return min(a, b)


def _greatest(a, b):
    if isinstance(a, Column) or isinstance(b, Column):
        return F.greatest(*(x if isinstance(x, Column) else F.lit(x) for x in (a, b)))
    return max(a, b)


def _choose(where, a, b):
    return F.when(where, a).otherwise(b) if isinstance(where, Column) else a if where else b


# The formulas of the updates take columns or plain numbers: plans and the stream's own bookkeeping share them.


def slide_support(s, current, expired, window: int):
    """A support after one pane came and one left the window."""
    return s + (current - expired) / float(window)


def warm_support(s, current, panes, window: int):
    """The same while the window fills: the mean over the panes so far. panes: with the new one."""
    return s + (current - s) / (_least(panes, window) * 1.0)


def running_support(actual, current, n):
    """The mean support over a candidate's n panes, from that over n - 1."""
    return (actual * (n - 1.0) + current) / (n * 1.0)


def shared_length(lo1, hi1, lo2, hi2):
    """What two intervals share."""
    return _greatest(_least(hi1, hi2) - _greatest(lo1, lo2), 0.0)


def moved_face(old, new, days):
    """A face of a bin on its way to the new one, the less the longer the bin was known. Infinite faces stay."""
    infinite = (abs(old) == math.inf) | (abs(new) == math.inf) if not isinstance(old, Column) else (F.abs(old) == F.lit(math.inf)) | (F.abs(new) == F.lit(math.inf))
    return _choose(infinite, old, old + (new - old) / days)


def score_age(days, window: int):
    """1 for the newest pattern, 0 from the age of a window on."""
    return 1 - _least(days * 1.0, float(window)) / float(window)


def score_change(stored, current):
    """0 for no change, 1 for a pattern that came or went."""
    if not isinstance(stored, Column):
        return abs(stored - current) / max(stored, current) if max(stored, current) else 0.0
    return F.coalesce(F.try_divide(F.abs(stored - current), F.greatest(stored, current)), F.lit(0.0))


def score_votes(up, down, v_max: int, v_min: int):
    """0 to 1; each side's votes count up to its maximum."""
    return (v_min + _least(up, v_max) - _least(down, v_min)) / float(v_max + v_min)


def score_total(parts: Sequence, weights: Sequence[float]):
    return sum((p * w for p, w in zip(parts[1:], weights[1:], strict=True)), parts[0] * weights[0])


def phi(score, mean, low: float, high: float, orientation: str = "intent"):
    """The probability to check a pattern again. As printed it falls with the score; what the text intends rises."""
    away = (score - mean) if orientation == "as_printed" else (mean - score)
    return low + (high - low) / (1 + (F.exp(away) if isinstance(away, Column) else math.exp(away)))


def uniform(*keys: Column | str | int, seed: int) -> Column:
    """A number in [0, 1) that depends on the keys alone, so that a repeated task draws it again."""
    columns = [F.lit(k) if isinstance(k, int) else k for k in keys]
    return F.pmod(F.xxhash64(*columns, F.lit(seed)), F.lit(1 << 53)) / F.lit(float(1 << 53))


def uniform_of(text: str, number: int, seed: int) -> float:
    """The same for a plain text and number."""
    out = xxhash.xxh64_intdigest(text.encode(), seed=42)
    for k in (number, seed):
        out = xxhash.xxh64_intdigest(k.to_bytes(4, "little", signed=True), seed=out)
    return out % (1 << 53) / float(1 << 53)


def boxes_overlap(a: Column, b: Column) -> Column:
    """Whether two boxes (arrays of feature, lo, hi in one order) meet on every axis, borders included."""
    return F.forall(F.zip_with(a, b, lambda x, y: (x["lo"] <= y["hi"]) & (y["lo"] <= x["hi"])), lambda t: t)


def _product(lengths: Column) -> Column:
    return F.aggregate(lengths, F.lit(1.0), lambda p, x: p * x)


def overlap_ratio(a: Column, b: Column) -> Column:
    """The volume that two finite boxes share, by the smaller one's. Without volume: 1 if they are the same, else 0."""
    shared = F.zip_with(a, b, lambda x, y: shared_length(x["lo"], x["hi"], y["lo"], y["hi"]))
    volume = lambda box: _product(F.transform(box, lambda x: x["hi"] - x["lo"]))
    return F.coalesce(F.try_divide(_product(shared), F.least(volume(a), volume(b))), F.when(a == b, 1.0).otherwise(0.0))


def move_bounds(old: Column, new: Column, days: Column) -> Column:
    """Each face of a box moves its own distance to the new face, by the days the box was known. Infinite faces stay."""
    step = lambda x, y, side: moved_face(x[side], y[side], days).alias(side)
    return F.zip_with(old, new, lambda x, y: F.struct(x["feature"].alias("feature"), step(x, y, "lo"), step(x, y, "hi")))


def render(items: Column) -> Column:
    """An itemset in readable form: lo < f <= hi and g = v."""

    def one(i: Column) -> Column:
        low = F.when(i["lo"] == F.lit(float("-inf")), "").otherwise(F.concat(F.round(i["lo"], 4).cast("string"), F.lit(" < ")))
        high = F.when(i["hi"] == F.lit(float("inf")), "").otherwise(F.concat(F.lit(" <= "), F.round(i["hi"], 4).cast("string")))
        return F.when(i["kind"] == "categorical", F.concat(i["feature"], F.lit(" = "), i["value"])).otherwise(F.concat(low, i["feature"], high))

    return F.array_join(F.transform(items, one), " and ")


def total_score(cfg: Config) -> Column:
    """The total of the three scores of a row that holds them."""
    return score_total([F.col("score_age"), F.col("score_change"), F.col("score_votes")], cfg.weights)
