"""Schemas of the engine's tables, and itemsets as plain values."""

from __future__ import annotations

import math
from collections.abc import Iterable
from typing import NamedTuple

from pyspark.sql import Column
from pyspark.sql import functions as F

ITEM = "struct<feature: string, kind: string, value: string, lo: double, hi: double>"
BOUND = "struct<feature: string, lo: double, hi: double>"
PATTERN = f"pattern_id string, combo_id string, level int, items array<{ITEM}>"
PANE_PATTERNS = f"{PATTERN}, cnt bigint, n bigint, support double"
STORE = (
    f"{PATTERN}, n_continuous int, state string, support double, actual_support double, last_pane_support double,"
    " first_pane bigint, days_in_store int, last_checked bigint, version bigint"
)
BINS = f"combo_id string, region_id int, bounds array<{BOUND}>, measure double, n bigint"
PANE_STATS = "pane_id bigint, n_rows bigint, n_frequent bigint, n_checked bigint, n_skipped bigint, mean_phi double, seconds double, cut_seconds double"
VOTES = "user_id string, pattern_id string, vote int, at timestamp"
CONTRAST = (
    f"{PATTERN}, n_sample double, n_population double, cnt_sample double, cnt_population double, sup_sample double,"
    " sup_population double, diff double, chi2 double, dof int, critical double, large boolean, significant boolean, source string"
)
#: The columns of CONTRAST in order.
CONTRAST_COLUMNS = (
    "pattern_id combo_id level items n_sample n_population cnt_sample cnt_population sup_sample sup_population diff chi2"
    " dof critical large significant source"
).split()
INF = math.inf


def quoted(name: str) -> str:
    """A column's name in SQL."""
    return "`" + name.replace("`", "``") + "`"


def literal(text: str) -> str:
    """A string in SQL."""
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


class Item(NamedTuple):
    """feature = value, or lo < feature <= hi."""

    feature: str
    value: str | None = None
    lo: float = -INF
    hi: float = INF

    @property
    def kind(self) -> str:
        return "categorical" if self.value is not None else "continuous"

    def row(self) -> tuple:
        bounds = (None, None) if self.value is not None else (self.lo, self.hi)
        return (self.feature, self.kind, self.value, *bounds)

    def sql(self) -> str:
        """Whether a row has the item, as SQL: one text for a whole batch of conditions. Null and NaN have none."""
        c = quoted(self.feature)
        if self.value is not None:
            return f"coalesce(cast({c} as string) = {literal(self.value)}, false)"
        x = f"cast({c} as double)"
        parts = [f"{x} > {self.lo!r}D"] * (self.lo != -INF) + [f"{x} <= {self.hi!r}D" if self.hi != INF else f"{x} is not null and not isnan({x})"]
        return f"coalesce({' and '.join(parts)}, false)"

    def holds(self) -> Column:
        return F.expr(self.sql())

    def text(self) -> str:
        if self.value is not None:
            return f"{self.feature}={self.value}"
        low = "" if self.lo == -INF else f"{self.lo!r}<"
        high = "" if self.hi == INF else f"<={self.hi!r}"
        return f"{low}{self.feature}{high}"


class Pattern(NamedTuple):
    """A conjunction of items in the order of their features."""

    items: tuple[Item, ...]

    @classmethod
    def of(cls, items: Iterable[Item]) -> Pattern:
        return cls(tuple(sorted(items, key=lambda i: i.feature)))

    @classmethod
    def from_rows(cls, items: Iterable) -> Pattern:
        """From collected ITEM structs."""
        made = (Item(i["feature"], i["value"]) if i["kind"] == "categorical" else Item(i["feature"], None, i["lo"], i["hi"]) for i in items)
        return cls.of(made)

    @property
    def id(self) -> str:
        return " and ".join(i.text() for i in self.items)

    @property
    def combo_id(self) -> str:
        return ",".join(i.feature for i in self.items)

    @property
    def n_continuous(self) -> int:
        return sum(i.value is None for i in self.items)

    def head(self) -> tuple:
        """The columns of PATTERN."""
        return (self.id, self.combo_id, len(self.items), [i.row() for i in self.items])

    def sql(self) -> str:
        return " and ".join(i.sql() for i in self.items) or "true"

    def holds(self) -> Column:
        return F.expr(self.sql())
