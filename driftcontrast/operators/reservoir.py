"""The population sample: some rows of each pane of the window, first in, first out."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.operators.support import count_patterns
from driftcontrast.schema import Pattern


def reservoir_k(n_rows: int, cfg: Config) -> int:
    """Rows to keep of a pane: a share of it, and never more than the cap."""
    return min(int(cfg.reservoir_fraction * n_rows), cfg.reservoir_cap)


def draw(pane: DataFrame, k: int, key: str, seed: int = 0, by: Column | None = None) -> DataFrame:
    """k rows of a pane, the same ones whenever it is drawn again. Top-k by a hash (or by): no sort of the whole pane."""
    return pane.orderBy(F.xxhash64(F.col(key).cast("string"), F.lit(seed)) if by is None else by, key).limit(k)


def draw_each(rows: DataFrame, k: int, key: str, by: Column) -> DataFrame:
    """k rows of every pane of a table of panes."""
    place = F.row_number().over(W.partitionBy("pane_id").orderBy(by, key))
    return rows.withColumn("row_rank", place).where(F.col("row_rank") <= k)


def advance(reservoir: DataFrame | None, new: DataFrame, pane_id: int, window: int) -> DataFrame:
    """The reservoir with a new pane's rows and without those of panes that left the window."""
    marked = new.withColumn("pane_id", F.lit(pane_id).cast("bigint"))
    if reservoir is None:
        return marked
    return reservoir.where(F.col("pane_id") > pane_id - window).unionByName(marked)


def latest_panes(rows: DataFrame, window: int) -> DataFrame:
    """The rows of the last panes of a table of panes."""
    recent = rows.select("pane_id").distinct().orderBy(F.desc("pane_id")).limit(window)
    return rows.join(F.broadcast(recent), "pane_id", "left_semi")  # at most window rows


def ranked(rows: DataFrame, key: str) -> DataFrame:
    """rows with row_rank, their place within their pane's draw."""
    return rows.withColumn("row_rank", F.row_number().over(W.partitionBy("pane_id").orderBy(key)))


def check_bound(reservoir: DataFrame, k: int, window: int) -> None:
    """Raises if a pane holds more than k rows or there are more panes than the window has."""
    counts = [r["count"] for r in reservoir.groupBy("pane_id").count().collect()]  # one row for each pane
    if len(counts) > window or any(c > k for c in counts):
        raise AssertionError(f"reservoir out of bounds: {counts}")


def estimate(reservoir: DataFrame | None, patterns: Sequence[Pattern], size: int = 200) -> dict[str, float]:
    """Supports of patterns in the reservoir; 0 for all where it is empty."""
    if reservoir is None:
        return {p.id: 0.0 for p in patterns}
    rows = count_patterns(reservoir, patterns, size=size)
    return {r["pattern"].id: r["cnt_all"] / r["n_all"] if r["n_all"] else 0.0 for r in rows}


def expired_support(reservoir: DataFrame | None, patterns: Sequence[Pattern], pane_id: int, window: int) -> dict[str, float]:
    """Supports in the rows of the pane that leaves the window as pane_id comes."""
    if reservoir is None:
        return {p.id: 0.0 for p in patterns}
    return estimate(reservoir.where(F.col("pane_id") == pane_id - window), patterns)
