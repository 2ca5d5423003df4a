"""How work is put into jobs: batches of counts and of attribute combinations, and checks on physical plans."""

from __future__ import annotations

import heapq
import re
from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame


def batches(items: Sequence, size: int) -> Iterable[Sequence]:
    for k in range(0, len(items), size):
        yield items[k : k + size]


def plan_batches(costs: dict[str, float], n: int) -> list[list[str]]:
    """Spreads combinations over n batches of like cost, dearest first; costs come from the last pane."""
    heap: list[tuple[float, int, list[str]]] = [(0.0, k, []) for k in range(max(1, n))]
    for name, cost in sorted(costs.items(), key=lambda x: (-x[1], x[0])):
        load, k, own = heapq.heappop(heap)
        own.append(name)
        heapq.heappush(heap, (load + cost, k, own))
    return [own for _, _, own in sorted(heap, key=lambda x: x[1]) if own]


def physical_plan(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def read_columns(df: DataFrame) -> list[set[str]]:
    """The columns that each scan reads."""
    plan = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    return [set(re.findall(r"(\w+):", m)) for m in re.findall(r"ReadSchema: struct<([^\n]*)>", plan)]


def pushed_filters(df: DataFrame) -> str:
    plan = df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    return " ".join(re.findall(r"(?:PushedFilters|PartitionFilters): \[([^\n]*)\]", plan))


def uses_python(df: DataFrame) -> bool:
    return bool(re.search(r"Python|Pandas|Arrow", physical_plan(df)))
