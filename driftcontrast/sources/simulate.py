"""A simulated production line: ovens with normal temperatures, and failures that grow likely above a temperature.

Numbers come from integer arithmetic on the chip's id (below 2^63, no engine's hash), so SQL anywhere makes the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Fixed values of the generator.
PRIME, A, B, C, DRAWS = 2147483647, 48271, 69621, 7, 12
MIDDLE = 165.0
SPEC = {"oven": "categorical", "response": "categorical", "temperature": "continuous"}


def uniform(chip: str, k: int) -> str:
    """SQL of the k-th uniform number of a chip."""
    x = f"((({chip}) * {DRAWS} + {k + 1}) * {A}) % {PRIME}"
    x = f"(({x}) * ({x})) % {PRIME}"
    x = f"(({x}) * {B} + {C}) % {PRIME}"
    return f"((({x}) * ({x})) % {PRIME}) / cast({PRIME} as double)"


def normal(chip: str) -> str:
    """SQL of a nearly normal number: twelve uniforms less 6."""
    return "(" + " + ".join(uniform(chip, k) for k in range(DRAWS)) + f" - {DRAWS / 2})"


def probability(t: str, floor: float, cap: float, rising: bool = True) -> str:
    """SQL of the chance to fail. As printed it falls with the temperature; rising is what the text tells."""
    sign = "-" if rising else ""
    return f"{floor} + {cap - floor} / (1 + exp({sign}({t} - {MIDDLE})))"


def oven_sql(per_oven: int = 200, floor: float = 0.0, cap: float = 0.9, rising: bool = True, shift: float = 0.0, shifted: int | None = None, divide: str = "div") -> str:
    """SQL over chips (column id): id, batch, oven, temperature, response. divide: the engine's whole-number division."""
    move = f"case when id {divide} {3 * per_oven} = {shifted} then {shift} else 0 end" if shifted is not None else "0"
    inner = f"select id, id {divide} {3 * per_oven} as batch, 1 + (id {divide} {per_oven}) % 3 as oven, {normal('id')} as z, {uniform('id + 1000000', 0)} as u from chips"
    heated = f"select id, batch, oven, round(140.0 + 5.0 * oven + {move} + 10.0 * z, 6) as temperature, u from ({inner}) a"
    return f"select id, batch, oven, temperature, case when u < {probability('temperature', floor, cap, rising)} then 1 else 0 end as response from ({heated}) b"


def oven_stream(spark: SparkSession, batches: int = 10, per_oven: int = 200, floor: float = 0.0, cap: float = 0.9, rising: bool = True, shift: float = 0.0, shifted: int | None = None) -> DataFrame:
    """Chips with pane_id (their batch) and a date, categories as strings. shifted: a batch whose ovens run hotter by shift."""
    chips = spark.range(batches * 3 * per_oven)
    rows = spark.sql(oven_sql(per_oven, floor, cap, rising, shift, shifted).replace("from chips", "from {chips}"), chips=chips)
    text = lambda c: F.col(c).cast("string").alias(c)
    return rows.select("id", text("oven"), "temperature", text("response"), F.col("batch").cast("string").alias("date"), F.col("batch").alias("pane_id"))


def fail_rate(floor: float, cap: float, rising: bool = True, shift: float = 0.0, above: float | None = None) -> float:
    """The analytic share of failures over the three ovens; above: only of chips hotter than this."""
    import math

    total = weight = 0.0
    for mean in (145.0, 150.0, 155.0):
        for k in range(-6000, 6001):
            z = k / 1000
            t = mean + shift + 10 * z
            if above is not None and t <= above:
                continue
            w = math.exp(-z * z / 2)
            s = -1 if rising else 1
            total += w * (floor + (cap - floor) / (1 + math.exp(max(-700.0, min(700.0, s * (t - MIDDLE))))))
            weight += w
    return total / weight


def oven_overlay(events: DataFrame) -> DataFrame:
    """Events as chips: the oven by user, the batch by day."""
    day = F.datediff("ts", F.lit("2024-01-01").cast("date")).cast("bigint")
    return events.select(F.col("event_id").alias("id"), (F.col("user_id") % 3 + 1).cast("string").alias("oven"), F.col("value").alias("temperature"), F.when(F.col("event_type") == "error", "1").otherwise("0").alias("response"), day.alias("pane_id"))


def column_of(sql: str) -> Column:
    return F.expr(sql)
