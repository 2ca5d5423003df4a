import math

import pytest
from pyspark.sql import functions as F

from driftcontrast.functions import expressions as E
from driftcontrast.operators import boundary
from driftcontrast.schema import INF, Item, Pattern


def value(spark, column):
    return spark.range(1).select(column).first()[0]


def test_candidate_never_enters_without_an_estimate(spark):
    assert value(spark, E.slide_support(F.lit(0.0), F.lit(0.9), F.lit(0.0), 10)) == pytest.approx(0.09)


def test_scores(spark):
    assert value(spark, E.score_age(F.lit(0), 5)) == 1
    assert value(spark, E.score_age(F.lit(9), 5)) == 0
    assert value(spark, E.score_change(F.lit(0.2), F.lit(0.0))) == 1
    assert value(spark, E.score_change(F.lit(0.0), F.lit(0.0))) == 0
    assert value(spark, E.score_votes(F.lit(0), F.lit(0), 10, 10)) == 0.5
    assert value(spark, E.score_votes(F.lit(50), F.lit(0), 10, 10)) == 1
    assert value(spark, E.score_votes(F.lit(0), F.lit(50), 10, 10)) == 0


def test_probability_rises_with_the_score_or_falls_as_printed(spark):
    at = lambda s, o: value(spark, E.phi(F.lit(s), F.lit(0.5), 0.2, 0.8, o))
    assert at(0.5, "intent") == pytest.approx(0.5)
    assert at(0.9, "intent") > at(0.1, "intent")
    assert at(0.9, "as_printed") < at(0.1, "as_printed")
    assert 0.2 <= at(-50.0, "intent") < at(50.0, "intent") <= 0.8


def boxes(*sides):
    return F.array(*(F.struct(F.lit(f"x{k}").alias("feature"), F.lit(float(a)).alias("lo"), F.lit(float(b)).alias("hi")) for k, (a, b) in enumerate(sides)))


@pytest.mark.parametrize(
    ("a", "b", "meet", "ratio"),
    [
        (((0, 2), (0, 2)), ((1, 3), (1, 3)), True, 0.25),
        (((0, 1), (0, 1)), ((1, 2), (0, 1)), True, 0.0),
        (((0, 1), (0, 1)), ((2, 3), (0, 1)), False, 0.0),
        (((0, 4), (0, 4)), ((1, 2), (1, 2)), True, 1.0),
        (((0, 0), (0, 1)), ((0, 0), (0, 1)), True, 1.0),
        (((0, 0), (0, 1)), ((0, 1), (0, 1)), True, 0.0),
    ],
)
def test_boxes(spark, a, b, meet, ratio):
    row = spark.range(1).select(E.boxes_overlap(boxes(*a), boxes(*b)).alias("m"), E.overlap_ratio(boxes(*a), boxes(*b)).alias("r")).first()
    assert (row.m, row.r) == (meet, pytest.approx(ratio))
    assert boundary.overlap(a, b) == meet
    assert boundary.ratio(a, b) == pytest.approx(ratio)


def test_faces_move_by_their_age(spark):
    move = lambda days: value(spark, E.move_bounds(boxes((0, 10)), boxes((4, 6)), F.lit(days)))[0]
    assert (move(1)["lo"], move(1)["hi"]) == (4, 6)
    assert (move(4)["lo"], move(4)["hi"]) == (1, 9)
    assert boundary.moved(((-INF, 10.0),), ((4.0, 6.0),), 4) == ((-INF, 9.0),)


def test_names_and_printing(spark):
    p = Pattern.of([Item("t", None, 150.0, INF), Item("oven", "3")])
    assert (p.id, p.combo_id, p.n_continuous) == ("oven=3 and 150.0<t", "oven,t", 1)
    df = spark.createDataFrame([p.head()], "pattern_id string, combo_id string, level int, items array<struct<feature: string, kind: string, value: string, lo: double, hi: double>>")
    assert df.select(E.render(F.col("items"))).first()[0] == "oven = 3 and 150.0 < t"


def test_null_and_nan_have_no_item(spark):
    df = spark.createDataFrame([(1.0, "a"), (None, None), (math.nan, "b")], "x double, c string")
    assert df.where(Item("x", None, -INF, INF).holds()).count() == 1
    assert df.where(Item("c", "a").holds()).count() == 1
