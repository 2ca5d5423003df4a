import math

import pytest
from pyspark.sql import functions as F

from driftcontrast.functions import stats


@pytest.mark.parametrize(("dof", "value"), [(1, 3.841459), (2, 5.991465), (3, 7.814728), (5, 11.070498)])
def test_critical_values(dof, value):
    assert stats.chi2_critical(0.05, dof) == pytest.approx(value, abs=1e-5)
    assert stats.chi2_pvalue(value, dof) == pytest.approx(0.05, abs=1e-6)


def test_pvalue_of_one_degree_is_the_normal_tail():
    for x in (0.1, 1.0, 3.0, 9.0, 40.0):
        assert stats.chi2_pvalue(x, 1) == pytest.approx(math.erfc(math.sqrt(x / 2)), rel=1e-9)


def test_level_alpha_falls_with_length_and_number():
    a1 = stats.level_alpha(0.05, 1, 10)
    assert a1 == pytest.approx(0.0025)
    assert stats.level_alpha(0.05, 2, 1, a1) == a1
    assert stats.level_alpha(0.05, 2, 100, a1) < a1


def test_column_statistic_agrees_with_the_table_and_is_symmetric(spark):
    cases = [(30, 100, 10, 100), (5, 50, 5, 50), (0, 10, 0, 20), (10, 10, 20, 20), (7, 9, 1, 300)]
    df = spark.createDataFrame(cases, "a long, n1 long, b long, n2 long")
    a, n1, b, n2 = (F.col(c) for c in df.columns)
    rows = df.select("*", stats.chi2_2x2(a, n1, b, n2).alias("x"), stats.chi2_2x2(b, n2, a, n1).alias("y"), stats.chi2_many([a, b], [n1, n2]).alias("z")).collect()
    for r in rows:
        want, _, _ = stats.chi2_table([[r.a, r.n1 - r.a], [r.b, r.n2 - r.b]])
        assert r.x == pytest.approx(want) == pytest.approx(r.y)
        assert r.z == pytest.approx(want)


def test_upper_bound_covers_every_superset(spark):
    df = spark.createDataFrame([(8, 5, 3)], "a long, b long, c long")
    sizes = [F.lit(20.0), F.lit(15.0), F.lit(30.0)]
    bound = df.select(stats.chi2_upper_bound([F.col(c).cast("double") for c in "abc"], sizes)).first()[0]
    subsets = [(i, j, k) for i in range(9) for j in range(6) for k in range(4)]
    seen = spark.createDataFrame(subsets, "a long, b long, c long").select(F.max(stats.chi2_many([F.col(c) for c in "abc"], sizes))).first()[0]
    assert seen <= bound + 1e-9


def test_wilcoxon_by_hand():
    got = stats.wilcoxon_signed_rank([1.0, 2.0, 3.0, -1.0, 0.0])
    assert (got["n"], got["w"]) == (4, 1.5)
    assert stats.wilcoxon_signed_rank([])["p"] == 1.0
    assert stats.wilcoxon_signed_rank([1.0 + k / 10 for k in range(25)])["p"] < 0.001
