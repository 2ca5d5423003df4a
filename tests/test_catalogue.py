import numpy as np
import pytest
from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.catalogue import QUERIES, SQL
from driftcontrast.config import Config
from driftcontrast.functions.stats import chi2_critical, chi2_table
from driftcontrast.operators import baseline, binning
from driftcontrast.schema import Item, Pattern
from driftcontrast.sources.workloads import WORKLOADS
from tests.compare import both


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_its_sql(spark, small, name):
    ours, theirs = both(QUERIES[name](spark, small), SQL[name], small)
    assert ours == theirs


@pytest.mark.parametrize("name", ["adaptive_bins", "mixed_itemsets", "wilcoxon", "wilcoxon_example", "enumerated_combos", "pvalues", "feature_kinds", "pane_alerts"])
def test_query_without_sql_has_rows(spark, small, name):
    assert QUERIES[name](spark, small).count() > 0


def test_sampling_is_faster_and_changes_little(spark):
    got = {r.measure: r.value for r in QUERIES["ablation"](spark, "/root/testdata/sf0.01").collect()}
    assert got["gap_mean"] < 0.05 and got["gap_p"] > 0.05 and got["gap_pairs"] >= 10
    assert got["later_with"] < got["later_without"]
    assert got["mean_phi"] <= 0.8


@pytest.mark.parametrize("name,sample,level,leave_out", [c for c in experiments.COMPARED if c[0] in ("lineitem", "orders")])
def test_store_finds_what_the_whole_table_shows(spark, name, sample, level, leave_out):
    r = experiments.compare_with_whole(spark, "/root/testdata/sf0.01", name, sample, Config(max_level=level), leave_out)
    assert r["tp"] > 0 and r["tp"] / (r["tp"] + r["fn"]) >= 0.6


def test_the_whole_table_miner_against_brute_force(spark):
    """Pairs and joint bins: every contrast has the counts that conditions on the rows give, and none is missing."""
    rows = spark.range(3000).select(*(F.col("id").alias(c) for c in ("id",)), (F.col("id") * 7919 % 1009 % 40).cast("double").alias("x"), (F.col("id") * 31 % 17).cast("double").alias("y"), F.when(F.col("id") * 7919 % 1009 % 40 > 25, "u").otherwise((F.col("id") % 3).cast("string")).alias("c")).toPandas()
    df = spark.createDataFrame(rows)
    spec, cfg = {"x": "continuous", "y": "continuous", "c": "categorical"}, Config(max_level=2)
    inside = (rows.x > 30) | (rows.id % 10 == 0)
    got = {r.pattern_id: r for r in baseline.whole_contrasts(df, "x > 30 or id % 10 = 0", spec, cfg).collect()}
    fitted = binning.fit(df, binning.combos_of(spec, 2), cfg)
    candidates = [binning.pattern_in(c, r, g) for c in fitted for r in c.bins for g in (set(rows.c) if c.categorical else {""})] + [Pattern.of([Item("c", v)]) for v in set(rows.c)]
    want = set()
    for p in candidates:
        hit = np.ones(len(rows), bool)
        for i in p.items:
            hit &= (rows[i.feature] == i.value).to_numpy() if i.value is not None else ((rows[i.feature] > i.lo) & (rows[i.feature] <= i.hi)).to_numpy()
        a, b, m, n = int((hit & inside).sum()), int((hit & ~inside).sum()), int(inside.sum()), int((~inside).sum())
        stat, _, least = chi2_table([[a, m - a], [b, n - b]])
        if abs(a / m - b / n) > cfg.delta and least >= 5 and stat > chi2_critical(0.05, 1) and (a > 0.05 * m or b > 0.05 * n):
            want.add(p.id)
            assert got[p.id].supports == pytest.approx([a / m, b / n]) and got[p.id].chi2 == pytest.approx(stat)
    assert set(got) == want and any(len(p.split(" and ")) == 2 for p in want)


def test_oven_questions(spark):
    rows = QUERIES["oven_questions"](spark, "/root/testdata/sf0.001").collect()
    diffs = {(r.question, r.contrast): r.diff for r in rows}
    assert diffs["q2", "oven = 3"] > 0.1 and diffs["q2", "oven = 1"] < -0.1
    assert any(q == "q1" and "<= " in c and d > 0.1 for (q, c), d in diffs.items())
    assert diffs["q3", "response = 1"] > 0


def test_fewer_itemsets_with_more_support(spark):
    got = experiments.sweep_support(spark, "/root/testdata/sf0.01", "conversations", Config())
    assert got[0.05][1] >= got[0.1][1] >= got[0.2][1] >= got[0.3][1] > 0


def test_views_for_sql(spark):
    state = experiments.feed(WORKLOADS["ovens"].rows(spark, ""), WORKLOADS["ovens"], Config(max_level=1), [0, 1])
    experiments.expose(spark, state)
    assert spark.sql("select count(*) from patterns where state = 'active'").first()[0] > 0
    assert spark.sql("select count(distinct pane_id) from reservoir").first()[0] == 2
