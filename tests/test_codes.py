from itertools import combinations

import pytest
from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.config import Config
from driftcontrast.operators import cells, codes, contrast, support
from driftcontrast.sources.workloads import WORKLOADS


def test_blocks_hold_every_combination_and_are_few():
    cells = {f"f{k:02}": 3 + k % 5 for k in range(16)}
    combos = list(combinations(sorted(cells), 2))
    blocks = codes.blocks_of(combos, cells)
    assert all(any(set(c) <= set(b) for b in blocks) for c in combos)
    assert len(blocks) <= len(combos) // 6
    for b in blocks:
        size = 1
        for f in b:
            size *= cells[f]
        assert size <= codes.MOST_CELLS


@pytest.mark.parametrize("most", [codes.MOST_CELLS, 8])
def test_longer_itemsets_are_those_that_conditions_count(spark, monkeypatch, most):
    """Nulls, NaN, quotes and frequent items of one side only; by blocks, and by grouping sets where cells are too many."""
    monkeypatch.setattr(codes, "MOST_CELLS", most)
    i = F.col("id")
    df = spark.range(2000).select(
        "id", F.when(i % 11 != 0, (i * 7919 % 13 % 4).cast("string")).alias("a"), F.when(i % 5 == 0, "it's").when(i % 5 == 1, "").when(i % 400 == 2, "rare").otherwise("\\x").alias("b"),
        (i % 2 == 0).alias("c"), F.when(i % 17 == 0, F.lit(float("nan"))).when(i % 19 != 0, (i * 31 % 101).cast("double")).alias("x"),
    )
    spec = dict.fromkeys("abc", "categorical") | {"x": "continuous"}
    cfg, inside = Config(max_level=3), "id % 3 = 0 and a = '1' or id < 90"
    got = {r.pattern_id: r for r in contrast.contrast_exact(df, inside, spec, cfg, exclude=[]).collect()}
    assert {len(r["items"]) for r in got.values()} == {1, 2, 3} and "a=1 and b=it's and c=true" in got and not any("rare" in p for p in got)
    patterns = [contrast.Pattern.from_rows(r["items"]) for r in got.values()]
    for r in support.count_patterns(df, patterns, {"s": F.expr(inside), "p": ~F.coalesce(F.expr(inside), F.lit(False))}):
        mine = got[r["pattern"].id]
        assert (mine.cnt_sample, mine.cnt_population, mine.n_sample, mine.n_population) == (r["cnt_s"], r["cnt_p"], r["n_s"], r["n_p"])
        assert max(r["cnt_s"] / r["n_s"], r["cnt_p"] / r["n_p"]) > cfg.min_support
    # Whole: every frequent value tuple of the categories is there.
    for level in (1, 2, 3):
        for r in support.count_combos(df, list(combinations("abc", level)), {"s": F.expr(inside), "p": ~F.coalesce(F.expr(inside), F.lit(False))}).collect():
            n_s, n_p = next((g.n_sample, g.n_population) for g in got.values())
            assert (r.pattern_id in got) == (r.cnt_s > 0.05 * n_s or r.cnt_p > 0.05 * n_p)


def test_pairs_need_no_row_for_each_combination(spark, monkeypatch):
    """Before, each row was expanded once for each of a length's combinations."""
    plans = []
    real = codes._count_blocks
    monkeypatch.setattr(codes, "_count_blocks", lambda rows, blocks, *a: plans.append(len(blocks)) or real(rows, blocks, *a))
    df = spark.range(500).select(*((F.col("id") % (2 + k % 3)).cast("string").alias(f"f{k}") for k in range(12)), "id")
    rows = contrast.contrast_exact(df, "id < 100", {f"f{k}": "categorical" for k in range(12)}, Config(max_level=2)).where("level = 2")
    assert rows.select("combo_id").distinct().count() == 66 and sum(plans) <= 12


@pytest.mark.parametrize("n", [0, 1, 2, 7, 100])
def test_medians_of_few_rows_in_one_job(spark, n):
    i = F.col("id")
    df = spark.range(n).select((i * 7919 % 101 - 50).cast("double").alias("x"), F.when(i % 3 == 0, F.lit(float("nan"))).when(i % 3 == 1, i % 5).alias("y"), F.lit(None).cast("double").alias("z"), F.lit(-0.0).alias("o"))
    assert cells.small_medians(df, list("xyzo")) == cells.exact_medians(df, list("xyzo"))


def test_a_sweep_caches_a_pane_once_for_all_supports(spark, monkeypatch):
    w, seen, d = WORKLOADS["documents"], [], "/root/testdata/sf0.001"
    real = experiments.held_panes
    monkeypatch.setattr(experiments, "held_panes", lambda *a: (seen.append(p) or (p, df) for p, df in real(*a)))
    got = experiments.sweep_support(spark, d, "documents", Config(max_level=1), (0.05, 0.3))
    assert seen == [0, 1, 2, 3, 4]
    for s in got:
        state = experiments.feed(w.rows(spark, d), w, Config(max_level=1, min_support=s))
        assert got[s][1:] == (sum(e.state == "active" for e in state.entries.values()), len(state.entries))


def test_stores_filled_side_by_side_are_those_filled_alone(spark):
    d, compared = "/root/testdata/sf0.001", [("orders", "planted", 1, False), ("documents", "planted", 1, True)]
    for got, (name, sample, level, out) in zip(experiments.compare_all(spark, d, compared), compared, strict=True):
        alone = experiments.compare_with_whole(spark, d, name, sample, Config(max_level=level), out)
        assert [got[k] for k in ("workload", "sample", "tp", "fp", "fn")] == [alone[k] for k in ("workload", "sample", "tp", "fp", "fn")]
