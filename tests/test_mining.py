import random
from itertools import combinations

from driftcontrast.config import Config
from driftcontrast.operators import baseline, contrast, mining, support
from driftcontrast.schema import Item, Pattern
from driftcontrast.sources.workloads import WORKLOADS


def table(spark, n=600):
    rng = random.Random(5)
    rows = [(k, rng.choice("ab"), rng.choice("xyz"), None if k % 50 == 0 else rng.choice("pq"), "s" if k % 3 else "t") for k in range(n)]
    rows = [(k, "a" if g == "t" and rng.random() < 0.7 else x, y, z, g) for k, x, y, z, g in rows]
    return rows, spark.createDataFrame(rows, "id long, f string, g string, h string, side string")


def brute(rows, level, least):
    names, out = ("f", "g", "h"), {}
    for size in range(1, level + 1):
        for at in combinations(range(3), size):
            counts = {}
            for r in rows:
                v = tuple(r[1 + k] for k in at)
                if None not in v:
                    counts[v] = counts.get(v, 0) + 1
            for v, c in counts.items():
                if c > least * len(rows):
                    out[" and ".join(f"{names[k]}={x}" for k, x in zip(at, v, strict=True))] = c
    return out


def test_level_wise_and_fpgrowth_equal_brute_force(spark):
    rows, df = table(spark)
    cfg = Config(max_level=3)
    found, n = mining.mine(df, dict.fromkeys("fgh", "categorical"), cfg)
    want = brute(rows, 3, 0.05)
    assert n == len(rows) and {p.id: c for p, c in found} == want
    assert {r.pattern_id: r.cnt for r in mining.mine_fpgrowth(df, "fgh", cfg).collect()} == want


def test_melted_counts_equal_conditional_counts(spark):
    _, df = table(spark)
    patterns = [Pattern.of([Item("f", "a")]), Pattern.of([Item("f", "a"), Item("g", "x")]), Pattern.of([Item("id", None, 10.0, 99.0), Item("h", "p")])]
    wide = {r.pattern_id: r.cnt for r in support.support(df, patterns).collect()}
    melted = support.count_melted(df, spark.createDataFrame([p.head() for p in patterns], support.schema.PATTERN), "id")
    assert {r.pattern_id: r.cnt for r in melted.collect()} == wide


def test_supersets_are_never_more_frequent(spark):
    _, df = table(spark)
    found = {p.id: c for p, c in mining.mine(df, dict.fromkeys("fgh", "categorical"), Config(max_level=3))[0]}
    for p, c in found.items():
        for part in p.split(" and "):
            assert found[part] >= c


def test_batch_miner_finds_the_planted_contrast(spark):
    _, df = table(spark)
    got = {r.pattern_id for r in baseline.mine_contrasts(df, "side", ["f", "g", "h"], Config(max_level=1)).collect()}
    assert got == {"f=a", "f=b"}
    assert baseline.mine_contrasts(df.where("side = 's'"), "side", ["f"], Config()).count() == 0
    assert set(baseline.one_vs_rest(df, "side", ["f", "g"], Config(max_level=1))) == {"s", "t"}


def test_exact_contrast_agrees_with_the_batch_miner(spark):
    _, df = table(spark)
    exact = contrast.found(contrast.contrast_exact(df, "side = 't'", dict.fromkeys("fgh", "categorical"), Config(max_level=2)), "both")
    batch = baseline.mine_contrasts(df, "side", ["f", "g", "h"], Config(max_level=2, min_expected=0))
    assert {r.pattern_id for r in batch.collect()} == {r.pattern_id for r in exact.collect()}


def test_null_samples_show_nothing_and_planted_ones_do(spark):
    d = "/root/testdata/sf0.01"
    for name in ("orders", "lineitem", "events"):
        w = WORKLOADS[name]
        rows = w.rows(spark, d).cache()
        cfg = Config(max_level=1)
        assert contrast.found(contrast.contrast_exact(rows, w.samples["null"], w.spec, cfg)).count() == 0
        assert contrast.found(contrast.contrast_exact(rows, w.samples["planted"], w.spec, cfg, exclude=[]), "both").count() >= 2
        rows.unpersist()


def test_the_defining_feature_is_left_out():
    assert contrast.referenced("oven = '1' and note = 'temperature'", ["oven", "temperature", "response"]) == ["oven"]


def test_bonferroni_never_adds_contrasts(spark):
    _, df = table(spark)
    spec = dict.fromkeys("fgh", "categorical")
    plain, strict = (contrast.found(contrast.contrast_exact(df, "side = 't'", spec, Config(bonferroni=b)), "both") for b in (False, True))
    assert {r.pattern_id for r in strict.collect()} <= {r.pattern_id for r in plain.collect()}
