"""The queries over a stream take all of its panes."""

import pytest
from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.catalogue import QUERIES
from driftcontrast.operators.store import Stream
from driftcontrast.sources.workloads import WORKLOADS


@pytest.fixture
def fed(monkeypatch):
    """The panes that are folded in, by run; nothing is mined."""
    runs = []

    def note(panes, spec, key, cfg, **how):
        runs.append([(p, df.count()) for p, df in panes])
        return Stream(spec, key, cfg)

    monkeypatch.setattr(experiments, "run_stream", note)
    return runs


def panes(spark, small):
    rows = WORKLOADS["events"].rows(spark, small).where("pane_id is not null").groupBy("pane_id").agg(F.count("*").alias("n"))
    return sorted((r.pane_id, r.n) for r in rows.collect())


@pytest.mark.parametrize("name", ["stream_store", "stream_store_exact", "stream_rebuild"])
def test_stores_take_all_panes(spark, small, fed, name):
    QUERIES[name](spark, small)
    assert fed == [panes(spark, small)]


def test_ablation_takes_all_panes(spark, small, monkeypatch):
    asked = []
    monkeypatch.setattr(experiments, "sampling_ablation", lambda spark, d, name, sample, cfg, panes=None, **how: asked.append(panes) or {"x": 1.0})
    QUERIES["ablation"](spark, small)
    assert asked == [None]


def test_alerts_are_of_the_last_pane_against_all_before(spark, small, fed, monkeypatch):
    from driftcontrast.operators import contrast

    monkeypatch.setattr(contrast, "contrast_sample", lambda spark, rows, state, cfg: rows.groupBy("pane_id").count())
    last = QUERIES["pane_alerts"](spark, small).collect()
    *before, (p, n) = panes(spark, small)
    assert fed == [before] and [tuple(r) for r in last] == [(p, n)]
