import random
import time

import pytest

from driftcontrast.llm import toxicity
from driftcontrast.llm.toxicity import Grammar


def weight(text, grammar=None):
    grammar = grammar or Grammar()
    return grammar.features(text, grammar.matcher())[1]


def test_context_moves_the_weight():
    plain = weight("what an idiot")
    assert weight("you are an idiot") > plain > weight("you are not an idiot") > 0
    assert weight("he said what an idiot") < plain
    assert weight("I will kill you") > 0 and weight("you they kill") > 0 and weight("kill the process") == 0
    assert weight("a fine day. nothing here") == 0
    assert weight("idiotic") == 0 and weight("IDIOT!") == plain


def test_clauses_are_apart():
    g = Grammar()
    _, _, weights = g.features("you idiot. not bad! moron", g.matcher())
    assert len(weights) == 2


def test_the_composition_against_the_machines_one_by_one():
    """Every path: each machine reads the whole tape that the one before it wrote."""
    rng = random.Random(4)
    steps, weights = toxicity.composed()
    for _ in range(400):
        tape = [rng.choice((0, 0, 0, 1, 1, 2, 3, 4, 5)) for _ in range(rng.randint(0, 25))]
        written, want = list(tape), [1.0] * len(tape)
        for arcs, state in zip(toxicity.machines(), toxicity.STARTS, strict=True):
            for k, x in enumerate(written):
                state, written[k], w = arcs[state, x]
                want[k] *= w
        state, got = 0, []
        for x in tape:
            got.append(weights[state][x])
            state = steps[state][x]
        assert got == pytest.approx(want)


def test_clauses_take_linear_time():
    g = Grammar()
    m = g.matcher()
    start = time.process_time()
    assert g.features("you idiot " * 100_000, m)[0] > 0 and len(g.features("you idiot. " * 100_000, m)[2]) == 100_000
    assert time.process_time() - start < 4


def test_stems_are_learned_with_their_endings(spark):
    rows = [(f"plain words here {k} blorg{chr(97 + k % 9)} more", 1) for k in range(60)] + [(f"plain words here {k} more", 0) for k in range(600)]
    g = toxicity.learn(spark.createDataFrame(rows, "text string, y int"))
    assert "blorg" in g.begin
    m = g.matcher()
    assert g.score(g.features("an unseen blorgzz now", m)[:2]) >= 0.5 > g.score(g.features("plain words here", m)[:2])


def test_held_out_documents(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("documents", "labels"))
    g = toxicity.learn(toxicity.sample(docs, labels))
    scored = toxicity.with_toxicity(docs, g).join(labels, "doc_id").where(toxicity.held_out())
    found = {(r.toxic, r.predicted): r["count"] for r in scored.groupBy("toxic", "predicted").count().collect()}
    assert found.get((0, 1), 0) <= 0.02 * found[0, 0]
    assert found[1, 1] >= 0.5 * (found[1, 1] + found.get((1, 0), 0))


def test_odd_rows(spark, docs_of):
    rows = {r.doc_id: r for r in toxicity.with_toxicity(docs_of([None, "", "x" * 300_000, "you moron " * 20_000], "score string"), Grammar()).collect()}
    assert rows[0].score == rows[1].score == rows[2].score < 0.5 <= rows[3].score <= 1


def test_empty_tables_null_ids_and_repeated_rows(spark, docs_of):
    docs = docs_of([(None, "you moron"), (3, "you moron"), (3, "you moron"), (5, None)])
    labels = spark.createDataFrame([(None, 0, 1), (3, 0, None)], "doc_id long, quality int, toxic int")
    for marked in (labels, labels.limit(0)):
        g = toxicity.learn(toxicity.sample(docs, marked))
        assert g.whole == Grammar().whole and g.score((0.0, 0.0)) < 0.5
    assert toxicity.with_toxicity(docs, Grammar()).count() == 4
    assert toxicity.with_toxicity(docs.limit(0), Grammar()).count() == 0
