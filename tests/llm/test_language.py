import numpy as np
import pytest

from driftcontrast.llm import langid


def test_gradients_by_differences():
    net = langid.Network(["a", "b", "c"], hidden=3)
    for k, v in net.parameters().items():
        d, _, n = k.rpartition(".")
        setattr(getattr(net, d) if d else net, n, v.astype(np.float64))
    rng = np.random.default_rng(1)
    x, y = rng.integers(0, 4, (5, 6)).astype(np.uint8), rng.integers(0, 3, 6)
    mask = (rng.random((5, 6)) > 0.2).astype(np.float64)
    _, grads = net.gradients(x, y, mask)
    for k, v in net.parameters().items():
        flat = v.reshape(-1)
        for i in rng.choice(len(flat) if "table" not in k else 4 * v.shape[1], 3):
            old, eps = flat[i], 1e-3
            flat[i] = old + eps
            up, _ = net.gradients(x, y, mask)
            flat[i] = old - eps
            down, _ = net.gradients(x, y, mask)
            flat[i] = old
            assert grads[k].reshape(-1)[i] == pytest.approx((up - down) / (2 * eps), rel=0.05, abs=2e-4), k


def test_held_out_accuracy_and_odd_texts(spark, docs_of):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    net = langid.train(langid.sample(docs))
    got = langid.with_language(docs, net).where(langid.held_out())
    assert got.where("lang = lang_pred").count() / got.count() >= 0.97
    odd = docs_of([None, "", "123 !?", "the and with that " * 5000, "\x00\x01"], "score string")
    rows = {r.doc_id: r for r in langid.with_language(odd, net).collect()}
    assert [rows[k].lang_pred for k in (0, 1, 2, 4)] == ["und"] * 4 and rows[3].lang_pred == "en"
    assert all(0 <= r.score <= 1 for r in rows.values())
    none = langid.with_language(odd, langid.train([])).collect()
    assert {r.lang_pred for r in none} == {"und"}


def test_pooling_covers_every_byte():
    net = langid.Network(["a", "b"])
    texts = [b"x" * n for n in (0, 1, langid.WINDOW, langid.WINDOW + 1, 1000)]
    p = net.pooled(texts)
    assert p[0].sum() == 0 and np.allclose(p[1:].sum(1), 1, atol=1e-5)
    assert np.allclose(net.pooled([texts[4]])[0], p[4], atol=1e-5)
