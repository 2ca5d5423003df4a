import zlib

import pytest

from driftcontrast.llm import sharding
from driftcontrast.plans import planner


def placed(docs, **how):
    return sharding.assign(sharding.keyed(docs).drop("text"), **how).select("doc_id", "size", "text_crc32", "shard", "slot").collect()


def gapless(rows):
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
    return all(sorted(s) == list(range(len(s))) for s in by.values())


@pytest.mark.parametrize("slice_rows", [2_000_000, 5])
def test_sizes_are_near_equal_and_slots_gapless(docs_of, slice_rows):
    texts = ["x" * (k * 37 % 300) for k in range(600)] + [None, ""] + ["hot text " * 20] * 300
    rows = placed(docs_of(texts), shards=8, slice_rows=slice_rows)
    assert len(rows) == len(texts) and gapless(rows)
    total = {}
    for r in rows:
        assert r.size == len((texts[r.doc_id] or "").encode()) + 16
        assert r.text_crc32 == zlib.crc32((texts[r.doc_id] or "").encode())
        total[r.shard] = total.get(r.shard, 0) + r.size
    assert len(total) == 8 and max(total.values()) - min(total.values()) <= 2 * 330


def test_few_rows_and_none(docs_of):
    assert gapless(placed(docs_of(["only one"])))
    assert placed(docs_of(["x"]).limit(0)) == []
    same = placed(docs_of([(1, "a")] * 50))
    assert len(same) == 50 and gapless(same) and len({r.shard for r in same}) == 1


def test_no_python_on_the_path(docs_of):
    assert not planner.uses_python(sharding.assign(sharding.keyed(docs_of(["a", "b"])).drop("text"), shards=2))


def test_order_does_not_hang_on_partitions(docs_of):
    docs = docs_of([f"text {k}" for k in range(300)])
    a, b = ({r.doc_id: (r.shard, r.slot) for r in placed(d, shards=5)} for d in (docs, docs.repartition(11)))
    assert a == b


def test_documents_are_written_by_shard(spark, docs_of, tmp_path):
    docs = docs_of([f"text {k}" for k in range(100)])
    sharding.write_shards(docs, str(tmp_path / "shards"), 4)
    back = spark.read.parquet(str(tmp_path / "shards"))
    assert back.count() == 100 and back.select("shard").distinct().count() == 4


def test_rows_without_doc_id_and_clashing_names(docs_of):
    docs = docs_of([(None, "a"), (None, "a"), (None, None), (3, "x" * 400_000), (3, "b")], "cell string")
    names = ("digit", "base", "cuts", "p", "k1", "a", "rows")
    for n in names:
        docs = docs.selectExpr("*", f"'x' as {n}")
    got = sharding.assign(sharding.keyed(docs).drop("text"), shards=3).collect()
    assert len(got) == 5 and gapless(got) and all(r[n] == "x" for r in got for n in names)
