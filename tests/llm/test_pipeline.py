import corpus_pipeline
from driftcontrast.llm import neardup
from tests.llm.test_decontam import brute as leaks
from tests.llm.test_neardup import brute as groups


def test_stages_take_effect_and_keep_clean_documents(spark, docs_of):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["language_id", "near_dedup", "substring_dedup", "decontaminate", "pack"]
    known = stages["language_id"](spark, docs, d).cache()
    assert known.columns == docs.columns and known.count() >= 0.99 * docs.count()
    one = stages["near_dedup"](spark, known, d).cache()
    want = groups([(r.doc_id, r.text) for r in known.collect()])
    assert {r.doc_id for r in one.collect()} == {i for i, (_, c) in want.items() if c == i}
    cut = stages["substring_dedup"](spark, one, d).cache()
    assert cut.columns == docs.columns and cut.count() <= one.count()
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
    clean = stages["decontaminate"](spark, cut, d).cache()
    assert {r.doc_id for r in clean.collect()} == {r.doc_id for r in cut.collect() if not leaks(r.text, items)[4]}
    packed = stages["pack"](spark, clean, d)
    assert packed.select("doc_id").distinct().count() == clean.count()


def test_run_and_odd_rows(spark, docs_of):
    assert corpus_pipeline.run(spark, "/root/testdata/sf0.001").count() > 0
    odd = docs_of([None, "", "x", "x", (9, "the and of"), (None, "the and that with")], "extra string")
    for name, stage in corpus_pipeline.STAGES[1:]:
        assert stage(spark, odd, "/root/testdata/sf0.001").count() > 0, name
    assert neardup.near_duplicates(odd).count() == 6
