"""The corpus pipeline: language ID, near-dedup, substring dedup, decontamination, packing.

Each stage reads all that its predecessor kept, written as Parquet; all but the last return the columns of documents.
Documents of a null or empty text pass every filter that has nothing against them; language ID rejects them, since it
has no language to give.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.llm import decontam, langid, neardup, packing, substrings
from driftcontrast.llm.common import table, written

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
ORACLE_SQL = None


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised stay, under the recognised language."""
    net = langid.train(langid.sample(docs.select("doc_id", "text", "lang")))
    found = langid.with_language(docs, net).where(F.col("lang_pred") != langid.UNKNOWN)
    return found.select(*(F.col("lang_pred").alias("lang") if c == "lang" else c for c in docs.columns))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: the one of the smallest doc_id. Rows that share it are one document; rows without
    a doc_id stay."""
    found = written(neardup.near_duplicates(docs).select("doc_id", "kept"), "near")
    gone = written(found.where("not kept").select("doc_id").distinct(), "gone")
    left = docs.join(neardup.few(gone), "doc_id", "left_anti")
    again = found.where("kept and doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1")
    again = written(again.select("doc_id"), "repeated")
    if again.isEmpty():
        return left.select(*docs.columns)
    once = left.join(again, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return left.join(again, "doc_id", "left_anti").unionByName(once).select(*docs.columns)


def substring_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words of passages seen earlier are cut out; documents of which nothing is left go."""
    left = substrings.remove_repeats(docs).where("n_removed = 0 or n_removed < n_words")
    n_chars = F.length("text").cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else None
    return left.select(*(n_chars.alias(c) if c == "n_chars" else c for c in docs.columns))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark window go."""
    return decontam.find_overlap(docs, table(spark, sf_dir, "benchmark")).where("not contaminated").select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All that is left, packed."""
    cut = written(packing.pieces(docs), "pieces")
    return packing.pack(cut).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES: list[tuple[str, Stage]] = [
    ("language_id", language_id),
    ("near_dedup", near_dedup),
    ("substring_dedup", substring_dedup),
    ("decontaminate", decontaminate),
    ("pack", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each one's result is written and read again as the next one's input."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
