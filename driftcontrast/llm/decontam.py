"""Benchmark decontamination: one Aho-Corasick automaton over normalised benchmark windows.

A window is ten consecutive words of an item (a shorter item is one window). Text is normalised byte by byte, so
a byte of the normalised form stands where it stood in the text, and word k of the scan maps back to its place.
The automaton is held by every task, so the benchmark is read in blocks of a checked size; each further block is
a further pass of the same stage over rows that carry their hits along, never a join.

Null or word-less texts have no hits. Items that are null or have no word have no window. Repeated items (same
item_id) count once. Documents are rows: repeated rows give repeated results.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable
from functools import partial

import ahocorasick
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.llm.common import add_columns, field, octets, shared_dir, table

WINDOW = 10
#: UTF-8 bytes of benchmark text that one automaton may cover; about 30 times this is its size in memory.
BLOCK_BYTES = 4 << 20

_WORD = [c for c in range(256) if c >= 0x80 or 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A]
#: A-Z to lower case, what is no part of a word to a space, all else as it is.
NORMAL = bytes(c + 32 if 0x41 <= c <= 0x5A else c if c in _WORD else 0x20 for c in range(256))


def words(text: bytes | None) -> list[bytes]:
    return text.translate(NORMAL).split() if text else []


def windows(text: bytes | None, size: int = WINDOW) -> set[tuple[int, bytes]]:
    """(number of words, normalised window) of an item."""
    w = words(text)
    if not w:
        return set()
    return {(len(x), b" ".join(x)) for x in (w[i : i + size] for i in range(max(1, len(w) - size + 1)))}


def automaton(items: list[tuple[str, bytes]], size: int = WINDOW) -> ahocorasick.Automaton | None:
    """Windows with a space at either end, as Latin-1 text; each carries its number of words and its items."""
    found: dict[bytes, tuple[int, set[str]]] = {}
    for item, text in items:
        for n, w in windows(text, size):
            found.setdefault(w, (n, set()))[1].add(item)
    if not found:
        return None
    auto = ahocorasick.Automaton()
    for w, (n, own) in found.items():
        auto.add_word(f" {w.decode('latin-1')} ", (n, tuple(own)))
    auto.make_automaton()
    return auto


def runs(starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Half-open word ranges, merged, as rows of (start, end)."""
    order = np.argsort(starts, kind="stable")
    starts, ends = starts[order], np.maximum.accumulate(ends[order])
    new = np.concatenate([[True], starts[1:] > ends[:-1]])
    last = np.concatenate([np.flatnonzero(new)[1:] - 1, [len(starts) - 1]])
    return np.stack([starts[new], ends[last]], 1)


def scan(auto: ahocorasick.Automaton | None, text: bytes | None) -> tuple[int, np.ndarray, set[str]]:
    """Words of a text, its hit word ranges, and the items found."""
    w = words(text)
    none = np.zeros((0, 2), np.int64)
    if auto is None or not w:
        return len(w), none, set()
    line = b" ".join([b"", *w, b""])
    got = list(auto.iter(line.decode("latin-1")))
    if not got:
        return len(w), none, set()
    space = np.cumsum(np.frombuffer(line, np.uint8) == 0x20)
    ends = space[[e for e, _ in got]] - 1
    starts = ends - np.array([n for _, (n, _) in got])
    return len(w), runs(starts, ends), set().union(*(own for _, (_, own) in got))


def places(text: bytes, ranges: np.ndarray) -> list[list[int]]:
    """Word ranges as ranges of code points in the original text."""
    raw = np.frombuffer(text, np.uint8)
    part = np.frombuffer(text.translate(NORMAL), np.uint8) != 0x20
    edge = np.diff(np.concatenate([[0], part.view(np.int8), [0]]))
    begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    point = np.concatenate([[0], np.cumsum((raw & 0xC0) != 0x80)])
    return [[int(point[begin[a]]), int(point[end[b - 1]])] for a, b in ranges]


def blocks(benchmark: DataFrame, limit: int = BLOCK_BYTES) -> list[Callable[[], list[tuple[str, bytes]]]]:
    """Ways to get the items, in blocks of about limit bytes. The total is checked before anything comes to the driver: one
    block goes with the task's code, several are written to the shared folder, from which a task reads its own alone."""
    items = benchmark.where("item_id is not null and text is not null").select(
        F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")
    )
    total = items.agg(F.sum(F.octet_length("text") + 16)).first()[0] or 0
    n = -(-total // limit) or 1
    if n == 1:
        held = [(r.item_id, r.text.encode()) for r in items.collect()]  # at most limit bytes
        return [lambda: held]
    folder = shared_dir(benchmark.sparkSession, "benchmark")
    items.withColumn("block", F.pmod(F.xxhash64("item_id"), F.lit(n))).write.partitionBy("block").parquet(folder)

    def read(k: int) -> list[tuple[str, bytes]]:
        system, path = pafs.FileSystem.from_uri(f"{folder}/block={k}")
        if system.get_file_info(path).type == pafs.FileType.NotFound:
            return []
        part = pq.read_table(path, filesystem=system, columns=["item_id", "text"], partitioning=None).to_pydict()
        return [(i, t.encode()) for i, t in zip(part["item_id"], part["text"], strict=True)]

    return [partial(read, k) for k in range(n)]


def find_overlap(docs: DataFrame, benchmark: DataFrame, size: int = WINDOW, limit: int = BLOCK_BYTES, drop=()) -> DataFrame:
    """docs with n_words, n_hit, n_items, items_sha256, contaminated, spans (code points, flat pairs)."""
    parts = blocks(benchmark, limit)
    state = [field("_runs", "longs"), field("_items", "strings"), field("n_words", "long")]
    made = [field("n_words", "long"), field("n_hit", "long"), field("n_items", "long"), field("items_sha256", "string"), field("contaminated", "boolean"), field("spans", "longs")]
    last = len(parts) - 1
    for k, items in enumerate(parts):

        def make(items=items, k=k):
            auto = automaton(items(), size)

            def work(batch: pa.RecordBatch) -> list:
                texts = octets(batch, "text")
                old = ([[]] * len(texts),) * 2 if k == 0 else (batch.column("_runs").to_pylist(), batch.column("_items").to_pylist())
                out = []
                for text, had, items_had in zip(texts, *old, strict=True):
                    n, hit, own = scan(auto, text)
                    if had:
                        both = np.concatenate([np.array(had, np.int64).reshape(-1, 2), hit])
                        hit = runs(both[:, 0], both[:, 1])
                    names = sorted(own.union(items_had))
                    out.append(result(text, n, hit, names) if k == last else (hit.ravel(), names, n))
                return list(zip(*out, strict=True)) if out else [[]] * len(made if k == last else state)

            return work

        docs = add_columns(docs, make, made if k == last else state, drop=("_runs", "_items", *drop) if k == last else ())
    return docs


def result(text: bytes | None, n: int, hit: np.ndarray, names: list[str]) -> tuple:
    """A document's columns from its hit word ranges and the items found."""
    spans = [x for p in places(text, hit) for x in p] if len(hit) else []
    return n, int((hit[:, 1] - hit[:, 0]).sum()), len(names), hashlib.sha256(",".join(names).encode()).hexdigest(), len(hit) > 0, spans


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = find_overlap(docs, table(spark, sf_dir, "benchmark"), drop=("text",))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


OP1_SQL = r"""
WITH d AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'), []) AS w FROM documents),
b AS (
  SELECT DISTINCT CAST(item_id AS VARCHAR) AS item_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ',
    'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[i:i+least(len(w), 10)-1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, greatest(len(w)-10, 0)+2)) AS i FROM b WHERE len(w) > 0)),
lens AS (SELECT DISTINCT n FROM bw),
dw AS (
  SELECT doc_id, n, i, array_to_string(w[i:i+n-1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w)-n+2)) AS i FROM d, lens WHERE len(w) >= n)),
hit AS (SELECT doc_id, dw.n, i, item_id FROM dw JOIN bw ON dw.n = bw.n AND dw.g = bw.g),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i+n)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(item_id, ',' ORDER BY item_id)) AS h
  FROM (SELECT DISTINCT doc_id, item_id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
  CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, coalesce(h, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN pos ON d.doc_id = pos.doc_id LEFT JOIN its ON d.doc_id = its.doc_id
"""
