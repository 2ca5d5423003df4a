"""Token-id files with a shared zstandard dictionary and random access to single documents.

A file holds a run of documents in ascending doc_id order (magic and all numbers little-endian):

    "DCIDZ1" | id width (1 byte: 2 or 4) | reserved (1) | sha256 of the dictionary (32)
    one zstd frame for each document: its ids, in that width
    index: doc_id (8 each) | null flags (1 each) | frame offset (8 each) | number of ids (8 each)
    footer: index offset (8) | documents (8) | "DCIDZ1\\0\\0"

The dictionary is trained on the serialized ids of a bounded sample of documents (SAMPLE_DOCS whole texts, chosen by a
hash of doc_id; only the size of the files depends on it), and lies beside the files under its hash. Rows are dealt to
files by ranges of doc_id, so file order is doc_id order. A file is written frame by frame under another name and then
moved, and read block by block, so neither end holds a file in memory, and a lost or repeated task does no harm. Null
texts are empty and have the end id alone. Rows of one doc_id are dealt by a hash of their texts, null doc_ids come first.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator
from contextlib import contextmanager
from itertools import chain

import numpy as np
import pyarrow as pa
import zstandard
from pyarrow import fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.llm.common import shared_dir, ship, some, steps, table, tidy
from driftcontrast.llm.tokens import word_ids

MAGIC = b"DCIDZ1"
END = 2
#: Documents that the dictionary is trained on, and its size.
SAMPLE_DOCS, DICT_BYTES = 1000, 65536
LEVEL = 3
#: Bytes of text that are encoded at once: distinct words are merged side by side.
STEP = 4 << 20
#: Text bytes that a file should hold: few enough for every core to have some files, never more than the second.
LEAST_BYTES, MOST_BYTES = 24 << 20, 256 << 20
#: Files of each core before files grow.
WAVES = 8
#: Bytes that a reader holds of a file, beside its index.
BLOCK = 4 << 20


class Writer:
    """Writes one file to a stream (anything with write), frame by frame."""

    def __init__(self, out, dictionary: bytes, width: int = 2):
        self.out, self.width, self.at = out, width, 0
        own = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        self.zstd = zstandard.ZstdCompressor(level=LEVEL, dict_data=own, write_checksum=False)
        self.index: list[tuple[int, int, int, int]] = []
        self.put(MAGIC + bytes([width, 0]) + hashlib.sha256(dictionary).digest())

    def put(self, data: bytes) -> None:
        self.out.write(data)
        self.at += len(data)

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.index.append((doc_id or 0, doc_id is None, self.at, len(ids)))
        self.put(self.zstd.compress(ids.astype(f"<u{self.width}").tobytes()))

    def close(self) -> None:
        ids, nulls, offsets, counts = np.array(self.index, np.int64).reshape(-1, 4).T
        end = self.at
        for x in (ids.astype("<i8"), nulls.astype("u1"), offsets.astype("<i8"), counts.astype("<i8")):
            self.put(x.tobytes())
        self.put(np.array([end, len(ids)], "<i8").tobytes() + MAGIC + b"\0\0")


class Reader:
    """Reads a file's index, and any document's ids by place or by doc_id. source: bytes, or a file that can be read anywhere."""

    def __init__(self, source: bytes | pa.NativeFile, dictionary: bytes):
        self.file = pa.BufferReader(source) if isinstance(source, bytes) else source
        size = self.file.size()
        head, foot = (self.file.read_at(n, at) for n, at in ((40, 0), (24, max(0, size - 24))))
        if head[:6] != MAGIC or foot[-8:-2] != MAGIC:
            raise ValueError("no token-id file")
        if head[8:40] != hashlib.sha256(dictionary).digest():
            raise ValueError("another dictionary")
        self.width = head[6]
        self.end, n = (int(x) for x in np.frombuffer(foot[:16], "<i8"))
        index = self.file.read_at(25 * n, self.end)
        self.doc_id = np.frombuffer(index, "<i8", n)
        self.null = np.frombuffer(index, "u1", n, 8 * n).astype(bool)
        self.offset = np.frombuffer(index, "<i8", n, 9 * n)
        self.count = np.frombuffer(index, "<i8", n, 17 * n)
        own = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        self.zstd = zstandard.ZstdDecompressor(dict_data=own)

    def opened(self, frame: bytes, k: int) -> np.ndarray:
        size = int(self.count[k]) * self.width
        return np.frombuffer(self.zstd.decompress(frame, max_output_size=size), f"<u{self.width}").astype("<u4")

    def blocks(self, size: int = BLOCK) -> Iterator[list[np.ndarray]]:
        """All documents' ids in order, some at a time."""
        ends = np.append(self.offset[1:], self.end)
        k = 0
        while k < len(ends):
            j = max(k + 1, int(np.searchsorted(ends, self.offset[k] + size, "right")))
            at = int(self.offset[k])
            data = memoryview(self.file.read_at(int(ends[j - 1]) - at, at))
            yield [self.opened(data[int(self.offset[i]) - at : int(ends[i]) - at], i) for i in range(k, j)]
            k = j

    def ids(self, k: int) -> np.ndarray:
        at = int(self.offset[k])
        stop = int(self.offset[k + 1]) if k + 1 < len(self.offset) else self.end
        return self.opened(self.file.read_at(stop - at, at), k)

    def find(self, doc_id: int) -> np.ndarray:
        known = ~self.null
        k = int(known.argmax()) + int(np.searchsorted(self.doc_id[known], doc_id)) if known.any() else len(self.doc_id)
        if k >= len(self.doc_id) or self.null[k] or self.doc_id[k] != doc_id:
            raise KeyError(doc_id)
        return self.ids(k)


def train(samples: list[bytes], size: int = DICT_BYTES) -> bytes:
    """A dictionary; empty where the samples are too few or too small to train one."""
    try:
        return zstandard.train_dictionary(min(size, max(256, sum(map(len, samples)) // 8)), samples, level=LEVEL).as_bytes()
    except zstandard.ZstdError:
        return b""


@contextmanager
def created(uri: str):
    """A stream to a file of the shared folder, which others see once it is whole."""
    system, path = pafs.FileSystem.from_uri(uri)
    temporary = f"{path}.{uuid.uuid4().hex}"
    with system.open_output_stream(temporary) as out:
        yield out
    system.move(temporary, path)


def sample_dictionary(docs: DataFrame) -> bytes:
    """Trains on SAMPLE_DOCS documents, chosen by a hash of doc_id over the whole table."""
    texts = [r.text or "" for r in some(docs, SAMPLE_DOCS, "doc_id", 3).select("text").collect()]  # at most SAMPLE_DOCS rows
    return train([np.frombuffer(x, "<u4").astype("<u2").tobytes() for x in word_ids().encode(texts) if x])


def file_count(size: int, cores: int) -> int:
    """Files for so many bytes of text: at least 24 MB each while there are few, at most 256 MB each."""
    return max(1, min(-(-size // LEAST_BYTES), max(WAVES * cores, -(-size // MOST_BYTES))))


def write_ids(docs: DataFrame, folder: str, end: int = END, width: int = 2) -> DataFrame:
    """Writes the files and the dictionary; returns one row for each file: shard, documents, ids."""
    spark = docs.sparkSession
    ship(spark)
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0]
    dictionary = sample_dictionary(docs)
    system, path = pafs.FileSystem.from_uri(folder)
    system.create_dir(path, recursive=True)
    with created(f"{folder}/{hashlib.sha256(dictionary).hexdigest()}.dict") as out:
        out.write(dictionary)
    files = file_count(size or 0, spark.sparkContext.defaultParallelism)
    names = ("shard", "documents", "ids")

    def run(batches):
        first = next(iter(batches), None)
        if first is None:
            return
        encoder, ids_ = word_ids(), 0
        shard = TaskContext.get().partitionId()
        with created(f"{folder}/part-{shard:08d}.idz") as out:
            writer = Writer(out, dictionary, width)
            for batch in chain([first], batches):
                for part in steps(batch, "text", STEP):
                    flat, at = encoder.encode_column(part.column("text"))
                    for doc_id, a, b in zip(part.column("doc_id").to_pylist(), at[:-1].tolist(), at[1:].tolist(), strict=True):
                        writer.add(doc_id, np.append(flat[a:b], np.uint32(end)))
                    ids_ += len(flat) + len(at) - 1
                tidy()
            writer.close()
        yield pa.RecordBatch.from_pydict(dict(zip(names, ([shard], [len(writer.index)], [ids_]), strict=True)), schema=pa.schema([(n, pa.int64()) for n in names]))

    dealt = docs.select("doc_id", "text").repartitionByRange(files, "doc_id", F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"))
    made = dealt.mapInArrow(run, "shard long, documents long, ids long").collect()  # one row for each file
    return spark.createDataFrame([tuple(r) for r in made], "shard long, documents long, ids long")


def read_ids(spark: SparkSession, folder: str, manifest: DataFrame) -> DataFrame:
    """Every document from the files: doc_id, start, n_tokens, ids_crc32. One task a file."""
    ship(spark)
    system, path = pafs.FileSystem.from_uri(folder)
    name = next(f.path for f in system.get_file_info(pafs.FileSelector(path)) if f.path.endswith(".dict"))
    with system.open_input_stream(name) as f:
        dictionary = f.read()
    rows = sorted((r.shard, r.ids) for r in manifest.collect())  # one row for each file, of 256 MB of text where there are many
    shards = np.array([s for s, _ in rows], np.int64)
    ids = np.array([n for _, n in rows], np.int64)
    before = np.cumsum(ids) - ids

    def run(batches):
        for batch in batches:
            for k in batch.column("id").to_pylist():
                system, path = pafs.FileSystem.from_uri(f"{folder}/part-{shards[k]:08d}.idz")
                with system.open_input_file(path) as f:
                    reader = Reader(f, dictionary)
                    start, at = before[k] + np.cumsum(reader.count) - reader.count, 0
                    for block in reader.blocks():
                        here = slice(at, at + len(block))
                        crc = np.fromiter((zlib.crc32(x.tobytes()) for x in block), np.int64, len(block))
                        own = (pa.array(reader.doc_id[here], mask=reader.null[here]), *map(pa.array, (start[here], reader.count[here], crc)))
                        yield pa.RecordBatch.from_arrays(list(own), ["doc_id", "start", "n_tokens", "ids_crc32"])
                        at += len(block)
                tidy()

    return spark.range(0, len(rows), 1, max(1, len(rows))).mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def op9_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    folder = shared_dir(spark, "token-ids")
    return read_ids(spark, folder, write_ids(docs, folder))
