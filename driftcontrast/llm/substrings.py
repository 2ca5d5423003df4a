"""Substring dedup by level-wise doubling.

Windows of a short length are looked at first; only where both halves of a window of twice the length are repeated is
that window looked at, and so on up to the length asked for. So each exchange but the first holds little more than
what is really repeated.

Documents are dealt into groups by a hash of doc_id (a few MB of text each), and that one exchange is read by every
level. A group sends each distinct window hash once, however often it holds it, to the hash's bucket (packed, as 32-bit
fingerprints, before the last level; 96-bit hashes with the first place at the last), and gets one bit back for it:
repeated elsewhere, or, at the last level, first of all. What a fingerprint lets through by chance the next level stops.
A very common passage is therefore a single entry for each group, and no task holds more than a bucket or a group.

Null and empty texts have no words. Earlier means smaller doc_id (null before all), then earlier start; rows that share
a doc_id count in the order of their texts.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftcontrast.llm.common import ship, table, tidy
from driftcontrast.llm.hashing import Words, windows

WINDOW = 20
#: The shortest length that levels start from.
LEAST = 5
GROUP_BYTES = 2 << 20
#: Fingerprints that one bucket should hold.
BUCKET_ROWS = 1 << 20

_MAIL = "send long, g long, blob binary"
_FIRST = np.dtype([("a", "<u8"), ("b", "<u4"), ("doc", "<i8"), ("at", "<u4")])
_NULL = -(1 << 63)


def lengths(window: int) -> list[int]:
    out = [window]
    while out[0] % 2 == 0 and out[0] // 2 >= LEAST:
        out.insert(0, out[0] // 2)
    return out


class Group:
    """The documents of a group, in order, and what is known about their windows."""

    def __init__(self, docs: pa.Table, levels: list[int], buckets: int):
        ids = [_NULL if x is None else x for x in docs.column("doc_id").to_pylist()]
        texts = docs.column("text").cast(pa.binary()).to_pylist()
        self.order = sorted(range(len(ids)), key=lambda i: (ids[i], texts[i] or b""))
        self.ids = np.array([ids[i] for i in self.order], np.int64)
        self.texts = [texts[i] for i in self.order]
        self.words, self.levels, self.bits = Words(self.texts), levels, buckets.bit_length() - 1
        self.hash = self.words.hashes()

    def keys(self, level: int, sent: np.ndarray, second: bool = False) -> np.ndarray:
        return windows(self.hash, self.levels[level], second)[sent]

    def bucket(self, key: np.ndarray) -> np.ndarray:
        return (key >> np.uint64(64 - self.bits)).astype(np.int64) if self.bits else np.zeros(len(key), np.int64)

    def short(self, level: int, sent: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Distinct bucket and fingerprint pairs of the windows sent, which one each has, and how many have it."""
        key = self.keys(level, sent)
        pair = self.bucket(key).astype(np.uint64) << np.uint64(32) | key & np.uint64(0xFFFFFFFF)
        return np.unique(pair, return_inverse=True, return_counts=True)

    def full(self, sent: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """At the last level: the order of the windows sent by hash and place, where each new hash begins, and the hashes."""
        last = len(self.levels) - 1
        both = np.stack([self.keys(last, sent), self.keys(last, sent, True) >> np.uint64(32)], 1)
        order = np.lexsort((np.arange(len(sent)), both[:, 1], both[:, 0]))
        row = both[order]
        new = np.ones(len(row), bool)
        new[1:] = (row[1:] != row[:-1]).any(1)
        return order, new, row[new]

    def parts(self, bucket: np.ndarray) -> list[tuple[int, int, int]]:
        """(bucket, begin, end) of a sorted array of buckets."""
        cut = np.flatnonzero(np.diff(bucket, prepend=-1))
        return [(int(bucket[a]), int(a), int(b)) for a, b in zip(cut, [*cut[1:], len(bucket)], strict=True)]

    def letters(self, level: int, sent: np.ndarray) -> list[tuple[int, bytes]]:
        """What goes to each bucket about the windows sent."""
        if not len(sent):
            return []
        if level < len(self.levels) - 1:
            pair, _, _ = self.short(level, sent)
            low = (pair & np.uint64(0xFFFFFFFF)).astype("<u4")
            return [(k, low[a:b].tobytes()) for k, a, b in self.parts((pair >> np.uint64(32)).astype(np.int64))]
        order, new, row = self.full(sent)
        at = sent[order[new]]
        out = np.empty(len(row), _FIRST)
        out["a"], out["b"] = row.T
        out["doc"] = self.ids[self.words.text[at]]
        out["at"] = at - self.words.first[self.words.text[at]]
        return [(k, out[a:b].tobytes()) for k, a, b in self.parts(self.bucket(row[:, 0]))]

    def bits_back(self, bucket: np.ndarray, answers: dict[int, bytes]) -> np.ndarray:
        """One flag for each entry, from the answers of the buckets; none came where all are 0."""
        out = np.zeros(len(bucket), bool)
        for k, a, b in self.parts(bucket):
            if k in answers:
                out[a:b] = np.unpackbits(np.frombuffer(answers[k], np.uint8), count=b - a).astype(bool)
        return out

    def sent(self, level: int, state: bytes | None) -> np.ndarray:
        """The windows of a level that were asked about: all at the first, else those of the state."""
        if level == 0:
            return np.flatnonzero(self.words.fits(self.levels[0]))
        if state is None:
            return np.zeros(0, np.int64)
        return np.flatnonzero(np.unpackbits(np.frombuffer(state, np.uint8), count=len(self.words)))

    def repeated(self, level: int, sent: np.ndarray, answers: dict[int, bytes]) -> np.ndarray:
        """Which windows are repeated somewhere, as a flag for each word."""
        out = np.zeros(len(self.words), bool)
        if len(sent):
            pair, own, count = self.short(level, sent)
            back = self.bits_back((pair >> np.uint64(32)).astype(np.int64), answers)
            out[sent] = (back | (count > 1))[own]
        return out

    def doubled(self, level: int, repeated: np.ndarray) -> np.ndarray:
        """The windows of the next level whose halves are both repeated."""
        half = self.levels[level]
        if len(repeated) <= half:
            return np.zeros(0, np.int64)
        both = np.zeros(len(repeated), bool)
        both[:-half] = repeated[:-half] & repeated[half:]
        return np.flatnonzero(both & self.words.fits(2 * half))

    def covered(self, sent: np.ndarray, answers: dict[int, bytes]) -> np.ndarray:
        """A flag for each word that a window with an earlier twin covers."""
        n, size = len(self.words), self.levels[-1]
        if not len(sent):
            return np.zeros(n, bool)
        order, new, row = self.full(sent)
        first = self.bits_back(self.bucket(row[:, 0]), answers)
        later = np.ones(len(sent), bool)
        later[order[new]] = ~first
        edge = np.zeros(n + 1, np.int64)
        at = sent[later]
        np.add.at(edge, at, 1)
        np.add.at(edge, at + size, -1)
        return np.cumsum(edge)[:-1] > 0


def answer_short(letters: pa.Table) -> list[tuple[int, bytes]]:
    """For each group: which of its fingerprints another group has too."""
    groups, blobs = letters.column("g").to_pylist(), letters.column("blob").to_pylist()
    parts = [np.frombuffer(b, "<u4") for b in blobs]
    every = np.sort(np.concatenate(parts))
    twice = np.unique(every[1:][every[1:] == every[:-1]])
    if not len(twice):
        return []
    out = []
    for g, part in zip(groups, parts, strict=True):
        at = np.minimum(np.searchsorted(twice, part), len(twice) - 1)
        flags = twice[at] == part
        if flags.any():
            out.append((g, np.packbits(flags).tobytes()))
    return out


def answer_first(letters: pa.Table) -> list[tuple[int, bytes]]:
    """For each group: which of its windows are the first of their kind."""
    groups, blobs = letters.column("g").to_pylist(), letters.column("blob").to_pylist()
    parts = [np.frombuffer(b, _FIRST) for b in blobs]
    every = np.concatenate(parts)
    order = np.lexsort((every["at"], every["doc"], every["b"], every["a"]))
    row = every[order]
    new = np.ones(len(row), bool)
    new[1:] = (row["a"][1:] != row["a"][:-1]) | (row["b"][1:] != row["b"][:-1])
    first = np.zeros(len(row), bool)
    first[order[new]] = True
    ends = np.cumsum([len(p) for p in parts])
    flags = np.split(first, ends[:-1])
    return [(g, np.packbits(f).tobytes()) for g, f in zip(groups, flags, strict=True) if f.any()]


def mail(rows: list[tuple[int, int, bytes]]) -> pa.Table:
    send, g, blob = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.table({"send": pa.array(send, pa.int64()), "g": pa.array(g, pa.int64()), "blob": pa.array(blob, pa.binary())})


def post(rows: pa.Table) -> tuple[bytes | None, dict[int, bytes]]:
    """A group's state and the buckets' answers."""
    found = dict(zip(rows.column("send").to_pylist(), rows.column("blob").to_pylist(), strict=True))
    return found.pop(-1, None), found


def remove_repeats(docs: DataFrame, window: int = WINDOW, group_bytes: int = GROUP_BYTES, bucket_rows: int = BUCKET_ROWS, keep_text: bool = True) -> DataFrame:
    """docs with n_words, n_removed, kept_sha256 and (keep_text) text replaced by the kept words, joined by a space.

    A text from which nothing is removed stays as it is. Without keep_text, text and all other columns but doc_id go.
    """
    spark = docs.sparkSession
    ship(spark)
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = max(1, -(-total // group_bytes))
    buckets = 1 << max(0, (total // 6 // bucket_rows).bit_length())
    levels = lengths(window)
    last = len(levels) - 1
    made = [T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType())]
    names = {f.name for f in made} | {"_g"}
    own = [f for f in docs.schema.fields if f.name not in names] if keep_text else [docs.schema["doc_id"]]
    schema = T.StructType(own + made)
    keep = [f.name for f in own]
    dealt = docs.select(*dict.fromkeys([*keep, "doc_id", "text"]), F.pmod(F.xxhash64("doc_id"), F.lit(groups)).alias("_g"))

    def ask(group: Group, g: int, level: int, sent: np.ndarray) -> pa.Table:
        rows = [(k, g, blob) for k, blob in group.letters(level, sent)]
        if level and len(sent):
            state = np.zeros(len(group.words), bool)
            state[sent] = True
            rows.append((buckets + g, g, np.packbits(state).tobytes()))
        return mail(rows)

    def begin(part: pa.Table) -> pa.Table:
        group = Group(part, levels, buckets)
        out = ask(group, part.column("_g")[0].as_py(), 0, group.sent(0, None))
        tidy()
        return out

    def answering(level: int):
        def answer(letters: pa.Table) -> pa.Table:
            send = letters.column("send")[0].as_py()
            if send >= buckets:  # a group's state, on its way to the next level
                return mail([(-1, g, b) for g, b in zip(letters.column("g").to_pylist(), letters.column("blob").to_pylist(), strict=True)])
            return mail([(send, g, b) for g, b in (answer_first if level == last else answer_short)(letters)])

        return answer

    def extending(level: int):
        def extend(part: pa.Table, back: pa.Table) -> pa.Table:
            state, answers = post(back)
            if not part.num_rows or (level > 1 and state is None):  # no candidate survived
                return mail([])
            group = Group(part, levels, buckets)
            sent = group.sent(level - 1, state)
            return ask(group, part.column("_g")[0].as_py(), level, group.doubled(level - 1, group.repeated(level - 1, sent, answers)))

        return extend

    def finish(part: pa.Table, back: pa.Table) -> pa.Table:
        state, answers = post(back)
        group = Group(part, levels, buckets)
        gone = group.covered(group.sent(last, state), answers)
        w = group.words
        lost = np.bincount(w.text[gone], minlength=len(group.texts)) if len(group.texts) else np.zeros(0, np.int64)
        digests, texts = [], []
        for k, n in enumerate(w.count):
            a, b = int(w.first[k]), int(w.first[k] + n)
            at = np.arange(a, b)[~gone[a:b]]
            kept = b" ".join([w.raw[i:j] for i, j in zip(w.begin[at].tolist(), w.end[at].tolist(), strict=True)])
            digests.append(hashlib.sha256(kept).hexdigest())
            texts.append(kept if lost[k] else group.texts[k])
        order = pa.array(group.order, pa.int64())
        columns = [part.column(c).take(order) for c in keep]
        if keep_text:
            columns[keep.index("text")] = pa.array(texts, pa.binary()).cast(pa.string())
        tidy()
        return pa.table(dict(zip(schema.names, [*columns, pa.array(w.count), pa.array(lost), pa.array(digests)], strict=True)))

    letters = dealt.groupBy("_g").applyInArrow(begin, _MAIL)
    for level in range(last + 1):
        back = letters.groupBy("send").applyInArrow(answering(level), _MAIL)
        both = dealt.groupBy("_g").cogroup(back.withColumn("_g", F.col("g")).groupBy("_g"))
        if level < last:
            letters = both.applyInArrow(extending(level + 1), _MAIL)
    return both.applyInArrow(finish, schema)


def op10_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return remove_repeats(docs, keep_text=False).select("doc_id", "n_words", "n_removed", "kept_sha256")


OP10_SQL = r"""
WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
g AS (SELECT doc_id, i, array_to_string(w[i:i+19], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, len(w)-18)) AS i FROM d WHERE len(w) >= 20)),
r AS (SELECT doc_id, i, row_number() OVER (PARTITION BY s ORDER BY doc_id, i) AS k FROM g),
gone AS (SELECT DISTINCT doc_id, unnest(range(i, i+20)) AS p FROM r WHERE k > 1),
lost AS (SELECT doc_id, list(p) AS ps, count(*) AS n FROM gone GROUP BY doc_id),
u AS (SELECT doc_id, unnest(w) AS x, unnest(range(1, len(w)+1)) AS p FROM d),
kept AS (SELECT u.doc_id, string_agg(x, ' ' ORDER BY p) AS t FROM u ANTI JOIN gone ON u.doc_id = gone.doc_id AND u.p = gone.p GROUP BY u.doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM d LEFT JOIN lost ON d.doc_id = lost.doc_id LEFT JOIN kept ON d.doc_id = kept.doc_id
"""
