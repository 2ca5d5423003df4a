"""Best-fit packing: patterns of few lengths, repeat counts by non-negative least squares, best fit for the rest.

Everything is planned on the histogram of piece lengths, which has at most 2,048 bins whatever the corpus. A plan is a
list of patterns (runs of equal lengths that share a sequence) and how often each is repeated; it tells the k-th piece
of a length its sequence and offset by arithmetic, so pieces are only numbered within their length. That numbering is
done in salted groups, since one length may hold a third of all pieces.

Null texts are empty; each document ends with id 0, so every document has a piece. Only documents longer than a
sequence are cut. Repeated rows are packed as often as they occur.
"""

from __future__ import annotations

import heapq
import zlib
from bisect import bisect_left, insort
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftcontrast.llm.common import ship, steps, table, tidy, written
from driftcontrast.llm.tokens import word_ids

LENGTH = 2048
END = 0
#: Patterns that the fit may choose from, and sweeps of the fit.
PATTERNS = 6000
SWEEPS = 60
#: Bytes of text that are encoded at once: distinct words are merged side by side.
STEP = 4 << 20
#: Parts of a sequence that a pattern may leave empty, tried one after another.
ROOMS = (2049, 512, 128, 32)
#: Room (as parts of a sequence) beyond which sequences are packed again.
REPACK = (4, 8, 16, 32, 64, 128, 512, 2049)
#: Rows of one length that one task should number.
GROUP_ROWS = 100_000

Pattern = tuple[tuple[int, int], ...]  # (length, how many of it), longest first


def pieces(docs: DataFrame, length: int = LENGTH, end: int = END, keep_ids: bool = False, step: int = STEP) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids as little-endian 32-bit numbers) of every document.

    step bounds a worker's memory: the bytes of text that it encodes at once.
    """
    fields = [T.StructField("doc_id", docs.schema["doc_id"].dataType)]
    fields += [T.StructField(n, t) for n, t in (("piece", T.IntegerType()), ("start", T.LongType()), ("length", T.LongType()), ("ids_crc32", T.LongType()))]
    schema = T.StructType(fields + [T.StructField("ids", T.BinaryType())] * keep_ids)

    def run(batches):
        encoder = word_ids()
        for batch in batches:
            for part in steps(batch, "text", step):
                flat, at = encoder.encode_column(part.column("text"))
                size = np.diff(at) + 1
                # Each document's ids and its end id, one document after another.
                first = np.cumsum(size) - size
                ids = np.full(int(size.sum()), end, "<u4")
                ids[np.arange(len(flat)) + np.repeat(np.arange(len(size)), size - 1)] = flat
                count = -(-size // length)
                own = np.repeat(np.arange(len(size)), count)
                piece = np.arange(len(own)) - np.repeat(np.cumsum(count) - count, count)
                start = piece * length
                long = np.minimum(length, size[own] - start)
                data, begin = memoryview(ids).cast("B"), (first[own] + start) * 4
                raw = [data[a : a + n] for a, n in zip(begin.tolist(), (long * 4).tolist(), strict=True)]
                crc = np.fromiter(map(zlib.crc32, raw), np.int64, len(raw))
                columns = [part.column("doc_id").take(pa.array(own)), *(pa.array(x) for x in (piece.astype(np.int32), start, long, crc))]
                yield pa.RecordBatch.from_arrays(columns + [pa.array(map(bytes, raw), pa.binary())] * keep_ids, schema.names)
            tidy()

    ship(docs.sparkSession)
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def patterns(lengths: list[int], size: int, spread: bool, most: int = PATTERNS) -> list[Pattern]:
    """Up to four lengths that fill a sequence, or leave the least: for each longest length the best next ones in turn,
    and (spread) next ones from all over the shorter lengths. Longest first."""
    have = sorted(lengths)

    def best(room: int, under: int) -> int | None:
        i = bisect_left(have, min(room, under) + 1) - 1
        return have[i] if i >= 0 else None

    found: set[Pattern] = set()

    def add(*parts: int) -> None:
        count = defaultdict(int)
        for p in parts:
            count[p] += 1
        found.add(tuple(sorted(count.items(), reverse=True)))

    for n in have:
        chain = [n]
        while len(chain) < 4 and (b := best(size - sum(chain), chain[-1])):
            chain.append(b)
        add(*chain)
    each = (most - len(found)) // max(1, len(have)) // 2 if spread else 0
    for n in have:
        tops = bisect_left(have, min(size - n, n) + 1)
        for i in np.unique(np.linspace(0, tops - 1, max(2, each)).astype(int)) if tops and each else []:
            b = have[i]
            if c := best(size - n - b, b):
                add(n, b, c)
                if d := best(size - n - b - c, c):
                    add(n, b, c, d)
    return sorted(found, key=lambda p: (-p[0][0], sum(a * b for a, b in p)))


def fit(histogram: dict[int, int], choice: list[Pattern], size: int, sweeps: int = SWEEPS) -> list[float]:
    """Repeat counts >= 0 whose use of lengths is nearest to the histogram, by coordinate descent.

    A bin's error is weighed by its length, since what is left over long pieces costs most.
    """
    left = {n: float(c) for n, c in histogram.items()}
    weight = {n: n / size for n in histogram}
    norm = [sum(weight[n] * m * m for n, m in p) for p in choice]
    x = [0.0] * len(choice)
    for _ in range(sweeps):
        moved = 0.0
        for j, p in enumerate(choice):
            step = max(-x[j], sum(weight[n] * m * left[n] for n, m in p) / norm[j])
            if step:
                x[j] += step
                moved = max(moved, abs(step))
                for n, m in p:
                    left[n] -= m * step
        if moved < 0.5:
            break
    return x


def best_fit(left: dict[int, int], groups: list[tuple[Pattern, int]], size: int) -> list[tuple[Pattern, int]]:
    """Best fit, longest first, of what is left; into the room of the given groups first. On counts, not pieces."""
    rooms: list[int] = []
    open_: dict[int, list[tuple[Pattern, int]]] = defaultdict(list)

    def put(p: Pattern, count: int) -> None:
        room = size - sum(n * m for n, m in p)
        if not open_[room]:
            insort(rooms, room)
        open_[room].append((p, count))

    for p, count in groups:
        put(p, count)
    for n in sorted(left, reverse=True):
        c = left[n]
        while c:
            i = bisect_left(rooms, n)
            if i == len(rooms):
                q = size // n
                full, rest = divmod(c, q)
                if full:
                    put(((n, q),), full)
                if rest:
                    put(((n, rest),), 1)
                break
            room = rooms[i]
            p, count = open_[room].pop()
            if not open_[room]:
                rooms.pop(i)
            q = room // n
            full = min(count, c // q)
            rest = c - full * q if full < count else 0
            rest = min(rest, q - 1) if q > 1 else 0
            if full:
                put((*p, (n, q)), full)
            if rest:
                put((*p, (n, rest)), 1)
            if (same := count - full - (rest > 0)) > 0:
                put(p, same)
            c -= full * q + rest
    return [g for own in open_.values() for g in own]


def plan(histogram: dict[int, int], size: int = LENGTH) -> list[tuple[Pattern, int]]:
    """Patterns and how often each is used; together they hold exactly the histogram.

    Which patterns there are to choose from and how much room they may leave is tried in a few steps, and the plan of
    fewest sequences is taken.
    """
    if not histogram:
        return []
    tried = [best_fit(histogram, [], size)]  # no plan may be worse than this
    for spread in (False, True):
        every = patterns(list(histogram), size, spread)
        for room in sorted({size // part for part in ROOMS}):
            choice = [p for p in every if size - sum(n * m for n, m in p) <= room]
            tried.append(_plan(histogram, choice, size))
    return min(tried, key=lambda groups: sum(count for _, count in groups))


def _plan(histogram: dict[int, int], choice: list[Pattern], size: int) -> list[tuple[Pattern, int]]:
    """The plan with a choice of patterns: repeat counts rounded, then best fit of what is left."""
    want = fit(histogram, choice, size)
    left, taken = dict(histogram), []
    # Most used first; counts are never beyond what is left.
    heap = [(-x, j) for j, x in enumerate(want) if x >= 0.5]
    heapq.heapify(heap)
    while heap:
        x, j = heapq.heappop(heap)
        count = min([round(-x), *(left[n] // m for n, m in choice[j])])
        if count:
            taken.append((choice[j], count))
            for n, m in choice[j]:
                left[n] -= m * count
    groups = best_fit({n: c for n, c in left.items() if c}, taken, size)
    # Sequences that are left with room are taken apart and packed again, which may fill others better.
    best = groups
    for part in REPACK:
        keep, loose = [], defaultdict(int)
        for p, count in best:
            if size - sum(n * m for n, m in p) > size // part:
                for n, m in p:
                    loose[n] += m * count
            else:
                keep.append((p, count))
        again = best_fit(dict(loose), keep, size)
        if sum(c for _, c in again) < sum(c for _, c in best):
            best = again
    return best


def placements(groups: list[tuple[Pattern, int]]) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, end rank, repeats, first sequence, offset) for each run of each pattern."""
    used: dict[int, int] = defaultdict(int)
    out, base = [], 0
    for p, count in groups:
        at = 0
        for n, m in p:
            out.append((n, used[n], used[n] + m * count, count, base, at))
            used[n] += m * count
            at += n * m
        base += count
    return out


def pack(cut: DataFrame, size: int = LENGTH, group_rows: int = GROUP_ROWS) -> DataFrame:
    """cut (from pieces(), written) with sequence_id and offset."""
    histogram = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most 2,048
    salts = max(16, -(-sum(histogram.values()) // group_rows))
    keyed = cut.withColumn("_salt", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(salts)))
    counts = keyed.groupBy("length", "_salt").agg(F.count("*").alias("_rows"))
    until = W.partitionBy("length").orderBy("_salt").rowsBetween(W.unboundedPreceding, -1)
    before = counts.select("length", "_salt", F.coalesce(F.sum("_rows").over(until), F.lit(0)).alias("_before"))
    inside = F.row_number().over(W.partitionBy("length", "_salt").orderBy("doc_id", "piece", "ids_crc32"))
    ranked = keyed.withColumn("_in", inside).join(before, ["length", "_salt"]).withColumn("_rank", F.col("_before") + F.col("_in") - 1)
    rows = placements(plan(histogram, size))  # bounded by the number of lengths, not of pieces
    names = ("_n", "_a", "_b", "_repeats", "_base", "_at")
    spec = cut.sparkSession.createDataFrame(rows, ", ".join(f"{c} bigint" for c in names))
    here = (F.col("length") == F.col("_n")) & (F.col("_rank") >= F.col("_a")) & (F.col("_rank") < F.col("_b"))
    return (
        ranked.join(F.broadcast(spec), here)
        .withColumn("sequence_id", F.col("_base") + F.pmod(F.col("_rank") - F.col("_a"), F.col("_repeats")))
        .withColumn("offset", F.col("_at") + F.expr("(_rank - _a) div _repeats") * F.col("length"))
        .drop("_salt", "_in", "_before", "_rank", *names)
    )


def op7_pack(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = written(pieces(table(spark, sf_dir, "documents")), "pieces")
    return pack(cut).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
