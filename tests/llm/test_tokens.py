import io
import random
import zlib

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from driftcontrast.llm import idfiles, packing
from driftcontrast.llm.common import shared_dir
from driftcontrast.llm.tokens import word_ids

ALPHABET = "aAbeghinrstz éÉßñçüİΣς'’s.,!?-_09<|>\n\t\x1c ​́漢\U0001f600"


def whole(text):
    return np.array(word_ids().library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


@settings(max_examples=400, deadline=None)
@given(st.text(ALPHABET, max_size=40))
def test_words_apart_are_the_text_as_a_whole(text):
    assert word_ids().encode([text]) == [whole(text)]


def test_special_tokens_and_odd_words():
    for t in ("a<|endoftext|>b, <|startoftext|>.", "don't I'LL we've", "aaaaaaaa aaa AAA.", "x,y., z..", ""):
        assert word_ids().encode([t]) == [whole(t)]


def test_every_plain_letter_and_sign():
    letters = [chr(c) for c in range(0x21, 0x250)]
    texts = [f"a{x}b {x} {x}{x}. x{x}!? {x}A{x}" for x in letters] + [f"word{a}{b}" for a in "!.,;:-_/\\\"'" for b in "!.,*'<|"]
    assert word_ids().encode(texts) == [whole(t) for t in texts]
    words = [f"{a}{b}{c}{d}" for a in "thesW" for b in "aeiuo" for c in "nrstl" for d in ("", "ing", "ation,", "é", "###")]
    assert word_ids().encode([" ".join(words)]) == [whole(" ".join(words))]


def test_columns_of_any_slice():
    texts = ["one two", None, "", " a  b ", "three", None]
    for a in range(6):
        column = pa.array(texts).slice(a)
        ids, at = word_ids().encode_column(column)
        assert [ids[x:y].tobytes() for x, y in zip(at, at[1:], strict=False)] == [whole(t or "") for t in texts[a:]]


def brute_pack_check(rows, size):
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for own in by.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= size
    return len(by)


def plain_best_fit(lengths, size):
    """Best fit decreasing, piece by piece."""
    rooms = []
    for n in sorted(lengths, reverse=True):
        fit = [r for r in rooms if r >= n]
        if fit:
            rooms.remove(min(fit))
        rooms.append((min(fit) if fit else size) - n)
    return len(rooms)


def test_pieces_and_packing(spark, docs_of):
    rng = random.Random(2)
    texts = [" ".join(rng.choice("the of and to in a is that it was".split()) for _ in range(rng.choice([0, 3, 30, 200, 700, 2047, 2048, 5000]))) for _ in range(120)] + [None, "", "word"]
    cut = packing.pieces(docs_of(texts), keep_ids=True).cache()
    for k, t in enumerate(texts):
        ids = np.frombuffer(whole(t or ""), "<u4").tolist() + [0]
        own = sorted((r for r in cut.where(f"doc_id = {k}").collect()), key=lambda r: r.piece) if k % 10 == 0 or not t else None
        if own is not None:
            assert [r.start for r in own] == list(range(0, len(ids), 2048))
            assert np.frombuffer(b"".join(r.ids for r in own), "<u4").tolist() == ids
            assert all(r.ids_crc32 == zlib.crc32(r.ids) for r in own)
    rows = packing.pack(cut.drop("ids"), group_rows=10).collect()
    assert len(rows) == cut.count()
    used = brute_pack_check(rows, 2048)
    assert used <= plain_best_fit([r.length for r in rows], 2048)


def test_plans_hold_the_histogram_exactly():
    rng = random.Random(9)
    for _ in range(15):
        size = rng.choice([16, 64, 257])
        histogram = {n: rng.randint(1, 500) for n in rng.sample(range(1, size + 1), rng.randint(1, 12))}
        groups = packing.plan(histogram, size)
        seen = {}
        for p, count in groups:
            assert sum(n * m for n, m in p) <= size
            for n, m in p:
                seen[n] = seen.get(n, 0) + m * count
        assert seen == histogram
        pieces = [n for n, c in histogram.items() for _ in range(c)]
        assert sum(c for _, c in groups) <= plain_best_fit(pieces, size)
    assert packing.plan({}) == []
    many = {n: rng.randint(1, 30) for n in rng.sample(range(100, 2049), 200)}
    assert sum(c for _, c in packing.plan(many)) <= plain_best_fit([n for n, c in many.items() for _ in range(c)], 2048)
    assert sum(c for _, c in packing.plan({1024: 1000, 512: 3, 2048: 5})) == 506


def test_files_round_trip_in_order(spark, docs_of):
    texts = [(k * 7 % 40, f"text number {k} " * (k + 1)) for k in range(40)] + [(100, None), (101, ""), (50, "same"), (50, "same"), (60, "long word " * 300_000)]
    docs = docs_of(texts)
    folder = shared_dir(spark, "test-ids")
    manifest = idfiles.write_ids(docs, folder)
    got = sorted(idfiles.read_ids(spark, folder, manifest).collect(), key=lambda r: r.start)
    assert [r.doc_id for r in got] == sorted(i for i, _ in texts)
    at = 0
    known = dict(texts)
    for r in got:
        ids = np.frombuffer(whole(known[r.doc_id] or ""), "<u4").tolist() + [2]
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        at += len(ids)


def test_one_document_of_a_file():
    samples = [np.arange(k, k + 200, dtype="<u2").tobytes() for k in range(300)]
    dictionary = idfiles.train(samples)
    out = io.BytesIO()
    writer = idfiles.Writer(out, dictionary)
    for k in (None, 3, 9, 12):
        writer.add(k, np.arange(k or 0, 50))
    writer.close()
    reader = idfiles.Reader(out.getvalue(), dictionary)
    for size in (1, 60, 1 << 20):
        assert [x.tolist() for b in reader.blocks(size) for x in b] == [list(range(k, 50)) for k in (0, 3, 9, 12)]
    assert reader.find(9).tolist() == list(range(9, 50))
    for wrong in (4, 0, 13):
        try:
            reader.find(wrong)
        except KeyError:
            continue
        raise AssertionError(wrong)
    try:
        idfiles.Reader(out.getvalue(), b"other")
    except ValueError:
        pass
    else:
        raise AssertionError("a foreign dictionary was taken")
    assert idfiles.train([]) == b""


def test_rows_without_doc_id_and_repeated_rows(spark, docs_of):
    docs = docs_of([(None, "a b"), (None, None), (4, "c"), (4, "c"), (4, "d")], "shard string").withColumnRenamed("shard", "n")
    folder = shared_dir(spark, "test-odd")
    got = sorted(idfiles.read_ids(spark, folder, idfiles.write_ids(docs, folder)).collect(), key=lambda r: r.start)
    assert [(r.doc_id, r.n_tokens) for r in got][:2] in ([(None, 3), (None, 1)], [(None, 1), (None, 3)]) and [r.doc_id for r in got][2:] == [4, 4, 4]
    packed = packing.pack(packing.pieces(docs)).collect()
    assert sorted((r.doc_id or -1, r.length) for r in packed) == [(-1, 1), (-1, 3), (4, 2), (4, 2), (4, 2)]
    assert brute_pack_check(packed, 2048) == 1


def test_files_are_few_and_bounded():
    gb = 1 << 30
    assert idfiles.file_count(0, 8) == 1 and idfiles.file_count(gb, 8) == 43
    assert idfiles.file_count(100 * gb, 8) == 400 and idfiles.file_count(100 * gb, 4000) == 4267
    assert idfiles.file_count(100_000 * gb, 4000) == 400_000


def test_empty_table(spark, docs_of):
    none = docs_of(["x"]).limit(0)
    folder = shared_dir(spark, "test-none")
    assert idfiles.write_ids(none, folder).count() == 0
    assert packing.pack(packing.pieces(none)).count() == 0
