import hashlib
import random
import re

import pytest

from driftcontrast.llm import substrings


def brute(rows, size):
    w = {i: re.findall(r"[^\x20\x09-\x0D]+", t or "") for i, t in rows}
    seen, gone = set(), {i: set() for i in w}
    for i in sorted(w):
        for k in range(len(w[i]) - size + 1):
            g = tuple(w[i][k : k + size])
            if g in seen:
                gone[i] |= set(range(k, k + size))
            seen.add(g)
    return {i: (len(w[i]), len(gone[i]), hashlib.sha256(" ".join(x for k, x in enumerate(w[i]) if k not in gone[i]).encode()).hexdigest()) for i in w}


def corpus(seed):
    rng = random.Random(seed)
    vocab = [f"wörd{k}" for k in range(500)]
    text = lambda n: [rng.choice(vocab) for _ in range(n)]
    passages = [text(rng.randint(15, 80)) for _ in range(5)]
    rows = []
    for k in range(60):
        w = text(rng.randint(0, 60))
        for _ in range(rng.choice([0, 1, 2])):
            w += rng.choice(passages)
        rows.append((k * 3 % 61, (" " if k % 2 else "\n").join(w + text(rng.randint(0, 30)))))
    return rows + [(100, None), (101, ""), (102, "\t \n"), (103, " ".join(["x"] * 70)), (104, " ".join(["x"] * 25))]


@pytest.mark.parametrize("how", [{}, {"group_bytes": 500, "bucket_rows": 50}])
def test_against_brute_force(docs_of, how):
    rows = corpus(1)
    got = {r.doc_id: r for r in substrings.remove_repeats(docs_of(rows, "n_words string"), **how).collect()}
    for i, want in brute(rows, 20).items():
        assert (got[i].n_words, got[i].n_removed, got[i].kept_sha256) == want, i


def test_other_lengths(docs_of):
    rows = corpus(2)
    for size in (7, 10, 40):
        got = {r.doc_id: r for r in substrings.remove_repeats(docs_of(rows), size, 900, 100).collect()}
        assert {i: (r.n_words, r.n_removed, r.kept_sha256) for i, r in got.items()} == brute(rows, size)


def test_untouched_texts_and_other_columns_stay(docs_of):
    rows = [(1, "a  b\n" + " ".join(map(str, range(30)))), (2, " ".join(map(str, range(30))) + " end")]
    got = {r.doc_id: r for r in substrings.remove_repeats(docs_of(rows)).collect()}
    assert got[1].text == rows[0][1] and got[2].text == "end" and got[2].source == "s"


def test_empty_table(docs_of):
    assert substrings.remove_repeats(docs_of(["x"]).limit(0)).count() == 0


def test_levels():
    assert substrings.lengths(20) == [5, 10, 20] and substrings.lengths(7) == [7] and substrings.lengths(40) == [5, 10, 20, 40]
