import random

import pytest

from driftcontrast.llm import neardup
from driftcontrast.llm.components import components


def words(t):
    import re

    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    return re.findall(r"[^\x20\x09-\x0D]+", t)


def shingles(t):
    w = words(t)
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def brute(rows):
    sets = {i: shingles(t) for i, t in rows}
    parent = {i: i for i in sets}

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            n = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * n >= 75 * (len(sets[a]) + len(sets[b]) - n):
                x, y = top(a), top(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), top(i)) for i in ids}


def corpus(seed=1, n=60):
    rng = random.Random(seed)
    vocab = [f"w{k}" for k in range(300)]
    rows = []
    for _ in range(n):
        base = [rng.choice(vocab) for _ in range(rng.randint(3, 90))]
        for _ in range(rng.choice([1, 1, 2, 6])):
            own = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                own[rng.randrange(len(own))] = rng.choice(vocab)
            rows.append(" ".join(own))
    rows += [None, "", "   ", "one two", "One  TWO", "solo", rows[0], rows[0].upper()]
    rng.shuffle(rows)
    return list(enumerate(rows))


def check(docs_of, rows):
    got = {r.doc_id: r for r in neardup.near_duplicates(docs_of(rows, "component_id string")).collect()}
    for i, (n, c) in brute(rows).items():
        assert (got[i].n_shingles, got[i].component_id, got[i].kept) == (n, c, c == i), i


def test_against_brute_force(docs_of):
    check(docs_of, corpus())


def test_large_nodes_branch(docs_of, monkeypatch):
    """With tiny leaves every group goes through hubs and branches, and at depth 1 through the last resort."""
    monkeypatch.setattr(neardup, "LEAF", 3)
    check(docs_of, corpus(2, 40))
    monkeypatch.setattr(neardup, "DEPTH", 0)
    check(docs_of, corpus(3, 30))


def test_empty_table(docs_of):
    assert neardup.near_duplicates(docs_of(["x"]).limit(0)).count() == 0


def test_repeated_rows(docs_of):
    got = neardup.near_duplicates(docs_of([(5, "a b c d e f"), (5, "a b c d e f"), (2, "a b c d e f")])).collect()
    assert len(got) == 3 and {r.component_id for r in got} == {2}


def test_rows_without_doc_id(docs_of):
    text = "a b c d e f g h"
    got = neardup.near_duplicates(docs_of([(None, text), (3, text), (4, text), (None, None)])).collect()
    assert sorted(map(str, ((r.doc_id, r.component_id, r.kept) for r in got))) == sorted(map(str, [(None, None, True), (None, None, True), (3, 3, True), (4, 3, False)]))


@pytest.mark.parametrize("one_task", [1_000_000, 0])
def test_components(spark, one_task):
    rng = random.Random(8)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(120)] + [(k, k + 1) for k in range(300, 340)] + [(1000, k) for k in range(1001, 1050)]
    parent = {x: x for e in edges for x in e}

    def top(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for u, v in edges:
        u, v = top(u), top(v)
        parent[max(u, v)] = min(u, v)
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "u long, v long"), one_task).collect()}
    assert got == {x: top(x) for u, v in edges if u != v for x in (u, v)}


def test_branches_keep_pairs_at_the_threshold(spark):
    """Pairs with 96 of 128 bytes equal, each in a large node of its own: five levels down nearly all still share a node."""
    rng, pairs = random.Random(5), 400
    rows = []
    for k in range(pairs):
        a = bytes(rng.randrange(256) for _ in range(128))
        other = set(rng.sample(range(128), 32))
        rows += [(k, 2 * k, a), (k, 2 * k + 1, bytes(x ^ 1 if i in other else x for i, x in enumerate(a)))]
    nodes = spark.createDataFrame([(r[0], r[1], bytearray(r[2])) for r in rows], "path long, rep long, sig binary")
    sigs = nodes.select("rep", "sig").localCheckpoint()
    for level in range(5):
        below = neardup.branch(nodes, 3) if level == 0 else neardup.branch(nodes)
        nodes = below.select("path", "rep").join(sigs, "rep").localCheckpoint()
    assert nodes.select("rep").distinct().count() > 0.9 * 2 * pairs
