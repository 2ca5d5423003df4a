import hashlib
import random
import re

from driftcontrast.llm import decontam

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(t):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)) if t else []


def brute(text, items):
    w, hit, own = words(text), set(), set()
    for name, t in items:
        x = words(t)
        for i in range(max(1, len(x) - 9) if x else 0):
            g = x[i : i + 10]
            for k in range(len(w) - len(g) + 1):
                if w[k : k + len(g)] == g:
                    hit |= set(range(k, k + len(g)))
                    own.add(str(name))
    return len(w), len(hit), len(own), hashlib.sha256(",".join(sorted(own)).encode()).hexdigest(), bool(hit)


def test_against_brute_force(spark, docs_of):
    rng = random.Random(4)
    vocab = ["a", "b", "Cé", "d9", "ß", "E"]
    text = lambda n: "".join(rng.choice(vocab) + rng.choice([" ", ", ", "\n", "--"]) for _ in range(n))
    items = [(k, text(rng.randint(1, 25))) for k in range(12)] + [(12, None), (13, "..."), (0, "again one")]
    texts = [text(rng.randint(0, 60)) + (items[rng.randrange(12)][1].upper() if rng.random() < 0.5 else "") for _ in range(40)]
    texts += [None, "", " .,\x00 ", "é" * 50, texts[0]]
    bench = spark.createDataFrame(items, "item_id long, text string")
    for limit in (decontam.BLOCK_BYTES, 120):
        got = {r.doc_id: r for r in decontam.find_overlap(docs_of(texts, "n_hit string"), bench, limit=limit).collect()}
        for k, t in enumerate(texts):
            r = got[k]
            assert (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) == brute(t, items), (limit, k)


def test_spans_point_into_the_original(spark, docs_of):
    item = "one two three four five six seven eight nine TEN eleven"
    text = "é… Ünd — One, two; three four\nfive six seven eight nine ten! ende"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    r = decontam.find_overlap(docs_of([text]), bench).first()
    assert text[r.spans[0] : r.spans[1]] == "One, two; three four\nfive six seven eight nine ten"


def test_empty_tables(spark, docs_of):
    none = spark.createDataFrame([], "item_id long, text string")
    assert decontam.find_overlap(docs_of(["some text"]), none).first().n_hit == 0
    assert decontam.find_overlap(docs_of(["x"]).limit(0), none).count() == 0
