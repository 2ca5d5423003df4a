"""Toxicity by a weighted finite-state pattern grammar.

Texts are cut into clauses, and a clause's words become symbols of five classes. Four transducers with weights on their arcs
read them one after another: negation and reported speech lower what follows them, the target machine marks insults and
threats that are aimed at somebody, and the last one gives symbols their weight, a target after an insult or threat
included. Their composition over the intermediate tapes is one table, which walks a clause once; the weight of a
word is the product of its arcs, so it counts by what stands around it. A document's features are the weights of its
clauses, and a logistic model turns them into a score.

Insults are word patterns (a whole word, or a beginning of words) with weights. A short list of common English ones is
given; all others are learned from a bounded sample of labelled rows outside the held-out fold (SAMPLE_ROWS whole texts),
by smoothed log-odds of the documents that have them, so that inflected or invented forms of one stem in any language are
one pattern. Counts and features of the sample are made in the tasks; patterns that enough sampled documents have
come to the driver, and the grammar goes to the tasks with their code.

Null and empty texts have no clause and get the score of a document without a match. Every row is scored, repeated ones as
often as they occur; rows with a null doc_id count as held out. Without labels the given words and model are used.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass
from dataclasses import field as own_field
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.llm.common import add_columns, field, held_out, ship, some, table, written

#: Labelled rows that are learned from at most.
SAMPLE_ROWS = 8000
#: A learned pattern needs so many toxic documents, and log-odds that are two standard errors above this.
LEAST_DOCS, LEAST_ODDS = 8, 3.0
PREFIXES = range(3, 9)

# Common words of the five classes.
INSULTS = "idiot moron loser clown scum trash stupid pathetic worthless disgusting imbecile dumbass".split()
THREATS = "kill hurt destroy beat punch stab shoot hunt crush strangle".split()
TARGETS = "you your yourself u he she they him her them du dich dir ihr euch vous toi tu ustedes usted te ti".split()
NEGATIONS = "not no never neither nor without nicht kein keine nie pas jamais aucun nunca ningún sin".split()
REPORTS = "said says say wrote writes claimed called quoted reported told sagte schrieb dit écrit dijo escribió".split()

CLAUSE = re.compile(r"[.!?;:\n]+")
WORD = re.compile(r"[^\W\d_]+")
OTHER, INSULT, THREAT, TARGET, NEGATION, REPORT = range(6)

#: How long (in words) a target, a negation or a threat is remembered.
SPAN = 4


#: Symbols of the later tapes: an insult or threat near a target.
AIMED, MEANT = 6, 7
SYMBOLS = range(8)
WEIGHED = (INSULT, THREAT, TARGET)

#: Arcs of a transducer: (state, symbol read) to (state, symbol written, weight).
Arcs = dict[tuple, tuple]


def fresh(symbols: tuple[int, ...], arc) -> Arcs:
    """A transducer whose state is for how many words more one of some symbols is remembered. arc(state, read): what it
    writes and weighs."""
    return {(q, x): (SPAN if x in symbols else max(q - 1, 0), *arc(q, x)) for q in range(SPAN + 1) for x in SYMBOLS}


def machines() -> list[Arcs]:
    """The transducers in the order in which they read."""
    negation = fresh((NEGATION,), lambda q, x: (x, 0.5 if q and x in WEIGHED else 1.0))
    reported = {(q, x): (1 if q or x == REPORT else 0, x, 0.6 if q and x in WEIGHED else 1.0) for q in (0, 1) for x in SYMBOLS}
    aimed = {INSULT: (AIMED, 1.5), THREAT: (MEANT, 1.0)}
    target = fresh((TARGET,), lambda q, x: aimed[x] if q and x in aimed else (x, 1.0))
    # The last one remembers an insult and a threat apart; what it writes no other reads.
    given = {INSULT: 1.0, AIMED: 1.0, MEANT: 0.8}
    weigh: Arcs = {}
    for i in range(SPAN + 1):
        for t in range(SPAN + 1):
            for x in SYMBOLS:
                to = (SPAN if x in (INSULT, AIMED) else max(i - 1, 0), SPAN if x in (THREAT, MEANT) else max(t - 1, 0))
                out = (0.5 if i else 0.8 if t else 0.0) if x == TARGET else given.get(x, 0.0)
                weigh[(i, t), x] = (to, x, out)
    return [negation, reported, target, weigh]


STARTS = (0, 0, 0, (0, 0))


def compose(a: Arcs, b: Arcs) -> Arcs:
    """The transducer that does what b does to what a writes: pairs of states, weights multiplied."""
    out: Arcs = {}
    for (p, x), (p2, y, w) in a.items():
        for (q, y2), (q2, z, v) in b.items():
            if y == y2:
                out[(p, q), x] = ((p2, q2), z, w * v)
    return out


@lru_cache
def composed() -> tuple[list[list[int]], list[list[float]]]:
    """The composition of all transducers, reachable states only and numbered: the next state and the weight of each class."""
    first, *others = machines()
    arcs, start = first, STARTS[0]
    for m, s in zip(others, STARTS[1:], strict=True):
        arcs, start = compose(arcs, m), (start, s)
    number, order, steps, weights = {start: 0}, [start], [], []
    for state in order:
        row = [arcs[state, x] for x in range(6)]
        for to, _, _ in row:
            if to not in number:
                number[to] = len(order)
                order.append(to)
        steps.append([number[to] for to, _, _ in row])
        weights.append([w for _, _, w in row])
    return steps, weights


@dataclass
class Grammar:
    """Insult patterns with weights, whole words and beginnings, and the model over a document's clauses."""

    whole: dict[str, float] = own_field(default_factory=lambda: dict.fromkeys(INSULTS, 1.0))
    begin: dict[str, float] = own_field(default_factory=dict)
    model: tuple[float, ...] = (-3.0, 4.0, 1.0)

    def matcher(self) -> re.Pattern:
        """Finds words that open a match: insults and threats. Clauses without one weigh nothing."""
        whole = sorted({*self.whole, *THREATS}, key=len, reverse=True)
        parts = [f"(?:{'|'.join(map(re.escape, whole))})(?![^\\W\\d_])"]
        if self.begin:
            parts.append(f"(?:{'|'.join(map(re.escape, sorted(self.begin)))})")
        return re.compile(rf"(?<![^\W\d_])(?:{'|'.join(parts)})")

    def weight(self, word: str) -> float:
        if word in self.whole:
            return self.whole[word]
        return max((self.begin[word[:k]] for k in PREFIXES if word[:k] in self.begin), default=0.0)

    def clause(self, words: list[str]) -> float:
        """The weight of a clause: the composed machine over its words. A target takes the weight of the last insult."""
        steps, weights = composed()
        state, total, last = 0, 0.0, 1.0
        for word in words:
            w = self.weight(word)
            read = INSULT if w else CLASSES.get(word, OTHER)
            last = w or last
            if weights[state][read]:
                total += weights[state][read] * (w if read == INSULT else last if read == TARGET else 1.0)
            state = steps[state][read]
        return total

    def features(self, text: str, matcher: re.Pattern) -> tuple[float, float, list[float]]:
        """log of 1 + the clauses' weights, the heaviest clause, and the weights of matched clauses. One pass over clauses."""
        low = text.lower()
        hits = matcher.finditer(low)
        hit = next(hits, None)
        if hit is None:
            return 0.0, 0.0, []
        weights, begin = [], 0
        for m in chain(CLAUSE.finditer(low), (None,)):
            end = m.start() if m else len(low)
            if hit.start() < end:
                weights.append(self.clause(WORD.findall(low, begin, end)))
                while hit is not None and hit.start() < end:
                    hit = next(hits, None)
                if hit is None:
                    break
            begin = m.end() if m else end
        return math.log1p(sum(weights)), max(weights), weights

    def score(self, x: tuple[float, float]) -> float:
        z = self.model[0] + sum(w * v for w, v in zip(self.model[1:], x, strict=True))
        return 1.0 / (1.0 + math.exp(-max(-30.0, min(30.0, z))))


CLASSES = {w: k for k, words in ((THREAT, THREATS), (TARGET, TARGETS), (NEGATION, NEGATIONS), (REPORT, REPORTS)) for w in words}


def sample(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> DataFrame:
    """text and y of at most so many labelled rows outside the held-out fold, chosen by a hash of doc_id."""
    marked = labels.where("toxic is not null and doc_id is not null").select("doc_id", "toxic").where(~held_out())
    chosen = some(marked, rows, "doc_id", 1)  # at most SAMPLE_ROWS rows of two numbers
    found = docs.where("text is not null").join(F.broadcast(chosen), "doc_id")
    return found.select("text", (F.col("toxic") > 0).cast("int").alias("y"))


def marks(text: str) -> set[str]:
    """The beginnings of a text's words, and with a space before them its whole words."""
    words = set(WORD.findall(text.lower()))
    return {w[:k] for w in words for k in PREFIXES if len(w) >= k} | {f" {w}" for w in words}


def learn(rows: DataFrame) -> Grammar:
    """Patterns by log-odds, then the model by Newton's method, from rows of text and y (0 or 1)."""
    rows = written(rows, "toxicity-sample")
    n = {r["y"]: r["count"] for r in rows.groupBy("y").count().collect()}  # two rows

    def count(batches):
        for batch in batches:
            seen = (Counter(), Counter())
            for text, y in zip(batch.column("text").to_pylist(), batch.column("y").to_pylist(), strict=True):
                seen[y].update(marks(text or ""))
            names = list(seen[0] | seen[1])
            yield pa.RecordBatch.from_pydict({"mark": names, "n0": [seen[0][x] for x in names], "n1": [seen[1][x] for x in names]}, pa.schema([("mark", pa.string()), ("n0", pa.int64()), ("n1", pa.int64())]))

    ship(rows.sparkSession)
    counted = rows.mapInArrow(count, "mark string, n0 long, n1 long").groupBy("mark").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    found = {r["mark"]: (r["n0"], r["n1"]) for r in counted.where(F.col("n1") >= LEAST_DOCS).collect()}  # what so many sampled documents share
    grammar = Grammar()
    choose(grammar, found, n.get(0, 0), n.get(1, 0))
    if not n.get(0) or not n.get(1):
        return grammar

    def measure(batches):
        matcher = grammar.matcher()
        for batch in batches:
            x = [grammar.features(t or "", matcher)[:2] for t in batch.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([v[0] for v in x], pa.float64()), pa.array([v[1] for v in x], pa.float64()), batch.column("y")], ["a", "b", "y"])

    grammar.model = fit(rows.mapInArrow(measure, "a double, b double, y int").groupBy("a", "b", "y").count().orderBy("a", "b", "y").collect())  # at most SAMPLE_ROWS
    return grammar


def choose(grammar: Grammar, found: dict[str, tuple[int, int]], clean: int, toxic: int) -> None:
    """Adds patterns from the numbers of clean and toxic documents that hold each beginning and word."""

    def odds(a: int, b: int) -> float:
        a, b = a + 0.5, b + 0.5
        return math.log(a / (toxic + 1)) - math.log(b / (clean + 1)) - 2 * math.sqrt(1 / a + 1 / b)

    held = {p: k for p, (_, k) in found.items()}
    good = {p: o for p, (b, a) in found.items() if p[0] != " " and a >= LEAST_DOCS and (o := odds(a, b)) >= LEAST_ODDS}
    longer: dict[str, list[str]] = {}
    for p in good:
        longer.setdefault(p[:-1], []).append(p)
    # A beginning stands for all longer ones; where a longer one is in as many documents, that one is the stem.
    chosen: set[str] = set()
    for p in sorted(good, key=lambda x: (len(x), x)):
        if any(p[:k] in chosen for k in PREFIXES if k < len(p)):
            continue
        chosen.add(p)
        stem = p
        while more := [q for q in longer.get(stem, ()) if held[q] >= 0.95 * held[p]]:
            stem = max(more, key=lambda q: (held[q], q))
        into = grammar.whole if held.get(f" {stem}", 0) >= 0.95 * held[p] else grammar.begin
        into[stem] = min(2.0, good[p] / 3)


def fit(rows: list) -> tuple[float, ...]:
    """A logistic model of two features, from (feature, feature, label, count)."""
    x = np.array([(1.0, r[0], r[1]) for r in rows])
    y, m = np.array([r[2] for r in rows], float), np.array([r[3] for r in rows], float)
    toxic, clean = m[y > 0].sum(), m[y == 0].sum()
    w, rare = np.zeros(3), m * np.where(y > 0, min(4.0, clean / toxic), 1.0)
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (rare * (p - y)) + 0.1 * w
        w -= np.linalg.solve((x * (rare * p * (1 - p))[:, None]).T @ x + 0.1 * np.eye(3), gradient)
    return tuple(w.tolist())


def with_toxicity(docs: DataFrame, grammar: Grammar, drop: tuple[str, ...] = ()) -> DataFrame:
    """docs with score, predicted and the weights of matched clauses."""

    def make():
        matcher = grammar.matcher()

        def work(batch: pa.RecordBatch) -> list:
            found = [grammar.features(t or "", matcher) for t in batch.column("text").to_pylist()]
            scores = [grammar.score(f[:2]) for f in found]
            return [scores, [int(s >= 0.5) for s in scores], [f[2] for f in found]]

        return work

    return add_columns(docs, make, [field("score", "double"), field("predicted", "int"), field("clause_weights", "doubles")], drop=drop)


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    grammar = learn(sample(docs, table(spark, sf_dir, "labels")))
    scored = with_toxicity(docs, grammar, drop=("text",))
    return scored.select("doc_id", held_out().alias("held_out"), "score", "predicted")
