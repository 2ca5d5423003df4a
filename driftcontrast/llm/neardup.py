"""Near-duplicates by a chosen-path set similarity join.

A tree starts with all documents. Its root picks one or two of 128 minwise coordinates (4/3 on average, the inverse of the
threshold), and each document goes on to the child that its token there names. Small nodes are compared exhaustively;
large ones branch again, a root's child by three coordinates and those below by two, picked by a hash of their path.
Independent trees are repeated until the chance to miss a pair at the threshold in every one of the ten root branches is
below one in 10^6. That is the chance for pairs that meet in small root nodes. Where all root nodes that a pair shares are
large, it is 3 x 10^-6 at 0.75 (2 x 10^-7 at 0.80) over all levels if their coordinates are taken as independent, and
about 2 x 10^-5 (10^-6) when counted as draws from the same 128.

What keeps hot groups cheap: equal sets are one class with one representative. Pairs that a component already holds are
not compared again (a node whose members share a component ends), and a pair that meets in several trees is looked at
in the first. A large node first links its members to one of them,
so a group of thousands of near copies becomes one component in its first node, and only what differs branches on.
Every link is confirmed on the full sets: a node proposes a spanning forest of its likely pairs, and a node where some
of that is refused gets its members' sets and goes through all its likely pairs, so no pair is lost. At the last depth, members outside the
largest component are compared with the whole node.

Documents without words have an empty set and stay alone; fewer than five words are one shingle. Null is without words.
Rows that share a doc_id are linked as one document; rows without a doc_id are linked with nothing and kept, their component
is null.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from driftcontrast.llm.common import add_columns, field, octets, ship, steps, table, tidy, written
from driftcontrast.llm.components import components
from driftcontrast.llm.hashing import Words, mix, windows

SHINGLE = 5
PERCENT = 75
COORDINATES = 128
#: Equal bytes of two signatures from which a pair is confirmed: 0.60, four standard deviations below 0.75.
LIKELY = 77
TREES = 7
#: Documents that a node compares exhaustively.
LEAF = 3000
DEPTH = 10
#: Coordinates by which a large root node branches, and a large node below. One alone keeps 0.75 of the pairs at the threshold
#: at each level, and 4/3 of one no more than holds their number: with depth they die out. With two the chance stays.
BELOW_ROOT, DEEPER = 3, 2
#: Bytes of a signature that are compared first, and how many of them must agree: 4.5 standard deviations below 0.75.
FIRST, FIRST_LIKELY = 32, 13
#: Pairs or ids that are broadcast at most.
FEW_PAIRS = 1_000_000
#: Bits of the filter that picks out documents with a companion in some root branch: 16 MB, whatever the input.
FILTER_BITS = 27

_RNG = np.random.default_rng(20240607)
_A = _RNG.integers(0, 1 << 32, COORDINATES, dtype=np.uint32) | np.uint32(1)
_B = _RNG.integers(0, 1 << 32, COORDINATES, dtype=np.uint32)


def root_branches() -> list[tuple[int, int]]:
    """(tree, coordinate) of each root branch: one in each tree and a second in every third."""
    rng = np.random.default_rng(7)
    return [(t, int(c)) for t in range(TREES) for c in rng.choice(COORDINATES, 1 + (t % 3 == 0), replace=False)]


BRANCHES = root_branches()


def shingles(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the shingles of some texts (repeats included), and how many each text has."""
    w = Words(texts)
    h = w.hashes(lower=True)
    fits = np.flatnonzero(w.fits(SHINGLE))
    key, own = windows(h, SHINGLE)[fits], w.text[fits]
    few = np.flatnonzero((w.count > 0) & (w.count < SHINGLE))
    if len(few):
        extra = np.array([windows(h[w.first[k] : w.first[k] + w.count[k]], int(w.count[k]))[0] for k in few], np.uint64)
        key, own = np.concatenate([key, extra]), np.concatenate([own, few])
        order = np.argsort(own, kind="stable")
        key, own = key[order], own[order]
    return key, np.bincount(own, minlength=len(texts)) if len(texts) else np.zeros(0, np.int64)


def distinct(key: np.ndarray, count: np.ndarray) -> list[np.ndarray]:
    ends = np.cumsum(count)
    return [np.unique(key[e - n : e]) for e, n in zip(ends, count, strict=True)]


def signed(x: np.ndarray | np.uint64) -> list[int]:
    return np.atleast_1d(x).view(np.int64).tolist()


def signatures(texts: list[bytes | None]) -> list[list]:
    """Of each text: set size, two hashes of the set, 128 signature bytes, and its root branches."""
    key, count = shingles(texts)
    sets = distinct(key, count)
    size = [len(s) for s in sets]
    one = [signed(mix(s).sum(dtype=np.uint64))[0] for s in sets]
    two = [signed(mix(s ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64))[0] for s in sets]
    full = np.flatnonzero(count)
    least = np.zeros((COORDINATES, len(full)), np.uint32)
    if len(full):
        x, start = (key >> np.uint64(32)).astype(np.uint32), (np.cumsum(count) - count)[full]
        for k in range(COORDINATES):
            v = (x ^ _B[k]) * _A[k]
            v ^= v >> np.uint32(16)
            least[k] = np.minimum.reduceat(v, start)
    tokens = (least * np.uint32(0x9E3779B1) >> np.uint32(24)).astype(np.uint8).T
    seeds = np.array([t * COORDINATES + c + 1 for t, c in BRANCHES], np.uint64)
    picked = least[[c for _, c in BRANCHES]].T.astype(np.uint64)
    paths = mix(mix(np.broadcast_to(seeds, picked.shape) * np.uint64(0x9E3779B97F4A7C15)) ^ picked).view(np.int64)
    sig: list = [None] * len(texts)
    roots: list = [[]] * len(texts)
    for row, k in enumerate(full):
        sig[k], roots[k] = tokens[row].tobytes(), paths[row]
    return [size, one, two, sig, roots]


def with_signatures(docs: DataFrame) -> DataFrame:
    fields = [field(*x.split()) for x in ("n_shingles long", "h1 long", "h2 long", "sig binary", "roots longs")]
    return add_columns(docs.select("doc_id", "text"), lambda: lambda batch: signatures(octets(batch, "text")), fields, drop=("text",))


def companions(reps: DataFrame) -> DataFrame:
    """(branch, path, rep, size) for root branches with two members or more."""
    rows = reps.select("rep", F.posexplode("roots").alias("branch", "path"))
    return rows.join(rows.groupBy("path").agg(F.count("*").alias("size")).where("size > 1"), "path")


def trails(members: DataFrame) -> DataFrame:
    """(rep, trail): the small root nodes that a document is in (at most one for each branch)."""
    return members.where(F.col("size") <= LEAF).groupBy("rep").agg(F.collect_list(F.struct("branch", "path")).alias("trail"))


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """(rep, shingles) of the documents in wanted, and of the few more that a filter of fixed size lets through."""
    mask = (1 << FILTER_BITS) - 1
    spot = F.xxhash64("rep").bitwiseAND(F.lit(mask))
    cells = wanted.select(F.shiftright(spot, 6).alias("cell"), F.expr("shiftleft(1L, cast(xxhash64(rep) & 63 as int))").alias("bit"))
    bits = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    for r in cells.groupBy("cell").agg(F.bit_or("bit").alias("bits")).toLocalIterator():  # at most 2^21 rows
        bits[r["cell"]] = r["bits"]
    held = docs.sparkSession.sparkContext.broadcast(bits)
    schema = T.StructType([T.StructField("rep", docs.schema["doc_id"].dataType), T.StructField("shingles", T.BinaryType())])

    def run(batches):
        filter_ = held.value.view(np.uint64)
        for batch in batches:
            spots = batch.column("spot").to_numpy().astype(np.uint64)
            seen = filter_[(spots >> np.uint64(6)).astype(np.int64)] >> (spots & np.uint64(63)) & np.uint64(1)
            left = batch.filter(pa.array(seen.astype(bool)))
            for part in steps(left, "text"):
                sets = distinct(*shingles(octets(part, "text")))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([s.tobytes() for s in sets], pa.binary())], schema.names)
            tidy()

    rows = docs.select("doc_id", "text", F.xxhash64("doc_id").bitwiseAND(F.lit(mask)).alias("spot"))
    return rows.mapInArrow(run, schema)


def near(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets of distinct shingles are near enough."""
    if len(a) > len(b):
        a, b = b, a
    if 100 * len(a) < PERCENT * len(b):
        return False
    at = np.minimum(np.searchsorted(b, a), max(len(b) - 1, 0))
    both = int((b[at] == a).sum()) if len(b) else 0
    return 100 * both >= PERCENT * (len(a) + len(b) - both)


def few(rows: DataFrame) -> DataFrame:
    """rows, to be broadcast if there are few enough of them (16 MB of pairs); else to be joined as Spark finds best."""
    return F.broadcast(rows) if rows.count() <= FEW_PAIRS else rows


def confirm(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """pairs (a, b) with near, judged on their full sets."""

    def run(batches):
        for batch in batches:
            a, b = (batch.column(c).to_pylist() for c in ("sa", "sb"))
            flags = [near(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) for x, y in zip(a, b, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b"), pa.array(flags)], ["a", "b", "near"])

    pairs = few(pairs)  # then only sets of pairs are exchanged
    left = pairs.join(sets.select(F.col("rep").alias("a"), F.col("shingles").alias("sa")), "a")
    right = pairs.join(sets.select(F.col("rep").alias("b"), F.col("shingles").alias("sb")), "b")
    schema = T.StructType([pairs.schema["a"], pairs.schema["b"], T.StructField("near", T.BooleanType())])
    return left.join(right, ["a", "b"]).select("a", "b", "sa", "sb").mapInArrow(run, schema)


class Node:
    """The members of a small node and its likely pairs (first, last) across components, likeliest first.

    A pair that meets in several small root nodes belongs to the one of its first branch.
    """

    def __init__(self, members: pa.Table):
        self.rep = members.column("rep").to_pylist()
        self.label = members.column("label").to_pylist()
        label = np.array(self.label, np.int64)
        size = np.array(members.column("n").to_pylist(), np.int64)
        sig = np.frombuffer(b"".join(members.column("sig").to_pylist()), np.uint8).reshape(-1, COORDINATES)
        branch = members.column("branch")[0].as_py()
        before = np.zeros((len(label), branch), np.int64)
        if branch:
            trail = members.column("trail").combine_chunks()
            row = np.repeat(np.arange(len(label)), np.diff(trail.offsets.to_numpy()))
            at, path = (trail.flatten().field(k).to_numpy() for k in (0, 1))
            early = at < branch
            before[row[early], at[early]] = path[early]
        first, last, same_ = [np.zeros(0, np.int32)], [np.zeros(0, np.int32)], [np.zeros(0, np.int16)]
        head = np.ascontiguousarray(sig[:, :FIRST])
        for i in range(len(label) - 1):
            n = size[i + 1 :]
            near_size = 100 * np.minimum(n, size[i]) >= PERCENT * np.maximum(n, size[i])
            other = np.flatnonzero((label[i + 1 :] != label[i]) & near_size) + i + 1
            other = other[(head[other] == head[i]).sum(1) >= FIRST_LIKELY]
            same = (sig[other] == sig[i]).sum(1)
            other, same = other[same >= LIKELY], same[same >= LIKELY]
            if branch and len(other):
                new = ~((before[other] == before[i]) & (before[i] != 0)).any(1)
                other, same = other[new], same[new]
            if len(other):
                first.append(np.full(len(other), i, np.int32))
                last.append(other.astype(np.int32))
                same_.append(same.astype(np.int16))
        first, last, same_ = np.concatenate(first), np.concatenate(last), np.concatenate(same_)
        order = np.lexsort((last, first, -same_))
        self.first, self.last = first[order], last[order]
        names, self.part = np.unique(label, return_inverse=True)
        self.parent = np.arange(len(names))

    def top(self, x: int) -> int:
        parent = self.parent
        while parent[x] != x:
            parent[x] = x = parent[parent[x]]
        return int(x)

    def links(self, judge, block: int = 4096) -> list[tuple[int, int]]:
        """Pairs of representatives that judge(i, j) accepts, leaving out what is joined already."""
        out = []
        for k in range(0, len(self.first), block):
            while (up := self.parent[self.parent]).tolist() != self.parent.tolist():
                self.parent = up
            i, j = self.first[k : k + block], self.last[k : k + block]
            apart = self.parent[self.part[i]] != self.parent[self.part[j]]
            for x, y in zip(i[apart].tolist(), j[apart].tolist(), strict=True):
                u, v = self.top(self.part[x]), self.top(self.part[y])
                if u != v and judge(x, y):
                    self.parent[u] = v
                    out.append((min(self.rep[x], self.rep[y]), max(self.rep[x], self.rep[y])))
        return out

    def seen(self) -> list[int]:
        """The members that are in a likely pair."""
        return [self.rep[k] for k in np.unique(np.concatenate([self.first, self.last]))]


_PAIRS = "path long, a long, b long"


def pairs_table(path: int, pairs: list[tuple[int, int | None]]) -> pa.Table:
    columns = ([path] * len(pairs), [a for a, _ in pairs], [b for _, b in pairs])
    return pa.table({n: pa.array(c, pa.int64()) for n, c in zip(("path", "a", "b"), columns, strict=True)})


def propose(nodes: DataFrame) -> DataFrame:
    """(path, a, b) of each small node: a spanning forest of its likely pairs, still to be confirmed, and (b null) all
    members that are in a likely pair."""

    def run(members: pa.Table) -> pa.Table:
        node = Node(members)
        out = pairs_table(members.column("path")[0].as_py(), node.links(lambda i, j: True) + [(r, None) for r in node.seen()])
        if members.num_rows > 200:
            tidy()
        return out

    return nodes.groupBy("path").applyInArrow(run, _PAIRS)


def settle(nodes: DataFrame) -> DataFrame:
    """(path, a, b): confirmed links that join all that can be joined in each small node. nodes have their shingles."""

    def run(members: pa.Table) -> pa.Table:
        sets = [np.frombuffer(x, np.uint64) for x in members.column("shingles").to_pylist()]
        return pairs_table(members.column("path")[0].as_py(), Node(members).links(lambda i, j: near(sets[i], sets[j])))

    return nodes.groupBy("path").applyInArrow(run, _PAIRS)


def likely(rows: DataFrame) -> DataFrame:
    """Of rows with two signatures (sig, hub_sig), those that may be near."""

    def run(batches):
        for batch in batches:
            if batch.num_rows:
                x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint8).reshape(-1, COORDINATES) for c in ("sig", "hub_sig"))
                yield batch.filter(pa.array((x == y).sum(1) >= LIKELY))

    return rows.mapInArrow(run, rows.schema).drop("sig", "hub_sig")


def star(nodes: DataFrame) -> DataFrame:
    """(path, a, b) from large nodes: one member against all others that it may be near to."""
    hub = nodes.groupBy("path").agg(F.min(F.struct(F.xxhash64("rep", "path"), "rep", "label", "n", "sig")).alias("hub"))
    rows = nodes.join(hub, "path").where("label <> hub.label and 100 * least(n, hub.n) >= 75 * greatest(n, hub.n)")
    pairs = rows.select("path", F.least("rep", "hub.rep").alias("a"), F.greatest("rep", "hub.rep").alias("b"), "sig", F.col("hub.sig").alias("hub_sig"))
    return likely(pairs)


def rest(nodes: DataFrame) -> DataFrame:
    """(path, a, b) from nodes at the last depth: all outside the largest component against all of other components."""
    sizes = nodes.groupBy("path", "label").agg(F.count("*").alias("k"))
    main = sizes.groupBy("path").agg(F.max(F.struct("k", "label")).alias("main"))
    few = nodes.join(main, "path").where("label <> main.label")
    few = few.select("path", F.col("rep").alias("r2"), F.col("label").alias("l2"), F.col("n").alias("n2"), F.col("sig").alias("hub_sig"))
    rows = nodes.join(few, "path").where("label <> l2 and 100 * least(n, n2) >= 75 * greatest(n, n2)")
    return likely(rows.select("path", F.least("rep", "r2").alias("a"), F.greatest("rep", "r2").alias("b"), "sig", "hub_sig"))


def branch(nodes: DataFrame, coordinates: int = DEEPER) -> DataFrame:
    """(branch, path, rep, size) of the children of large nodes, by so many different coordinates of each."""
    start, step = F.pmod(F.xxhash64("path", F.lit(1)), F.lit(COORDINATES)), F.pmod(F.xxhash64("path", F.lit(2)), F.lit(COORDINATES // 2)) * 2 + 1
    at = lambda k: F.pmod(start + k * step, F.lit(COORDINATES)).cast("int") + 1
    children = [F.xxhash64("path", F.lit(k), F.substring("sig", at(k), F.lit(1))) for k in range(coordinates)]
    rows = nodes.select(F.explode(F.array(*children)).alias("path"), "rep")
    return rows.join(rows.groupBy("path").agg(F.count("*").alias("size")).where("size > 1"), "path").withColumn("branch", F.lit(0))


class Join:
    """The state of a join: what documents are (rep, n, sig), the components found so far (rep, label; documents in none
    have no row), the trails, and the sets to confirm with."""

    def __init__(self, docs: DataFrame, reps: DataFrame, trail: DataFrame):
        self.docs, self.reps, self.trail = docs, reps, trail
        self.labels: DataFrame | None = None
        self.sets: DataFrame | None = None

    def labelled(self, rows: DataFrame, rep: str = "rep", label: str = "label") -> DataFrame:
        if self.labels is None:
            return rows.withColumn(label, F.col(rep))
        found = self.labels.select(F.col("rep").alias(rep), F.col("label").alias("_l"))
        return rows.join(found, rep, "left").withColumn(label, F.coalesce("_l", rep)).drop("_l")

    def mixed(self, members: DataFrame) -> DataFrame:
        """members (branch, path, rep, size) of nodes that hold two components or more, with label, n and sig."""
        seen = self.labelled(members)
        more = seen.groupBy("path").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x < y").select("path")
        return seen.join(more, "path", "left_semi").join(self.reps, "rep")

    def merge(self, links: DataFrame) -> None:
        """Joins the components that links (a, b) connect. Only labels of documents in components are written."""
        ends = self.labelled(self.labelled(links.select("a", "b"), "a", "u"), "b", "v").where("u <> v").select("u", "v")
        ends = written(ends, "links")
        if ends.isEmpty():
            return
        merged = written(components(ends), "merged")
        new = merged.select(F.col("node").alias("rep"), F.col("component").alias("label"))
        if self.labels is not None:
            old = self.labels.join(merged.select(F.col("node").alias("label"), "component"), "label", "left").select("rep", F.coalesce("component", "label").alias("label"))
            new = written(old.union(new).distinct(), "labels")
        self.labels = new

    def run(self, members: DataFrame) -> None:
        """All nodes under members (branch, path, rep, size)."""
        for depth in range(DEPTH + 1):
            small, large = members.where(F.col("size") <= LEAF), members.where(F.col("size") > LEAF)
            whole = lambda rows: self.labelled(rows).join(self.reps, "rep") if depth == 0 else self.mixed(rows)  # noqa: B023, E731
            nodes = whole(small).join(self.trail, "rep", "left")
            proposed = written(propose(nodes), "proposed")
            if self.sets is None:
                wanted = written(proposed.where("b is null").select(F.col("a").alias("rep")).union(large.select("rep")).distinct(), "wanted")
                self.sets = written(full_sets(self.docs, wanted), "sets")
            more = not large.isEmpty()
            pairs = proposed.where("b is not null")
            if more:
                heavy = written(whole(large), "large")
                pairs = written(pairs.unionByName(rest(heavy) if depth == DEPTH else star(heavy)), "pairs")
            if not pairs.isEmpty():
                judged = written(confirm(written(pairs.select("a", "b").distinct(), "asked"), self.sets), "judged")
                self.merge(judged.where("near"))
                # Where a pair was refused, another one of the same components may hold: those nodes are gone through.
                doubt = written(pairs.join(judged.where("not near"), ["a", "b"]).select("path").distinct(), "doubt")
                needed = proposed.where("b is null").select("path", F.col("a").alias("rep")).join(doubt, "path", "left_semi")
                if not doubt.isEmpty():
                    again = written(self.mixed(needed.join(small, ["path", "rep"])).join(self.trail, "rep", "left"), "again")
                    asked = written(again.select("rep").distinct(), "asked")
                    own = self.sets.join(few(asked), "rep", "left_semi")
                    self.merge(written(settle(again.join(own, "rep")), "settled"))
            if depth == DEPTH or not more:
                return
            members = written(branch(self.mixed(large), BELOW_ROOT if depth == 0 else DEEPER), "members")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row."""
    ship(docs.sparkSession)
    docs = docs.select("doc_id", "text")
    sets = written(with_signatures(docs), "signatures")
    key = ["n_shingles", "h1", "h2"]
    classes = sets.where("n_shingles > 0 and doc_id is not null").groupBy(*key).agg(F.min(F.struct("doc_id", "sig", "roots")).alias("one"))
    reps = written(classes.select(*key, F.col("one.doc_id").alias("rep"), F.col("one.sig").alias("sig"), F.col("one.roots").alias("roots")), "classes")
    members = written(companions(reps), "companions")
    join = Join(docs, reps.select("rep", F.col("n_shingles").alias("n"), "sig"), written(trails(members), "trails"))
    join.run(members)
    label = join.labelled(reps.select("rep", *key)).select(*key, "label")
    out = sets.select("doc_id", *key).join(label, key, "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("label", "doc_id"))
    kept = F.coalesce(F.col("doc_id") == component, F.lit(True))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), kept.alias("kept"))


def op8_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


OP8_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
    '[^\x20\x09-\x0D]+'), []) AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i+4], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w)-4, 1)+1)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM s x JOIN s y ON x.g = y.g AND x.doc_id <> y.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p JOIN n na ON na.doc_id = a JOIN n nb ON nb.doc_id = b WHERE 100*k >= 75*(na.n + nb.n - k)),
r AS (SELECT doc_id AS a, doc_id AS b FROM w UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
c AS (SELECT a, min(b) AS m FROM r GROUP BY a)
SELECT w.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, m AS component_id, w.doc_id = m AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id JOIN c ON c.a = w.doc_id
"""
