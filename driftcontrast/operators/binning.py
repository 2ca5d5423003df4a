"""Bins for continuous features, found from the data.

The adaptive binner splits the joint space of a combination's continuous features at a cut of each feature, again and
again while the parts differ (in their mix of category values, or, with continuous features alone, from independence),
and then merges neighbours that do not differ, smallest first. cells.py does that on counted rank cells, in three scans
of the rows however deep the tree. The other way, for cuts that are no medians and for exact medians of small panes, is
here: all combinations of a batch share each round's two jobs, one for the cuts of the open regions, one for the counts
in their children. A row's region is computed by a generated expression from the tree of cuts, so rows are never joined
with regions. Trees are bounded by the depth and go through the driver; rows never do.

Only a row with all of a combination's features (no null, no NaN) is in any of its regions.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Sequence
from dataclasses import dataclass, field
from itertools import combinations, product

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.functions.stats import chi2_critical, chi2_table
from driftcontrast.plans.planner import batches
from driftcontrast.schema import INF, Item, Pattern, literal, quoted

_SEP = "\x1f"
REST = "\x1erest"


@dataclass
class Region:
    """A box, or after a merge of any two, several; counts by category tuple, and sums for the correlation."""

    id: int
    boxes: list[tuple[tuple[float, float], ...]]
    counts: dict[str, int] = field(default_factory=dict)
    sums: dict[str, float] = field(default_factory=dict)
    cuts: tuple[float, ...] | None = None  # once split
    children: list[Region] = field(default_factory=list)

    @property
    def n(self) -> int:
        return sum(self.counts.values())

    @property
    def bounds(self) -> tuple[tuple[float, float], ...]:
        return self.boxes[0]

    def leaves(self) -> list[Region]:
        return [x for c in self.children for x in c.leaves()] if self.children else [self]


@dataclass
class Combo:
    """A combination of features and its tree of regions."""

    categorical: tuple[str, ...]
    continuous: tuple[str, ...]
    root: Region = None
    ranges: list[tuple[float, float]] = field(default_factory=list)
    bins: list[Region] = field(default_factory=list)

    @property
    def id(self) -> str:
        return ",".join(sorted(self.categorical + self.continuous))

    def child_index(self, cuts: Sequence[float]) -> Column:
        """Bit i: above the cut of axis i."""
        out = F.lit(0)
        for i, (x, c) in enumerate(zip(self.continuous, cuts, strict=True)):
            out = out + F.when(F.col(x).cast("double") > F.lit(float(c)), 1 << i).otherwise(0)
        return out

    def region(self) -> Column:
        """The id of the leaf that a row lies in."""

        def walk(r: Region) -> Column:
            if not r.children:
                return F.lit(r.id)
            index = self.child_index(r.cuts)
            out = None
            for k, c in enumerate(r.children):
                out = F.when(index == k, walk(c)) if out is None else out.when(index == k, walk(c))
            return out

        return walk(self.root)

    def category_sql(self) -> str:
        if not self.categorical:
            return "''"
        return f"concat_ws({literal(_SEP)}, {', '.join(f'cast({quoted(c)} as string)' for c in self.categorical)})"

    def category(self) -> Column:
        return F.expr(self.category_sql())

    def whole_sql(self) -> str:
        """Whether a row has every feature."""
        parts = [f"{quoted(c)} is not null" for c in self.categorical]
        parts += [f"{quoted(x)} is not null and not isnan(cast({quoted(x)} as double))" for x in self.continuous]
        return " and ".join(parts) or "true"

    def whole(self) -> Column:
        return F.expr(self.whole_sql())


def combos_of(features: dict[str, str], max_level: int) -> list[Combo]:
    """Combinations with a continuous feature, up to a length. features: name to 'categorical' or 'continuous'."""
    out = []
    for level in range(1, max_level + 1):
        for names in combinations(sorted(features), level):
            cont = tuple(f for f in names if features[f] == "continuous")
            if cont:
                out.append(Combo(tuple(f for f in names if features[f] != "continuous"), cont))
    return out


def cut_column(how: str, x: str) -> Column:
    """The cut of an axis in a region; null where it has no value. The median is the lower one, an actual value: it counts
    every distinct value of a region, which is for panes of bounded size."""
    if how == "mean":
        return F.avg(x)
    if how == "midpoint":
        return (F.min(x) + F.max(x)) / 2
    if how != "median":
        raise ValueError(f"no such cut: {how}")
    return F.expr(f"percentile_disc(0.5) within group (order by {x})")


def purity(counts: dict[str, int], sizes: dict[str, int], how: str = "ratio") -> float:
    """How much a region belongs to one category, each measured by its own size: 1 for one alone, 0 for an even mix."""
    shares = sorted((c / sizes[g] for g, c in counts.items() if c), reverse=True)
    if len(shares) < 2:
        return 1.0
    total = sum(shares)
    if how == "majority":
        return shares[0] / total
    if how == "gini":
        return sum((s / total) ** 2 for s in shares)
    return 1 - shares[1] / shares[0]


def correlation(sums: dict[str, float], d: int) -> float:
    """The mean absolute correlation of the axes' pairs; 0 where an axis does not vary."""
    n, found = sums.get("n", 0.0), []
    if not n:
        return 0.0
    for i, j in combinations(range(d), 2):
        vi, vj = (n * sums[f"{k}{k}"] - sums[f"{k}"] ** 2 for k in (i, j))
        bottom = math.sqrt(max(vi, 0.0) * max(vj, 0.0))
        found.append(abs(n * sums[f"{i}{j}"] - sums[f"{i}"] * sums[f"{j}"]) / bottom if bottom > 1e-12 * max(1.0, n) else 0.0)
    return min(1.0, sum(found) / len(found)) if found else 0.0


def should_split(combo: Combo, parent: Region, children: Sequence[Region], total: int, cfg: Config) -> bool:
    """Whether the children of a region differ enough to keep them."""
    if sum(1 for c in children if c.n) < 2:
        return False
    if not combo.categorical:
        if len(combo.continuous) == 1:
            return parent is combo.root  # neither purity nor correlation: one cut
        # Against independent axes: where values tie, a median does not halve its axis. Margins take a degree each.
        n, d = [c.n for c in children], len(combo.continuous)
        total = sum(n)
        upper = [sum(x for k, x in enumerate(n) if k >> a & 1) / total for a in range(d)]
        expected = [total * math.prod(u if k >> a & 1 else 1 - u for a, u in enumerate(upper)) for k in range(len(n))]
        if min(expected) < cfg.min_expected:
            return False
        dof = len(n) - 1 - d
        return dof > 0 and sum((x - e) ** 2 / e for x, e in zip(n, expected, strict=True)) > chi2_critical(cfg.alpha, dof)
    if parent.n < cfg.min_support * total or len(parent.counts) < 2:
        return False
    names = sorted(parent.counts)
    stat, dof, least = chi2_table([[c.counts.get(g, 0) for g in names] for c in children])
    return dof > 0 and least >= cfg.min_expected and stat > chi2_critical(cfg.alpha, dof)


def split_region(parent: Region, cuts: Sequence[float], first_id: int) -> list[Region]:
    """The boxes on either side of a cut of each axis."""
    d = len(cuts)
    out = []
    for k in range(1 << d):
        box = tuple((cuts[i], hi) if k >> i & 1 else (lo, cuts[i]) for i, (lo, hi) in enumerate(parent.bounds))
        out.append(Region(first_id + k, [box]))
    return out


def volume(region: Region, ranges: Sequence[tuple[float, float]]) -> float:
    """By the data's ranges, each of which counts 1; infinite faces end at the data."""
    total = 0.0
    for box in region.boxes:
        v = 1.0
        for (lo, hi), (least, most) in zip(box, ranges, strict=True):
            wide = most - least
            v *= max(0.0, min(hi, most) - max(lo, least)) / wide if wide > 0 else 1.0
        total += v
    return total


def joined_box(a: Sequence[tuple[float, float]], b: Sequence[tuple[float, float]]) -> tuple | None:
    """The union of two boxes where they share a whole face."""
    differ = [i for i in range(len(a)) if a[i] != b[i]]
    if len(differ) != 1:
        return None
    (i,) = differ
    if a[i][1] != b[i][0] and b[i][1] != a[i][0]:
        return None
    out = list(a)
    out[i] = (min(a[i][0], b[i][0]), max(a[i][1], b[i][1]))
    return tuple(out)


def touching(a: Sequence[tuple[float, float]], b: Sequence[tuple[float, float]]) -> bool:
    """Whether two boxes share part of a face."""
    meet = [max(x[0], y[0]) <= min(x[1], y[1]) for x, y in zip(a, b, strict=True)]
    flat = sum(max(x[0], y[0]) == min(x[1], y[1]) for x, y in zip(a, b, strict=True))
    return all(meet) and flat == 1


def merge_regions(combo: Combo, cfg: Config) -> list[Region]:
    """Merges neighbours that do not differ, always the smallest region first."""
    sizes: dict[str, int] = defaultdict(int)
    live = {r.id: r for r in combo.root.leaves()}
    for r in live.values():
        for g, c in r.counts.items():
            sizes[g] += c
    d = len(combo.continuous)

    def measure(r: Region) -> float:
        return purity(r.counts, sizes, cfg.purity) if combo.categorical else correlation(r.sums, d)

    def alike(a: Region, b: Region) -> float | None:
        """The statistic by which two regions differ, or None where they do."""
        if abs(measure(a) - measure(b)) >= cfg.merge_gap:
            return None
        if combo.categorical:
            names = sorted({*a.counts, *b.counts})
            stat, dof, _ = chi2_table([[x.counts.get(g, 0) for g in names] for x in (a, b)])
        else:
            total, wide = a.n + b.n, volume(a, combo.ranges) + volume(b, combo.ranges)
            if not total or not wide:
                return 0.0
            stat, dof = 0.0, 1
            for x in (a, b):
                expected = total * volume(x, combo.ranges) / wide
                stat += (x.n - expected) ** 2 / expected if expected else (math.inf if x.n else 0.0)
        return stat if dof < 1 or stat <= chi2_critical(cfg.alpha, dof) else None

    done: set[int] = set()
    if not combo.categorical and d == 1:
        return list(live.values())
    while open_ := [r for r in live.values() if r.id not in done]:
        small = min(open_, key=lambda r: (volume(r, combo.ranges), r.id))
        best = None
        for other in live.values():
            if other is small:
                continue
            box = joined_box(small.bounds, other.bounds) if len(small.boxes) == len(other.boxes) == 1 else None
            near = box or (cfg.allow_nonbox and any(touching(x, y) for x in small.boxes for y in other.boxes))
            if near and (stat := alike(small, other)) is not None and (best is None or (stat, other.id) < best[:2]):
                best = (stat, other.id, other, box)
        if best is None:
            done.add(small.id)
            continue
        _, _, other, box = best
        counts = {g: small.counts.get(g, 0) + other.counts.get(g, 0) for g in {*small.counts, *other.counts}}
        sums = {k: small.sums.get(k, 0.0) + other.sums.get(k, 0.0) for k in {*small.sums, *other.sums}}
        both = Region(min(small.id, other.id), [box] if box else small.boxes + other.boxes, counts, sums)
        del live[small.id], live[other.id]
        live[both.id] = both
        done -= {r.id for r in live.values()}  # its neighbours may fit it now
    return sorted(live.values(), key=lambda r: r.id)


def _axes(combos: Sequence[Combo]) -> int:
    return max(len(c.continuous) for c in combos)


def _exploded(df: DataFrame, active: Sequence[Combo], extra) -> DataFrame:
    """Rows times combinations: (k, region, g, x0, x1, ...) for the combinations that a row is whole in."""
    rows, most = [], _axes(active)
    for k, c in enumerate(active):
        xs = [F.col(x).cast("double") for x in c.continuous] + [F.lit(None).cast("double")] * (most - len(c.continuous))
        fields = [F.lit(k).alias("k"), c.region().cast("int").alias("region"), c.category().alias("g")]
        fields += [x.alias(f"x{i}") for i, x in enumerate(xs)] + [extra(c).alias("child")]
        rows.append(F.when(c.whole(), F.struct(*fields)))
    return df.select(F.explode(F.array(*rows)).alias("r")).where("r is not null").select("r.*")


def fit(df: DataFrame, combos: Sequence[Combo], cfg: Config, total: int | None = None) -> list[Combo]:
    """Bins of every combination (Combo.bins), with their counts: on rank cells, or (cells = 0, or cuts that are no
    medians) with two scans of the rows for each round of splits. total: the rows of df, where the caller knows them."""
    if cfg.cells and cfg.cut == "median":
        from driftcontrast.operators import cells

        return cells.fit(df, combos, cfg, total)
    out = []
    for part in batches(list(combos), cfg.batch):
        out += _fit_batch(df, list(part), cfg)
    return out


def _fit_batch(df: DataFrame, combos: list[Combo], cfg: Config) -> list[Combo]:
    names = sorted({f for c in combos for f in (*c.categorical, *c.continuous)})
    data = df.select(*names)
    axes = sorted({x for c in combos for x in c.continuous})
    clean = [F.when(~F.isnan(F.col(x).cast("double")), F.col(x).cast("double")) for x in axes]
    ends = data.agg(F.count("*").alias("n"), *(f(c).alias(f"{m}{i}") for i, c in enumerate(clean) for m, f in (("a", F.min), ("b", F.max)))).first()
    where = {x: (ends[f"a{i}"], ends[f"b{i}"]) for i, x in enumerate(axes)}
    total = ends["n"]
    opened: dict[int, list[Region]] = {}
    for k, c in enumerate(combos):
        c.root = Region(1, [((-INF, INF),) * len(c.continuous)])
        c.ranges = [where[x] if where[x][0] is not None else (0.0, 0.0) for x in c.continuous]
        opened[k] = [c.root]
    ids = dict.fromkeys(range(len(combos)), 2)
    for depth in range(cfg.max_depth):
        todo = [k for k in opened if opened[k]]
        if not todo:
            break
        active = [combos[k] for k in todo]
        rows = _exploded(data, active, lambda c: F.lit(0))
        wanted = F.lit(False)
        for i, k in enumerate(todo):
            wanted = wanted | ((F.col("k") == i) & F.col("region").isin([r.id for r in opened[k]]))
        rows = rows.where(wanted)
        cuts = _cuts(rows, cfg, _axes(active))
        # Children of every open region, as if it were split.
        for i, k in enumerate(todo):
            for r in opened[k]:
                found = cuts.get((i, r.id))
                r.cuts = tuple(found[: len(combos[k].continuous)]) if found and all(x is not None for x in found[: len(combos[k].continuous)]) else None

        def child(c: Combo, todo=todo, active=active) -> Column:
            k = todo[active.index(c)]
            out = F.lit(-1)
            region = c.region()
            for r in opened[k]:
                if r.cuts:
                    out = F.when(region == r.id, c.child_index(r.cuts)).otherwise(out)
            return out

        counted = _exploded(data, active, child).where(wanted)
        sums = []
        if any(not c.categorical and len(c.continuous) > 1 for c in active):
            most = _axes(active)
            x = [F.col(f"x{i}") for i in range(most)]
            sums = [F.sum(x[i]).alias(f"s{i}") for i in range(most)] + [F.sum(x[i] * x[j]).alias(f"s{i}{j}") for i in range(most) for j in range(i, most)]
        result = counted.groupBy("k", "region", "child", "g").agg(F.count("*").alias("n"), *sums).collect()  # regions x categories
        seen: dict[tuple[int, int], dict[int, tuple[dict, dict]]] = defaultdict(dict)
        for r in result:
            own = seen[r.k, r.region].setdefault(r.child, ({}, defaultdict(float)))
            own[0][r.g] = own[0].get(r.g, 0) + r.n
            own[1]["n"] += r.n
            for name in (s for s in r.asDict() if s[0] == "s" and r[s] is not None):
                own[1][name[1:]] += r[name]
        for i, k in enumerate(todo):
            c, next_ = combos[k], []
            for r in opened[k]:
                parts = seen.get((i, r.id), {})
                if depth == 0:
                    for counts, sums_ in parts.values():
                        for g, n in counts.items():
                            r.counts[g] = r.counts.get(g, 0) + n
                        for name, v in sums_.items():
                            r.sums[name] = r.sums.get(name, 0.0) + v
                    _lump(r, cfg, total)
                if not r.cuts:
                    continue
                children = split_region(r, r.cuts, ids[k])
                for j, ch in enumerate(children):
                    counts, sums_ = parts.get(j, ({}, {}))
                    ch.counts, ch.sums = dict(counts), dict(sums_)
                    _lump_like(ch, c.root)
                if should_split(c, r, children, total, cfg):
                    r.children = children
                    ids[k] += len(children)
                    next_ += [ch for ch in children if ch.n]
            opened[k] = next_
    for c in combos:
        c.bins = merge_regions(c, cfg)
    return combos


def _lump(r: Region, cfg: Config, total: int) -> None:
    """Category tuples that are not frequent count as one, which bounds what the driver holds."""
    rare = [g for g, n in r.counts.items() if n <= cfg.min_support * total]
    if len(rare) > 1:
        r.counts[REST] = sum(r.counts.pop(g) for g in rare)


def _lump_like(r: Region, root: Region) -> None:
    if REST in root.counts and (rare := [g for g in r.counts if g not in root.counts]):
        r.counts[REST] = sum(r.counts.pop(g) for g in rare)


def _cuts(rows: DataFrame, cfg: Config, most: int) -> dict[tuple[int, int], list[float]]:
    """The cut of each axis in each open region."""
    axes = range(most)
    if cfg.cut == "best_of_q":
        return _best_cuts(rows, most)
    found = rows.groupBy("k", "region").agg(*(cut_column(cfg.cut, f"x{i}").alias(f"c{i}") for i in axes))
    return {(r.k, r.region): [r[f"c{i}"] for i in axes] for r in found.collect()}  # one row for each open region


def _best_cuts(rows: DataFrame, most: int, q: int = 9) -> dict[tuple[int, int], list[float]]:
    """Of q quantiles of each axis the one by whose two sides the categories differ most."""
    points = [k / (q + 1) for k in range(1, q + 1)]
    quantiles = rows.groupBy("k", "region").agg(*(F.percentile_approx(f"x{i}", points, 10_000).alias(f"q{i}") for i in range(most))).collect()
    grid = rows.sparkSession.createDataFrame([(r.k, r.region, *(r[f"q{i}"] for i in range(most))) for r in quantiles], ", ".join(["k int, region int", *(f"q{i} array<double>" for i in range(most))]))
    met = rows.join(F.broadcast(grid), ["k", "region"])  # one row for each open region
    below = lambda i: F.transform(f"q{i}", lambda p: F.when(F.col(f"x{i}") <= p, 1).otherwise(0))
    counts = [F.count_if(F.element_at(below(i), j + 1) == 1).alias(f"n{i}_{j}") for i in range(most) for j in range(q)]
    seen = defaultdict(list)
    for r in met.groupBy("k", "region", "g").agg(F.count("*").alias("n"), *counts).collect():
        seen[r.k, r.region].append(r)
    out = {}
    for r in quantiles:
        own = []
        for i in range(most):
            if r[f"q{i}"] is None:
                own.append(None)
                continue
            stats = [chi2_table([[x[f"n{i}_{j}"] for x in seen[r.k, r.region]], [x["n"] - x[f"n{i}_{j}"] for x in seen[r.k, r.region]]])[0] for j in range(q)]
            own.append(r[f"q{i}"][max(range(q), key=lambda j: (stats[j], -abs(j - q // 2)))])
        out[r.k, r.region] = own
    return out


def bin_items(combo: Combo, region: Region) -> list[Item]:
    """The interval items of a bin; of a union that is no box, those of its hull."""
    out = []
    for i, x in enumerate(combo.continuous):
        out.append(Item(x, None, min(b[i][0] for b in region.boxes), max(b[i][1] for b in region.boxes)))
    return out


def frequent_bins(combo: Combo, total: int, cfg: Config) -> list[tuple[Pattern, int]]:
    """Frequent itemsets of a combination: each category tuple in each final bin."""
    return [(pattern_in(combo, r, g), n) for r in combo.bins for g, n in r.counts.items() if g != REST and n > cfg.min_support * total]


def bin_counts(df: DataFrame, combos: Sequence[Combo], flags: dict[str, Column], size: int) -> DataFrame:
    """(k, bin, g, cnt_<flag>...) of the category tuples in the final bins of fitted combinations. One scan for each size of them."""
    out = None
    for part in batches(list(enumerate(combos)), size):
        rows = []
        for k, c in part:
            boxes = (" or ".join("(" + " and ".join(Item(x, None, lo, hi).sql() for x, (lo, hi) in zip(c.continuous, box, strict=True)) + ")" for box in r.boxes) for r in c.bins)
            place = " ".join(f"when {box} then {i}" for i, box in enumerate(boxes))
            rows.append(f"case when {c.whole_sql()} then struct({k} as k, case {place} end as bin, {c.category_sql()} as g) end")
        flags_ = [F.coalesce(v, F.lit(False)).alias(f) for f, v in flags.items()]
        met = df.select(F.expr(f"explode(array({', '.join(rows)}))").alias("r"), *flags_).where("r is not null").select("r.*", *flags)
        one = met.groupBy("k", "bin", "g").agg(*(F.count_if(f).alias(f"cnt_{f}") for f in flags))
        out = one if out is None else out.unionByName(one)
    return out


def pattern_in(combo: Combo, region: Region, g: str) -> Pattern:
    """The itemset of a category tuple in a bin."""
    values = g.split(_SEP) if combo.categorical else []
    return Pattern.of([*bin_items(combo, region), *(Item(f, v) for f, v in zip(combo.categorical, values, strict=True))])


def bins_table(spark, combos: Sequence[Combo], cfg: Config) -> DataFrame:
    """BINS of fitted combinations."""
    rows = []
    for c in combos:
        sizes: dict[str, int] = defaultdict(int)
        for r in c.bins:
            for g, n in r.counts.items():
                sizes[g] += n
        for r in c.bins:
            m = purity(r.counts, sizes, cfg.purity) if c.categorical else correlation(r.sums, len(c.continuous)) if len(c.continuous) > 1 else None
            rows.append((c.id, r.id, [(i.feature, i.lo, i.hi) for i in bin_items(c, r)], m, r.n))
    return spark.createDataFrame(rows, schema.BINS)


# Assigning rows to bins, and the bins that others use.


def assign_bins(df: DataFrame, column: str, edges: Sequence[float], name: str = "bin") -> DataFrame:
    """df with the number of the bin (edge[k-1], edge[k]] that a value lies in; null and NaN have none."""
    cuts = [float(e) for e in sorted(edges)]
    x = F.col(column).cast("double")
    inner = F.lit(0)
    for c in cuts:
        inner = inner + F.when(x > F.lit(c), 1).otherwise(0)
    return df.withColumn(name, F.when(x.isNotNull() & ~F.isnan(x), inner))


def join_bins(df: DataFrame, bins: DataFrame, column: str, cell: float) -> DataFrame:
    """df joined with many 1-D bins (bin, lo, hi; finite) by cells of a width: an equi-join that holds the range join."""
    x = F.col(column).cast("double")
    spread = bins.withColumn("_cell", F.explode(F.sequence(F.floor(F.col("lo") / cell), F.floor(F.col("hi") / cell))))
    return df.withColumn("_cell", F.floor(x / cell)).join(spread, "_cell").where((x > F.col("lo")) & (x <= F.col("hi"))).drop("_cell")


def fixed_bins(df: DataFrame, column: str, how: str, n: int, approximate: bool = True) -> list[float]:
    """Inner edges of n bins of equal width, or of equal frequency."""
    x = F.col(column).cast("double")
    if how == "width":
        lo, hi = df.agg(F.min(x), F.max(x)).first()
        return [] if lo is None else [lo + (hi - lo) * k / n for k in range(1, n)]
    points = [k / n for k in range(1, n)]
    agg = F.percentile_approx(x, points, 10_000) if approximate else F.expr(f"percentile(cast({column} as double), array({', '.join(map(str, points))}))")
    return sorted(set(df.agg(agg).first()[0] or []))


def ntile_bins(df: DataFrame, column: str, n: int, by: Sequence[str] = ()) -> DataFrame:
    """df with bins of equal numbers of rows within groups; without groups this is one sorted partition."""
    return df.withColumn("bin", F.ntile(n).over(W.partitionBy(*by).orderBy(column)))


def quadrants(cuts: Sequence[float]) -> list[tuple[tuple[float, float], ...]]:
    """The boxes of one split of the whole space."""
    return [tuple((c, INF) if k else (-INF, c) for k, c in zip(side, cuts, strict=True)) for side in product((0, 1), repeat=len(cuts))]
