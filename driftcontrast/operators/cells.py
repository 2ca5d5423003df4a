"""The adaptive binner on rank cells: how bins are found in large panes.

Every continuous feature is cut into rank cells once, by mergeable sketches; a feature of few values has one cell for each
of them, which loses nothing. One more scan counts the cells of every combination, with partial aggregation before the
shuffle, and what is counted is bounded by cells and frequent categories, whatever the pane. All rounds of splitting then
work on those counts, so a deeper tree costs no further scan. A cut is the border of the cell that holds the median.

A feature alone is cut once, at its exact median, which is found by narrowing a bracket of ranks with sketches.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Sequence
from itertools import combinations_with_replacement

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from driftcontrast.config import Config
from driftcontrast.operators import binning
from driftcontrast.operators.binning import REST, Combo, Region
from driftcontrast.plans.planner import batches
from driftcontrast.schema import INF, literal, quoted

#: Values that the last step of an exact median may hold; a bracket of more is narrowed again.
MOST_VALUES = 200_000


def clean(x: str) -> Column:
    """A value, or null for null and NaN. Adding 0 makes one zero of both."""
    v = F.col(x).cast("double") + F.lit(0.0)
    return F.when(~F.isnan(v), v)


def axis_edges(df: DataFrame, axes: Sequence[str], cells: int) -> tuple[int, dict[str, list[float]], dict[str, tuple[float, float]]]:
    """Rows, inner borders of each feature's cells (each an actual value), and least and greatest values; in one job."""
    points = [k / cells for k in range(1, cells)]
    parts = [F.count("*").alias("n")]
    for i, x in enumerate(axes):
        parts += [F.min(clean(x)).alias(f"a{i}"), F.max(clean(x)).alias(f"b{i}"), F.percentile_approx(clean(x), points, 10 * cells).alias(f"q{i}")]
    row = df.agg(*parts).first()
    edges, ranges = {}, {}
    for i, x in enumerate(axes):
        least, most = row[f"a{i}"], row[f"b{i}"]
        edges[x] = sorted({e for e in row[f"q{i}"] or [] if e < most})
        ranges[x] = (least, most) if least is not None else (0.0, 0.0)
    return row["n"], edges, ranges


def with_cells(df: DataFrame, edges: dict[str, list[float]], names: dict[str, str]) -> DataFrame:
    """df with the number of each feature's cell (edge[k-1], edge[k]]; null has none. By binary search on the JVM."""
    from pyspark.ml.feature import Bucketizer

    # The bucketizer's ranges hold their lower ends, so it is given the mirror image.
    cut = [x for x in edges if edges[x]]
    out = df.withColumns({f"_m{i}": F.lit(0.0) - clean(x) for i, x in enumerate(cut)})
    if cut:
        mirrored = [[-INF, *sorted(0.0 - e for e in edges[x]), INF] for x in cut]
        out = Bucketizer(splitsArray=mirrored, inputCols=[f"_m{i}" for i in range(len(cut))], outputCols=[f"_b{i}" for i in range(len(cut))], handleInvalid="keep").transform(out)
    made = {names[x]: F.when(F.col(f"_m{i}").isNotNull(), F.lit(len(edges[x])) - F.col(f"_b{i}")).cast("int") for i, x in enumerate(cut)}
    made |= {names[x]: F.when(clean(x).isNotNull(), F.lit(0)) for x in edges if not edges[x]}
    return out.withColumns(made).drop(*(f"_{c}{i}" for i in range(len(cut)) for c in "mb"))


def frequent_categories(df: DataFrame, sets: Sequence[tuple[str, ...]], total: int, cfg: Config) -> dict[tuple[str, ...], list[str]]:
    """The frequent value tuples of sets of categories, at most 1 / min_support for each; all others count as one."""
    out: dict[tuple[str, ...], list[str]] = {}
    for part in batches(sorted(sets), cfg.batch):
        rows = ", ".join(f"case when {Combo(s, ()).whole_sql()} then struct({k} as k, {Combo(s, ()).category_sql()} as g) end" for k, s in enumerate(part))
        counted = df.select(F.expr(f"explode(array({rows}))").alias("r")).where("r is not null").groupBy("r.k", "r.g").agg(F.count("*").alias("n"))
        for s in part:
            out[s] = []
        for r in counted.where(F.col("n") > cfg.min_support * total).collect():
            out[part[r.k]].append(r.g)
    return out


def coarse(edges: list[float], most: int) -> tuple[int, list[float]]:
    """How many cells become one, and the borders that are left, so that there are at most so many."""
    step = -(-(len(edges) + 1) // most)
    return step, edges[step - 1 :: step]


def fit(df: DataFrame, combos: Sequence[Combo], cfg: Config, total: int | None = None) -> list[Combo]:
    """Bins of every combination (Combo.bins), with their counts. df is read three times: cache or write it first.

    total: the rows of df, where the caller knows them.
    """
    alone = [c for c in combos if not c.categorical and len(c.continuous) == 1]
    joint = [c for c in combos if c.categorical or len(c.continuous) > 1]
    if alone:
        _fit_alone(df, alone, total)
    if joint:
        _fit_joint(df, joint, cfg)
    for c in combos:
        c.bins = binning.merge_regions(c, cfg)
    return list(combos)


def _fit_joint(df: DataFrame, combos: list[Combo], cfg: Config) -> None:
    axes = sorted({x for c in combos for x in c.continuous})
    categories = sorted({f for c in combos for f in c.categorical})
    total, edges, ranges = axis_edges(df.select(*axes), axes, cfg.cells)
    frequent = frequent_categories(df.select(*categories), {c.categorical for c in combos if c.categorical}, total, cfg) if categories else {}
    names = {x: f"_c{i}" for i, x in enumerate(axes)}
    sums = [c for c in combos if not c.categorical]
    wanted = sorted({x for c in sums for x in c.continuous})
    kept = with_cells(df.select(*categories, *axes), edges, names).select(*categories, *names.values(), *wanted).persist()
    try:
        for group, part in ((g, p) for g in (False, True) for p in batches([c for c in combos if bool(c.categorical) != g], 2 * cfg.batch)):
            _count_and_split(kept, part, group, edges, ranges, names, frequent, total, cfg)
    finally:
        kept.unpersist()


def _count_and_split(rows: DataFrame, combos: list[Combo], with_sums: bool, edges, ranges, names, frequent, total: int, cfg: Config) -> None:
    most_axes = max(len(c.continuous) for c in combos)
    grids, structs = [], []
    for k, c in enumerate(combos):
        d = len(c.continuous)
        grid = [coarse(edges[x], max(2, int(round((cfg.cells if d == 1 else 9 * cfg.cells) ** (1 / d))))) for x in c.continuous]
        grids.append(grid)
        place = "0L"
        for x, (step, own) in zip(c.continuous, grid, strict=True):
            place = f"({place} * {len(own) + 1} + least({names[x]} div {step}, {len(own)}))"
        here = " and ".join([f"{names[x]} is not null" for x in c.continuous] + [f"{quoted(f)} is not null" for f in c.categorical])
        g = "''"
        if c.categorical:
            some = ", ".join(map(literal, frequent[c.categorical])) or "null"
            g = f"case when {c.category_sql()} in ({some}) then {c.category_sql()} else {literal(REST)} end"
        fields = [f"{k} as k", f"{place} as place", f"{g} as g"]
        if with_sums:
            fields += [f"cast({quoted(c.continuous[i]) if i < d else 'null'} as double) as x{i}" for i in range(most_axes)]
        structs.append(f"case when {here} then struct({', '.join(fields)}) end")
    pairs = list(combinations_with_replacement(range(most_axes), 2)) if with_sums else []
    more = [F.sum(f"x{i}").alias(f"s{i}") for i in range(most_axes) if with_sums] + [F.sum(F.col(f"x{i}") * F.col(f"x{j}")).alias(f"s{i}{j}") for i, j in pairs]
    counted = rows.select(F.expr(f"explode(array({', '.join(structs)}))").alias("r")).where("r is not null").select("r.*").groupBy("k", "place", "g").agg(F.count("*").alias("n"), *more)
    found = counted.toArrow().to_pydict()  # cells times frequent categories of each combination
    at = np.array(found["k"], np.int64)
    place, n = (np.array(found[c], np.int64) for c in ("place", "n"))
    g = np.array(found["g"], object)
    s = {c: np.array(v, float) for c, v in found.items() if c[0] == "s"}
    for k, c in enumerate(combos):
        own = np.flatnonzero(at == k)
        own = own[np.lexsort((g[own].astype(str), place[own]))]
        index, rest = [], place[own]
        for _, inner in reversed(grids[k]):
            index.append(rest % (len(inner) + 1))
            rest = rest // (len(inner) + 1)
        c.ranges = [ranges[x] for x in c.continuous]
        split(c, index[::-1], [inner for _, inner in grids[k]], g[own], n[own], {x: v[own] for x, v in s.items()}, total, cfg)


def split(combo: Combo, index: list[np.ndarray], edges: list[list[float]], g: np.ndarray, n: np.ndarray, sums: dict[str, np.ndarray], total: int, cfg: Config) -> None:
    """The tree of a combination from its counted cells. index: the cell on each axis of each count."""
    d, next_id = len(edges), 2

    def region(id_: int, box, rows: np.ndarray) -> Region:
        counts: dict[str, int] = defaultdict(int)
        for name, m in zip(g[rows].tolist(), n[rows].tolist(), strict=True):
            counts[name] += m
        own = {x[1:]: float(np.nansum(v[rows])) for x, v in sums.items()}
        return Region(id_, [box], dict(counts), (own | {"n": float(n[rows].sum())}) if sums else {})

    combo.root = region(1, ((-INF, INF),) * d, np.arange(len(n)))
    open_ = [(combo.root, np.arange(len(n)))]
    for _ in range(cfg.max_depth):
        later = []
        for r, rows in open_:
            if not len(rows):
                continue
            cells = []
            for a in range(d):
                weight = np.cumsum(np.bincount(index[a][rows], weights=n[rows], minlength=len(edges[a]) + 1))
                cells.append(int(np.searchsorted(weight, weight[-1] / 2)))
            cuts = tuple(edges[a][i] if i < len(edges[a]) else combo.ranges[a][1] for a, i in enumerate(cells))
            side = sum((index[a][rows] > i).astype(int) << a for a, i in enumerate(cells))
            boxes = binning.split_region(r, cuts, next_id)
            parts = [rows[side == k] for k in range(1 << d)]
            children = [region(b.id, b.boxes[0], p) for b, p in zip(boxes, parts, strict=True)]
            if binning.should_split(combo, r, children, total, cfg):
                r.cuts, r.children = cuts, children
                next_id += len(children)
                later += [(c, p) for c, p in zip(children, parts, strict=True) if c.n]
        open_ = later


def _fit_alone(df: DataFrame, combos: list[Combo], total: int | None = None) -> None:
    """One cut at the exact median of each feature."""
    features = [c.continuous[0] for c in combos]
    medians, ranges = small_medians(df, features) if total is not None and total <= MOST_VALUES else exact_medians(df, features)
    sides = [x for i, f in enumerate(features) if medians[f] is not None for x in (F.count_if(clean(f) <= medians[f]).alias(f"l{i}"), F.count_if(clean(f) > medians[f]).alias(f"h{i}"))]
    row = df.agg(*sides).first() if sides else None
    for i, c in enumerate(combos):
        m = medians[c.continuous[0]]
        low, high = (row[f"l{i}"], row[f"h{i}"]) if m is not None else (0, 0)
        c.ranges = [ranges[c.continuous[0]]]
        c.root = Region(1, [((-INF, INF),)], {"": low + high} if low + high else {})
        if low and high:
            c.root.cuts = (m,)
            c.root.children = binning.split_region(c.root, (m,), 2)
            for child, n in zip(c.root.children, (low, high), strict=True):
                child.counts = {"": n}


def small_medians(df: DataFrame, features: Sequence[str]) -> tuple[dict[str, float | None], dict[str, tuple[float, float]]]:
    """What exact_medians gives, in one job: for at most MOST_VALUES rows, so no bracket has to be narrowed."""
    held = df.select(*(clean(x).alias(f"v{i}") for i, x in enumerate(features)))
    ends = [f for i in range(len(features)) for f in (F.min(f"v{i}").alias(f"a{i}"), F.max(f"v{i}").alias(f"b{i}"), binning.cut_column("median", f"v{i}").alias(f"q{i}"))]
    row = held.agg(*ends).first()
    ranges = {x: (row[f"a{i}"], row[f"b{i}"]) if row[f"a{i}"] is not None else (0.0, 0.0) for i, x in enumerate(features)}
    return {x: row[f"q{i}"] for i, x in enumerate(features)}, ranges


def exact_medians(df: DataFrame, features: Sequence[str], most: int = MOST_VALUES) -> tuple[dict[str, float | None], dict[str, tuple[float, float]]]:
    """The lower median of each feature, and its range. Each job looks at all features that are still open.

    Sketches name a bracket around the median, exact counts say which ranks it holds, and that is repeated inside the
    bracket until few enough distinct values are left to be counted one by one. No job shuffles rows.
    """
    measures = ((F.count, "n"), (F.min, "a"), (F.max, "b"), (F.approx_count_distinct, "d"))
    first = df.agg(*(f(clean(x)).alias(f"{m}{i}") for i, x in enumerate(features) for f, m in measures)).first()
    medians: dict[str, float | None] = {}
    ranges, open_ = {}, {}
    for i, x in enumerate(features):
        n, a, b = first[f"n{i}"], first[f"a{i}"], first[f"b{i}"]
        ranges[x] = (a, b) if n else (0.0, 0.0)
        if not n or a == b:
            medians[x] = a
        else:
            open_[x] = (a, b, (n + 1) // 2, n, first[f"d{i}"], 3e-4)  # bracket, rank in it, values and distinct ones in it, half width
    while open_:
        names = list(open_)
        held = df.select(*(F.when(clean(x).between(o[0], o[1]), clean(x)).alias(f"v{i}") for i, (x, o) in enumerate(open_.items())))
        # percentile_disc counts each distinct value, and the rank's middle is safe from rounding.
        exact = {i: F.expr(f"percentile_disc({(o[2] - 0.5) / o[3]!r}D) within group (order by v{i})") for i, o in enumerate(open_.values()) if o[4] <= most}
        near = {i: F.percentile_approx(f"v{i}", [max(0.0, (o[2] - 0.5) / o[3] - o[5]), min(1.0, (o[2] - 0.5) / o[3] + o[5])], 10_000) for i, o in enumerate(open_.values()) if o[4] > most}
        row = held.agg(*(c.alias(f"q{i}") for i, c in (exact | near).items())).first()
        for i in exact:
            medians[names[i]] = row[f"q{i}"]
            del open_[names[i]]
        if not near:
            continue
        ends = {i: row[f"q{i}"] for i in near}
        inside = {i: F.col(f"v{i}").between(*ends[i]) for i in near}
        tally = [x for i in near for x in (F.count_if(F.col(f"v{i}") < ends[i][0]).alias(f"u{i}"), F.count_if(inside[i]).alias(f"n{i}"), F.approx_count_distinct(F.when(inside[i], F.col(f"v{i}"))).alias(f"d{i}"))]
        row = held.agg(*tally).first()
        for i in near:
            a, b, rank, n, distinct, wide = open_[names[i]]
            under, here = row[f"u{i}"], row[f"n{i}"]
            if not under < rank <= under + here:
                open_[names[i]] = (a, b, rank, n, distinct, 4 * wide)
            elif ends[i][0] == ends[i][1]:
                medians[names[i]] = ends[i][0]
                del open_[names[i]]
            else:
                open_[names[i]] = (*ends[i], rank - under, here, row[f"d{i}"], 3e-4)
    return medians, ranges
