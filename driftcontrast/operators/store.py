"""The pattern store: versions of the frequent itemsets of a window, and the rules by which a pane changes them."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast import schema
from driftcontrast.config import Config
from driftcontrast.functions.expressions import running_support, slide_support, warm_support
from driftcontrast.operators import binning, boundary, mining, reservoir, scoring
from driftcontrast.operators.support import count_combos, count_patterns
from driftcontrast.plans.planner import batches
from driftcontrast.schema import Pattern
from driftcontrast.sources.tables import read_reservoir, shared_dir, write_reservoir


@dataclass
class Entry:
    """A row of the store. state: active, or candidate on probation."""

    pattern: Pattern
    state: str
    support: float
    actual: float
    last_pane: float
    first_pane: int
    days: int
    checked: int
    ring: dict[int, tuple[int, int]] = field(default_factory=dict)  # pane to (count, rows); exact mode only

    def row(self, version: int) -> tuple:
        p = self.pattern
        return (*p.head(), p.n_continuous, self.state, self.support, self.actual, self.last_pane, self.first_pane, self.days, self.checked, version)


def slid(s: float, current: float, expired: float, panes: int, cfg: Config) -> float:
    """A support after a pane: the mean while the window fills, then one pane in and one out. panes: with the new one."""
    w = cfg.window_panes
    out = warm_support(s, current, panes, w) if panes <= w else slide_support(s, current, expired, w)
    return min(1.0, max(0.0, out))


def needs_update(s: float, current: float, cfg: Config) -> bool:
    return cfg.trigger == "always" or s != current


@dataclass
class Stream:
    """The state between panes: entries, reservoir, votes, sizes; and the log. Entries are patterns, never rows of data.

    Rows that are kept (the reservoir, and with policy rebuild the window's panes) are written under folder by pane, in the
    folder that all machines share, and read from there: nothing of a pane is read again once it is folded.
    """

    spec: dict[str, str]
    key: str
    cfg: Config
    sampling: bool = True
    policy: str = "update"  # or rebuild: mine every pane's window from scratch
    entries: dict[str, Entry] = field(default_factory=dict)
    sample: DataFrame | None = None
    votes: DataFrame | None = None
    sizes: dict[int, int] = field(default_factory=dict)
    log: list[tuple] = field(default_factory=list)
    changes: list[tuple[int, str, str]] = field(default_factory=list)
    folder: str | None = None

    def table(self, spark: SparkSession) -> DataFrame:
        version = max(self.sizes, default=0)
        return spark.createDataFrame([e.row(version) for _, e in sorted(self.entries.items())], schema.STORE)

    def stats(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.log, schema.PANE_STATS)

    def saved(self) -> str:
        """What the store's table does not hold, as JSON: sizes of panes, counts of the window by pattern, the rows' folder."""
        rings = {e.pattern.id: [[p, *c] for p, c in e.ring.items()] for e in self.entries.values() if e.ring and self.cfg.expired == "exact"}
        return json.dumps({"sizes": [[p, n] for p, n in self.sizes.items()], "rings": rings, "folder": self.folder})

    def restored(self, table: DataFrame, saved: str) -> Stream:
        """The stream after the version of a table and what was saved with it; the reservoir is read from its files."""
        kept = json.loads(saved)
        self.sizes, self.folder = {p: n for p, n in kept["sizes"]}, kept["folder"]
        rings = kept["rings"]
        for r in table.collect():  # one row for each pattern
            p = Pattern.from_rows(r["items"])
            ring = {q: (c, n) for q, c, n in rings.get(p.id, [])}
            self.entries[p.id] = Entry(p, r["state"], r["support"], r["actual_support"], r["last_pane_support"], r["first_pane"], r["days_in_store"], r["last_checked"], ring)
        if self.folder and self.sizes:
            self.sample = read_reservoir(table.sparkSession, f"{self.folder}/reservoir", max(self.sizes), self.cfg)
        return self

    def population(self) -> float:
        """Rows that the window stands for: its panes times their mean size."""
        last = [self.sizes[p] for p in sorted(self.sizes)[-self.cfg.window_panes :]]
        return self.cfg.window_panes * (sum(last) / len(last)) if last else 0.0

    def window_rows(self) -> int:
        return sum(self.sizes[p] for p in sorted(self.sizes)[-self.cfg.window_panes :])

    def note(self, pane: int, what: str, p: Pattern) -> None:
        self.changes.append((pane, what, p.id))

    # One pane

    def chosen(self, pane: int) -> tuple[set[str], float]:
        """The patterns to check in a pane, and the mean probability."""
        if not self.entries:
            return set(), 0.0
        if not self.sampling:
            return set(self.entries), 1.0
        votes = {r.pattern_id: (r.up, r.down) for r in scoring.tally(self.votes).collect()} if self.votes is not None else {}  # one row for each pattern
        held = ((e.pattern.id, e.pattern.combo_id, e.days, e.support, e.last_pane) for e in self.entries.values())
        return scoring.drawn(held, votes, pane, self.cfg)

    def expired(self, e: Entry, estimates: dict[str, float], pane: int) -> float:
        if self.cfg.expired == "exact":
            c, n = e.ring.get(pane - self.cfg.window_panes, (0, 0))
            return c / n if n else 0.0
        return estimates.get(e.pattern.id, 0.0)

    def count(self, df: DataFrame, patterns: list[Pattern]) -> dict[str, int]:
        return {r["pattern"].id: r["cnt_all"] for r in count_patterns(df, patterns, size=self.cfg.expressions)}

    def slide(self, e: Entry, cnt: int, n: int, out: float, pane: int) -> None:
        current = cnt / n if n else 0.0
        if self.cfg.expired == "exact":
            e.ring[pane] = (cnt, n)
            e.ring = {p: c for p, c in e.ring.items() if p > pane - self.cfg.window_panes}
            total = sum(m for _, m in e.ring.values())
            e.support = sum(c for c, _ in e.ring.values()) / total if total and e.first_pane == min(e.ring) or len(e.ring) >= min(len(self.sizes), self.cfg.window_panes) else slid(e.support, current, out, len(self.sizes), self.cfg)
        elif needs_update(e.support, current, self.cfg):
            e.support = slid(e.support, current, out, len(self.sizes), self.cfg)
        e.days += 1
        if e.state == "candidate":
            e.actual = running_support(e.actual, current, e.days)
        e.last_pane, e.checked = current, pane

    def judge(self, e: Entry, pane: int) -> None:
        """Promotes, keeps or drops an entry after its support was slid."""
        least, name = self.cfg.min_support, e.pattern.id
        if e.state == "candidate":
            if e.support > least:
                e.state = "active"
                self.note(pane, "promoted", e.pattern)
            elif e.actual <= least:
                del self.entries[name]
                self.note(pane, "purged", e.pattern)
        elif e.support <= least:
            del self.entries[name]
            self.note(pane, "retired", e.pattern)

    def admit(self, found: mining.Found, n: int, pane: int) -> None:
        """Patterns that are frequent in the pane and not in the store: active in the first pane, else on probation."""
        new = [(p, c) for p, c in found if p.id not in self.entries]
        if len(self.sizes) <= 1:
            for p, c in new:
                self.entries[p.id] = Entry(p, "active", c / n, c / n, c / n, pane, 1, pane, {pane: (c, n)})
                self.note(pane, "added", p)
            return
        patterns = [p for p, _ in new]
        if not new:
            return
        before = reservoir.estimate(self.sample, patterns, self.cfg.expressions)
        left = reservoir.expired_support(self.sample, patterns, pane, self.cfg.window_panes) if len(self.sizes) > self.cfg.window_panes else dict.fromkeys(before, 0.0)
        for p, c in new:
            s = slid(before[p.id], c / n, left[p.id], len(self.sizes), self.cfg)
            e = Entry(p, "candidate", s, c / n, c / n, pane, 1, pane, {pane: (c, n)})
            self.entries[p.id] = e
            self.note(pane, "added", p)
            if s > self.cfg.min_support:
                self.judge(e, pane)

    def kept(self, df: DataFrame, what: str, pane: int) -> DataFrame:
        """Writes a pane's rows and reads those of the window."""
        if self.folder is None:
            self.folder = shared_dir(df.sparkSession, "stream")
        marked = df.withColumn("pane_id", F.lit(pane).cast("bigint"))
        write_reservoir(marked, f"{self.folder}/{what}")
        return read_reservoir(df.sparkSession, f"{self.folder}/{what}", pane, self.cfg, marked.schema)

    def pane(self, df: DataFrame, pane: int) -> None:
        """Folds a pane into the store. df: the pane's rows, cached or written by the caller, since it is read several times."""
        cfg, start = self.cfg, time.time()
        n = df.count()
        if not n:
            return
        cut_seconds, checked, mean_phi = 0.0, 0, 0.0
        first = not self.sizes
        self.sizes[pane] = n
        if self.policy == "rebuild":
            whole = self.kept(df.select(*self.spec), "panes", pane)
            found, total = mining.mine(whole, self.spec, cfg)
            self.entries = {p.id: Entry(p, "active", c / total, c / total, c / total, pane, 1, pane) for p, c in found}
            checked = len(found)
        elif first:
            t = time.time()
            found, _ = mining.mine(df, self.spec, cfg, n)
            cut_seconds = time.time() - t
            self.admit(found, n, pane)
            checked = len(found)
        else:
            picks, mean_phi = self.chosen(pane)
            checked = len(picks)
            cut_seconds = self.later(df, n, pane, picks)
        drawn = reservoir.draw(df.select(self.key, *self.spec), reservoir.reservoir_k(n, cfg), self.key, cfg.seed).drop(self.key)
        self.sample = self.kept(drawn, "reservoir", pane)
        active = sum(e.state == "active" for e in self.entries.values())
        self.log.append((pane, n, active, checked, len(self.entries) - checked if checked < len(self.entries) else 0, mean_phi, time.time() - start, cut_seconds))

    def later(self, df: DataFrame, n: int, pane: int, picks: set[str]) -> float:
        """A pane after the first: recount what was chosen, rebin what does not conform, admit what is new.

        Looked at are the combinations of the chosen patterns, and those without an entry, since nothing stored stands for
        them; what was not chosen costs no scan and stays as it is.
        """
        cfg = self.cfg
        known = {e.pattern.combo_id for e in self.entries.values()}
        entries = [self.entries[i] for i in sorted(picks)]
        looked = {e.pattern.combo_id for e in entries}
        patterns = [e.pattern for e in entries]
        counts, fresh = self.recount(df, n, patterns, looked, known)
        left = reservoir.expired_support(self.sample, patterns, pane, cfg.window_panes) if cfg.expired == "reservoir" and len(self.sizes) > cfg.window_panes else {}
        by: dict[str, list[Entry]] = {}
        for e in entries:
            if e.pattern.n_continuous:
                by.setdefault(e.pattern.combo_id, []).append(e)
        changed = {c for c, own in by.items() if not self.conforming(own, counts, n)}
        start = time.time()
        again = [c for c in binning.combos_of(self.spec, cfg.max_level) if c.id in changed or c.id not in known]
        if again:
            fitted, combos = mining.mine_mixed(df, self.spec, n, cfg, again)
            if changed:
                self.rebin(df, [c for c in combos if c.id in changed], [x for x in fitted if x[0].combo_id in changed], by, counts, left, n, pane)
            fresh += [x for x in fitted if x[0].combo_id not in changed]
        cut_seconds = time.time() - start
        moved = {e.pattern.id for c in changed for e in by[c]}
        for e in entries:
            if e.pattern.id in self.entries and (e.pattern.id not in moved or e.checked < pane):
                self.slide(e, counts.get(e.pattern.id, 0), n, self.expired(e, left, pane), pane)
                self.judge(e, pane)
        self.admit(fresh, n, pane)
        return cut_seconds

    def recount(self, df: DataFrame, n: int, patterns: list[Pattern], looked: set[str], known: set[str]) -> tuple[dict[str, int], mining.Found]:
        """Counts of patterns, and the frequent categorical itemsets that are not among them.

        Value tuples of categorical combinations are counted by grouping sets: those that are frequent or asked for. Bins
        are counted by conditions.
        """
        cfg = self.cfg
        counts = self.count(df, [p for p in patterns if p.n_continuous])
        asked = {p.id for p in patterns if not p.n_continuous}
        counts |= dict.fromkeys(asked, 0)
        names = [f for f, k in self.spec.items() if k == "categorical"]
        sets = [s for level in range(1, cfg.max_level + 1) for s in mining.pairs(names, level) if ",".join(s) in looked or ",".join(s) not in known]
        fresh: mining.Found = []
        for part in batches(sets, cfg.batch):
            wanted = (F.col("cnt") > cfg.min_support * n) | F.col("pattern_id").isin(sorted(i for i in asked))
            for r in count_combos(df, part).where(wanted).collect():  # at most 1 / min_support for each, and what is stored
                if r["pattern_id"] in asked:
                    counts[r["pattern_id"]] = r["cnt"]
                else:
                    fresh.append((Pattern.from_rows(r["items"]), r["cnt"]))
        return counts, [(p, c) for p, c in fresh if p.id not in self.entries]

    def conforming(self, own: list[Entry], counts: dict[str, int], n: int) -> bool:
        return boundary.conforms([counts[e.pattern.id] for e in own], n, [e.support for e in own], self.population(), self.cfg.alpha)

    def rebin(self, df: DataFrame, combos, fitted: mining.Found, by: dict, counts: dict, left: dict, n: int, pane: int) -> None:
        """Bins that overlap their old ones move; all other new bins go on probation beside the old ones."""
        cfg = self.cfg
        ranges = {x: r for c in combos for x, r in zip(c.continuous, c.ranges, strict=True)}
        old = [e.pattern for c in combos for e in by[c.id]]
        drift, new = boundary.match(old, [p for p, _ in fitted], ranges, cfg.overlap_threshold)
        steps = [(a, boundary.with_box(a, boundary.moved(boundary.box_of(a), boundary.box_of(b), max(1, self.entries[a.id].days)))) for a, b in drift]
        steps = [(a, b) for a, b in steps if a.id == b.id or b.id not in self.entries]
        now = self.count(df, [b for _, b in steps])
        gone = reservoir.expired_support(self.sample, [b for _, b in steps], pane, cfg.window_panes) if len(self.sizes) > cfg.window_panes else {}
        for a, b in steps:
            e = self.entries.pop(a.id)
            e.pattern = b
            self.entries[b.id] = e
            self.slide(e, now[b.id], n, self.expired(e, gone, pane), pane)
            self.note(pane, "moved", b)
            self.judge(e, pane)
        known = dict((p.id, c) for p, c in fitted)
        self.admit([(p, known[p.id]) for p in new], n, pane)


def run_stream(panes, spec: dict[str, str], key: str, cfg: Config, sampling: bool = True, policy: str = "update", vote_probability: float = 0.0) -> Stream:
    """Folds panes (pane_id, DataFrame) one after another."""
    out = Stream(spec, key, cfg, sampling, policy)
    for pane, df in panes:
        out.pane(df, pane)
        if vote_probability and out.entries:
            new = scoring.simulate_votes(out.table(df.sparkSession), pane, cfg, vote_probability)
            rows = new.collect()  # at most as many as there are patterns
            kept = [*(out.votes.collect() if out.votes is not None else []), *rows]
            out.votes = df.sparkSession.createDataFrame(kept, schema.VOTES) if kept else None
    return out


# Versions


def commit(store: DataFrame, path: str, version: int) -> None:
    """Writes a version; writing it again puts the same in its place."""
    store.withColumn("version", F.lit(version).cast("bigint")).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("version").parquet(path)


def load(spark: SparkSession, path: str, version: int | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    latest = rows.agg(F.max("version")).first()[0] if version is None else version
    return rows.where(F.col("version") == latest)


def as_of(panes: DataFrame, versions: DataFrame) -> DataFrame:
    """panes (pane_id) with the newest version at or before each; versions (version) is one row for each version."""
    met = panes.join(versions, F.col("version") <= F.col("pane_id"), "left")
    return met.groupBy("pane_id").agg(F.max("version").alias("version"))


def store_diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(pattern_id, change): added, retired, promoted, demoted or changed between two versions."""
    a = old.select("pattern_id", F.col("state").alias("s1"), F.col("support").alias("x1"))
    b = new.select("pattern_id", F.col("state").alias("s2"), F.col("support").alias("x2"))
    change = (
        F.when(F.col("s1").isNull(), "added")
        .when(F.col("s2").isNull(), "retired")
        .when(F.col("s1") != F.col("s2"), F.when(F.col("s2") == "active", "promoted").otherwise("demoted"))
        .when(F.col("x1") != F.col("x2"), "changed")
    )
    return a.join(b, "pattern_id", "full_outer").select("pattern_id", change.alias("change")).where("change is not null")


def update_categorical(store: DataFrame, pane: DataFrame, estimates: DataFrame, panes: int, pane_id: int, cfg: Config) -> DataFrame:
    """The update of categorical patterns as one plan, for stores too large for the driver.

    pane: (pattern_id, combo_id, level, items, support) of frequent and recounted patterns; estimates: (pattern_id,
    stored, expired) from the reservoir. One shuffle of the patterns.
    """
    s = store.alias("s").join(pane.alias("p"), "pattern_id", "full_outer").join(estimates.alias("e"), "pattern_id", "left")
    current, known = F.coalesce("p.support", F.lit(0.0)), F.col("s.support").isNotNull()
    before = F.coalesce("s.support", "e.stored", F.lit(0.0))
    warm = before + (current - before) / F.lit(float(min(panes, cfg.window_panes)))
    cold = before + (current - F.coalesce("e.expired", F.lit(0.0))) / F.lit(float(cfg.window_panes))
    slid_ = F.least(F.greatest(warm if panes <= cfg.window_panes else cold, F.lit(0.0)), F.lit(1.0))
    days = F.coalesce("s.days_in_store", F.lit(0)) + 1
    actual = F.when(known, (F.col("s.actual_support") * (days - 1) + current) / days).otherwise(current)
    rows = s.select(
        "pattern_id",
        *(F.coalesce(f"s.{c}", f"p.{c}").alias(c) for c in ("combo_id", "level", "items")),
        F.lit(0).alias("n_continuous"),
        F.when(slid_ > cfg.min_support, "active").otherwise(F.coalesce("s.state", F.lit("candidate"))).alias("state"),
        slid_.alias("support"),
        actual.alias("actual_support"),
        current.alias("last_pane_support"),
        F.coalesce("s.first_pane", F.lit(pane_id).cast("bigint")).alias("first_pane"),
        days.alias("days_in_store"),
        F.lit(pane_id).cast("bigint").alias("last_checked"),
        F.lit(pane_id).cast("bigint").alias("version"),
        known.alias("_known"),
    )
    stays = (F.col("state") == "active") & (F.col("support") > cfg.min_support) | (F.col("state") == "candidate") & (F.col("actual_support") > cfg.min_support)
    return rows.where(stays).drop("_known")
