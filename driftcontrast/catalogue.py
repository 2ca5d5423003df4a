"""Every query of the library by name, and the SQL that says the same.

Doubles are rounded on both sides. Queries that SQL cannot say have none; the tests hold them against other means.
"""

from __future__ import annotations

from collections.abc import Callable
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from driftcontrast import experiments
from driftcontrast.config import Config
from driftcontrast.functions import expressions as E
from driftcontrast.functions.stats import chi2_2x2, chi2_critical, wilcoxon_signed_rank
from driftcontrast.functions.udfs import wilcoxon_p
from driftcontrast.operators import baseline, binning, contrast, metrics, mining, reservoir, scoring, support
from driftcontrast.operators.store import as_of, store_diff
from driftcontrast.schema import INF, Item, Pattern
from driftcontrast.shipping import ship
from driftcontrast.sources import simulate
from driftcontrast.sources.tables import TABLES, infer_features, random_panes, read
from driftcontrast.sources.workloads import WORKLOADS
from driftcontrast.streaming import stream

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def put(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql:
            SQL[key] = sql
        return f

    return put


def r6(c: str, name: str | None = None):
    return F.round(F.col(c), 6).alias(name or c)


# Views in SQL of what sources.workloads builds.

EVENTS = """(SELECT event_id, ts, event_type, CAST(user_id % 10 AS VARCHAR) AS user_bucket, value, CAST(hour(ts) AS DOUBLE) AS hour,
  CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS BIGINT) AS pane_id FROM events)"""
ORDERS = """(SELECT o_orderkey, o_orderpriority, o_orderstatus, c_mktsegment, r_name, o_totalprice, c_acctbal, CAST(month(o_orderdate) AS DOUBLE) AS o_month,
  o_orderkey % 5 AS pane_id FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""
EMBEDDINGS = "(SELECT vec_id, " + ", ".join(f"CAST(embedding[{k}] AS DOUBLE) AS e{k}" for k in range(1, 58)) + ", CAST(label AS VARCHAR) AS label FROM embeddings)"
LINES = """(SELECT l_quantity, l_extendedprice, l_discount, l_tax, l_extendedprice / nullif(l_quantity, 0) AS unit_price,
  CAST(dayofyear(l_shipdate) AS DOUBLE) AS ship_day, l_returnflag, l_linestatus, l_orderkey FROM lineitem)"""
DOCUMENTS = r"""(SELECT d.doc_id, lang, source, CAST(n_chars AS DOUBLE) AS n_chars, CAST(len(regexp_extract_all(text, '[^ \n]+')) AS DOUBLE) AS words,
  CAST(len(string_split(text, chr(10))) AS DOUBLE) AS lines,
  coalesce(len(regexp_extract_all(text, '[0-9]')) / CAST(nullif(length(text), 0) AS DOUBLE), 0) AS digit_share,
  coalesce(len(regexp_extract_all(text, '[A-Z]')) / CAST(nullif(length(text), 0) AS DOUBLE), 0) AS upper_share,
  coalesce(len(regexp_extract_all(text, '[.,!?;:]')) / CAST(nullif(length(text), 0) AS DOUBLE), 0) AS mark_share,
  CAST(quality AS VARCHAR) AS quality, CAST(toxic AS VARCHAR) AS toxic FROM documents d JOIN labels USING (doc_id))"""
STAR = """(SELECT l_returnflag, l_linestatus, p_type, p_brand, o_orderpriority, o_orderstatus, c_mktsegment, cr.r_name AS c_region, sr.r_name AS s_region,
  CAST(p_size AS DOUBLE) AS p_size, p_retailprice, l_quantity, l_extendedprice, l_discount, l_tax, o_totalprice, c_acctbal, s_acctbal
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey
  JOIN supplier ON l_suppkey = s_suppkey JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
  JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey)"""
DIALOGUE = "(SELECT conv_id, role, CAST(length(text) AS DOUBLE) AS length, CAST(turn AS DOUBLE) AS turn FROM conversations)"
PAGES = r"""(SELECT page_id, regexp_extract(regexp_extract(url, '^(?:https?://)?([^/?#]+)', 1), '([^.]+)$', 1) AS domain, regexp_extract(url, '^([a-z]+):', 1) AS scheme,
  regexp_extract(html, '<html lang="([a-z]+)"', 1) AS page_lang, CAST(length(html) AS DOUBLE) AS html_length,
  CAST(len(regexp_extract_all(html, '<p>')) AS DOUBLE) AS paragraphs FROM pages)"""
OVENS = "(SELECT CAST(oven AS VARCHAR) AS oven, temperature, CAST(response AS VARCHAR) AS response, batch FROM ({}) x)"
CHIPS = "(SELECT range AS id FROM range(6000))"
VIEWS = {"orders": ORDERS, "embeddings": EMBEDDINGS, "lineitem": LINES, "documents": DOCUMENTS, "star": STAR, "events": EVENTS, "conversations": DIALOGUE, "pages": PAGES,
         "ovens": OVENS.format(simulate.oven_sql(divide="//").replace("from chips", f"from {CHIPS}"))}


# Scans, supports, counts


@query(" UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in TABLES))
def scan_tables(spark, d):
    out = None
    for t in TABLES:
        one = read(spark, d, t).agg(F.count("*").alias("n")).select(F.lit(t).alias("name"), "n")
        out = one if out is None else out.unionByName(one)
    return out


ONE = [Pattern.of([Item("event_type", "error")]), Pattern.of([Item("user_bucket", "3")]), Pattern.of([Item("value", None, 100.0)]), Pattern.of([Item("hour", None, 5.0, 11.0)])]
TWO = [Pattern.of([*a.items, *b.items]) for a, b in combinations(ONE, 2)]


def condition(p: Pattern) -> str:
    parts = []
    for i in p.items:
        if i.value is not None:
            parts.append(f"{i.feature} = '{i.value}'")
        else:
            parts += [f"{i.feature} > {i.lo}"] * (i.lo != -INF) + [f"{i.feature} <= {i.hi}"] * (i.hi != INF)
    return " AND ".join(parts)


def supports_sql(patterns) -> str:
    one = "SELECT '{0}' AS pattern_id, count(*) FILTER (WHERE {1}) AS cnt, count(*) AS n, round(count(*) FILTER (WHERE {1}) / CAST(count(*) AS DOUBLE), 6) AS support FROM " + EVENTS
    return " UNION ALL ".join(one.format(p.id, condition(p)) for p in patterns)


@query(supports_sql(ONE))
def support_1item(spark, d):
    return support.support(WORKLOADS["events"].rows(spark, d), ONE).select("pattern_id", "cnt", "n", r6("support"))


@query(supports_sql(TWO))
def support_2item(spark, d):
    return support.support(WORKLOADS["events"].rows(spark, d), TWO).select("pattern_id", "cnt", "n", r6("support"))


@query(f"SELECT pattern_id, cnt FROM ({supports_sql(TWO)}) x WHERE cnt > 0")
def support_melted(spark, d):
    rows = WORKLOADS["events"].rows(spark, d)
    patterns = spark.createDataFrame([p.head() for p in TWO], support.schema.PATTERN)
    return support.count_melted(rows, patterns, "event_id")


@query(" UNION ALL ".join(f"SELECT event_type AS grp, count(*) AS n, '{p.id}' AS pattern_id, count(*) FILTER (WHERE {condition(p)}) AS cnt, round(count(*) FILTER (WHERE {condition(p)}) / CAST(count(*) AS DOUBLE), 6) AS support FROM {EVENTS} GROUP BY 1" for p in ONE[1:]))
def support_by_group(spark, d):
    return support.group_support(WORKLOADS["events"].rows(spark, d), ONE[1:], "event_type").select("grp", "n", "pattern_id", "cnt", r6("support"))


PANES = "(" + " UNION ALL ".join(f"SELECT pane_id, count(*) AS n, '{p.id}' AS pattern_id, count(*) FILTER (WHERE {condition(p)}) AS cnt FROM {EVENTS} GROUP BY pane_id" for p in ONE) + ")"


def event_panes(spark, d) -> DataFrame:
    return support.pane_counts(WORKLOADS["events"].rows(spark, d), ONE)


@query(f"SELECT pane_id, n, pattern_id, cnt FROM {PANES}")
def pane_counts(spark, d):
    return event_panes(spark, d).select("pane_id", "n", "pattern_id", "cnt")


@query(f"SELECT pane_id, pattern_id, round(CAST(sum(cnt) OVER w AS DOUBLE) / sum(n) OVER w, 6) AS window_support FROM {PANES} WINDOW w AS (PARTITION BY pattern_id ORDER BY pane_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW)")
def window_support(spark, d):
    return support.window_support(event_panes(spark, d), 5).select("pane_id", "pattern_id", r6("window_support"))


CATS = [f for f, k in WORKLOADS["orders"].spec.items() if k == "categorical"]


def frequent_sql(level: int, least: float = 0.05) -> str:
    parts = []
    for c in combinations(sorted(CATS), level):
        key = " || ' and ' || ".join(f"'{f}=' || {f}" for f in c)
        parts.append(f"SELECT {key} AS pattern_id, count(*) AS cnt, round(count(*) / CAST((SELECT count(*) FROM {ORDERS}) AS DOUBLE), 6) AS support FROM {ORDERS} GROUP BY {', '.join(c)} HAVING count(*) > {least} * (SELECT count(*) FROM {ORDERS})")
    return " UNION ALL ".join(parts)


def frequent_query(level: int, least: float) -> Query:
    def run(spark, d):
        rows = WORKLOADS["orders"].rows(spark, d)
        counted = support.count_combos(rows, mining.pairs(CATS, level))
        n = rows.agg(F.count("*").alias("_n"))  # one row
        return counted.crossJoin(F.broadcast(n)).where(F.col("cnt") > least * F.col("_n")).select("pattern_id", "cnt", F.round(F.col("cnt") / F.col("_n"), 6).alias("support"))

    return run


for _level, _least in ((1, 0.05), (2, 0.05), (3, 0.01)):
    query(frequent_sql(_level, _least), f"frequent_{_level}")(frequent_query(_level, _least))


@query(" UNION ALL ".join(frequent_sql(k) for k in (1, 2)))
def levelwise(spark, d):
    """The level-wise miner, to the second level."""
    found, n = mining.mine(WORKLOADS["orders"].rows(spark, d), dict.fromkeys(CATS, "categorical"), Config(max_level=2))
    return mining.to_table(spark, found, n).select("pattern_id", "cnt", r6("support"))


@query(f"SELECT pattern_id, cnt FROM ({' UNION ALL '.join(frequent_sql(k) for k in (1, 2))}) x")
def fpgrowth(spark, d):
    return mining.mine_fpgrowth(WORKLOADS["orders"].rows(spark, d), CATS, Config(max_level=2)).select("pattern_id", "cnt")


@query(f"SELECT event_type, user_bucket, count(*) AS n, CAST(grouping(event_type) * 2 + grouping(user_bucket) AS BIGINT) AS gid FROM {EVENTS} GROUP BY CUBE (event_type, user_bucket)")
def cube_counts(spark, d):
    return WORKLOADS["events"].rows(spark, d).cube("event_type", "user_bucket").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query(f"SELECT event_type, user_bucket, count(*) AS n, CAST(grouping(event_type) * 2 + grouping(user_bucket) AS BIGINT) AS gid FROM {EVENTS} GROUP BY ROLLUP (event_type, user_bucket)")
def rollup_counts(spark, d):
    return WORKLOADS["events"].rows(spark, d).rollup("event_type", "user_bucket").agg(F.count("*").alias("n"), F.grouping_id().alias("gid"))


@query(" UNION ALL ".join(f"SELECT '{f}' AS feature, {f} AS value, count(*) AS n FROM {ORDERS} GROUP BY {f}" for f in CATS))
def melt_items(spark, d):
    rows = WORKLOADS["orders"].rows(spark, d).select("o_orderkey", *CATS)
    return rows.unpivot("o_orderkey", CATS, "feature", "value").groupBy("feature", "value").agg(F.count("*").alias("n"))


@query(f"SELECT user_bucket, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}" for t in ("click", "error")) + f" FROM {EVENTS} GROUP BY user_bucket")
def pivot_support(spark, d):
    wide = WORKLOADS["events"].rows(spark, d).groupBy("user_bucket").pivot("event_type", ["click", "error"]).agg(F.count("event_id"))
    return wide.fillna(0).select("user_bucket", "click", "error")


# Panes and windows of time


@query("SELECT CAST(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS BIGINT) AS day, count(*) AS n FROM events GROUP BY 1")
def tumbling(spark, d):
    return stream.tumbling(read(spark, d, "events"), "ts").select(F.datediff("w.start", F.lit("1970-01-01").cast("date")).cast("bigint").alias("day"), "n")


@query("SELECT CAST(date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) - o AS BIGINT) AS day, count(*) AS n FROM events, range(5) t(o) GROUP BY 1")
def sliding(spark, d):
    return stream.sliding(read(spark, d, "events"), "ts").select(F.datediff("w.start", F.lit("1970-01-01").cast("date")).cast("bigint").alias("day"), "n")


@query("""SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (
  SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events) a) b GROUP BY 1, 2""")
def session(spark, d):
    found = stream.sessions(read(spark, d, "events"), "user_id", "ts")
    return found.select("user_id", F.row_number().over(W.partitionBy("user_id").orderBy("w.start")).cast("bigint").alias("s"), "n")


SQL["session"] = SQL["session"].replace("SELECT user_id, s, count", "SELECT user_id, CAST(s AS BIGINT) AS s, count")


@query(f"SELECT p.pane_id, t.event_type, CAST(coalesce(n, 0) AS BIGINT) AS n FROM (SELECT DISTINCT pane_id FROM {EVENTS}) p CROSS JOIN (SELECT DISTINCT event_type FROM {EVENTS}) t LEFT JOIN (SELECT pane_id, event_type, count(*) AS n FROM {EVENTS} WHERE value > 200 GROUP BY 1, 2) c ON c.pane_id = p.pane_id AND c.event_type = t.event_type")
def pane_scaffold(spark, d):
    """Every pane and type, with 0 where nothing was counted. Panes and types are few: one row each."""
    e = WORKLOADS["events"].rows(spark, d)
    grid = e.select("pane_id").distinct().crossJoin(F.broadcast(e.select("event_type").distinct()))
    counted = e.where("value > 200").groupBy("pane_id", "event_type").agg(F.count("*").alias("n"))
    return grid.join(counted, ["pane_id", "event_type"], "left").fillna(0, ["n"])


@query(f"SELECT pane_id, pattern_id, round(CAST(cnt AS DOUBLE) / n - lag(CAST(cnt AS DOUBLE) / n) OVER (PARTITION BY pattern_id ORDER BY pane_id), 6) AS change FROM {PANES}")
def lag_support(spark, d):
    s = F.col("cnt") / F.col("n")
    return event_panes(spark, d).select("pane_id", "pattern_id", F.round(s - F.lag(s).over(W.partitionBy("pattern_id").orderBy("pane_id")), 6).alias("change"))


# Bins


@query(f"SELECT CAST(CASE WHEN value IS NULL THEN NULL ELSE " + " + ".join(f"CASE WHEN value > lo + (hi - lo) * {k} / 8.0 THEN 1 ELSE 0 END" for k in range(1, 8)) + " END AS INTEGER) AS bin, count(*) AS n FROM events, (SELECT min(value) AS lo, max(value) AS hi FROM events) GROUP BY 1")
def equal_width_bins(spark, d):
    e = read(spark, d, "events")
    return binning.assign_bins(e, "value", binning.fixed_bins(e, "value", "width", 8)).groupBy("bin").agg(F.count("*").alias("n"))


@query(f"SELECT CAST(" + " + ".join(f"CASE WHEN value > q[{k}] THEN 1 ELSE 0 END" for k in range(1, 8)) + f" AS INTEGER) AS bin, count(*) AS n FROM events, (SELECT quantile_cont(value, [{', '.join(str(k / 8) for k in range(1, 8))}]) AS q FROM events) GROUP BY 1")
def equal_freq_bins(spark, d):
    e = read(spark, d, "events")
    return binning.assign_bins(e, "value", binning.fixed_bins(e, "value", "frequency", 8, approximate=False)).groupBy("bin").agg(F.count("*").alias("n"))


@query("SELECT event_type, CAST(bin AS INTEGER) AS bin, count(*) AS n, round(max(value), 6) AS top FROM (SELECT event_type, value, ntile(4) OVER (PARTITION BY event_type ORDER BY value) AS bin FROM events) GROUP BY 1, 2")
def ntile_bins(spark, d):
    return binning.ntile_bins(read(spark, d, "events"), "value", 4, ["event_type"]).groupBy("event_type", "bin").agg(F.count("*").alias("n"), F.round(F.max("value"), 6).alias("top"))


@query("SELECT CAST(CASE WHEN value > 10 THEN 1 ELSE 0 END + CASE WHEN value > 50 THEN 1 ELSE 0 END + CASE WHEN value > 100 THEN 1 ELSE 0 END AS INTEGER) AS bin, count(*) AS n FROM events GROUP BY 1")
def assign_bins_1d(spark, d):
    return binning.assign_bins(read(spark, d, "events"), "value", [10, 50, 100]).groupBy("bin").agg(F.count("*").alias("n"))


@query("SELECT b AS bin, count(*) AS n FROM events JOIN (SELECT range AS b, range * 2.5 AS lo, range * 2.5 + 2.5 AS hi FROM range(200)) t ON value > lo AND value <= hi GROUP BY 1")
def range_join_bins(spark, d):
    bins = spark.range(200).select(F.col("id").alias("bin"), (F.col("id") * 2.5).alias("lo"), (F.col("id") * 2.5 + 2.5).alias("hi"))
    return binning.join_bins(read(spark, d, "events"), bins, "value", 2.5).groupBy("bin").agg(F.count("*").alias("n"))


MEDIAN = "(SELECT quantile_disc(value, 0.5) AS m FROM events)"


@query(f"SELECT event_type, value > m AS above, count(*) AS n, round(count(*) / CAST((SELECT count(*) FROM events) AS DOUBLE), 6) AS support FROM events, {MEDIAN} GROUP BY 1, 2 HAVING count(*) > 0.05 * (SELECT count(*) FROM events)")
def mixed_1cont_1cat_median(spark, d):
    """The first split of a mixed combination at the exact median, and what is frequent in it."""
    e = read(spark, d, "events").select("event_type", "value")
    c, total = split_once(e, "event_type", "value")
    rows = [(p.items[0].value, p.items[1].lo != -INF, n, n / total) for p, n in binning.frequent_bins(c, total, Config())]
    return spark.createDataFrame(rows, "event_type string, above boolean, n bigint, support double").withColumn("support", F.round("support", 6))


def split_once(rows: DataFrame, category: str, x: str) -> tuple[binning.Combo, int]:
    """A combination of a category and a feature, its two bins being those of one cut at the exact median."""
    c = binning.fit(rows, [binning.Combo((), (x,))], Config())[0]
    c = binning.Combo((category,), (x,), c.root, c.ranges, c.bins)
    for r in binning.bin_counts(rows, [c], {"all": F.lit(True)}, 32).collect():  # two bins by categories
        c.bins[r.bin].counts[r.g] = r.cnt_all
    for r in c.bins:
        r.counts.pop("", None)
    return c, sum(r.n for r in c.bins)


@query(f"""WITH c AS (SELECT value > m AS above, event_type, count(*) AS n FROM events, {MEDIAN} GROUP BY 1, 2),
  s AS (SELECT event_type, count(*) AS size FROM events GROUP BY 1),
  p AS (SELECT above, list_reverse_sort(list(n / CAST(size AS DOUBLE))) AS shares FROM c JOIN s USING (event_type) GROUP BY above)
  SELECT above, round(1 - shares[2] / shares[1], 6) AS purity FROM p""")
def purity_by_bin(spark, d):
    c, _ = split_once(read(spark, d, "events").select("event_type", "value"), "event_type", "value")
    sizes = {g: sum(r.counts.get(g, 0) for r in c.bins) for g in c.bins[0].counts | c.bins[1].counts}
    return spark.createDataFrame([(r.bounds[0][0] != -INF, round(binning.purity(r.counts, sizes), 6)) for r in c.bins], "above boolean, purity double")


@query("SELECT p_size > 25 AS upper, round(corr(l_quantity, l_extendedprice), 6) AS r, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def corr_by_region(spark, d):
    met = read(spark, d, "lineitem").join(read(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return met.groupBy((F.col("p_size") > 25).alias("upper")).agg(F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.count("*").alias("n"))


@query()
def adaptive_bins(spark, d):
    """Bins of the oven line: temperature by response, and a pair of continuous features of order lines."""
    cfg = Config()
    chips = binning.fit(simulate.oven_stream(spark), [binning.Combo(("response",), ("temperature",)), binning.Combo(("oven",), ("temperature",))], cfg)
    lines = binning.fit(WORKLOADS["lineitem"].rows(spark, d), [binning.Combo((), ("l_extendedprice", "l_quantity"))], cfg)
    return binning.bins_table(spark, [*chips, *lines], cfg)


@query()
def adaptive_bins_grid(spark, d):
    """The same on rank cells, with approximate medians: what a large pane takes."""
    cfg = Config(cells=256)
    chips = simulate.oven_stream(spark)
    return binning.bins_table(spark, binning.fit(chips, [binning.Combo(("response",), ("temperature",))], cfg), cfg)


@query()
def mixed_itemsets(spark, d):
    """All frequent mixed itemsets of a table, to the second level."""
    w = WORKLOADS["events"]
    found, n = mining.mine(w.rows(spark, d).select(*w.spec), w.spec, Config())
    return mining.to_table(spark, found, n)


# Reservoir

DRAW = "(event_id * 7919) % 10007"


@query(f"SELECT event_id FROM events ORDER BY {DRAW}, event_id LIMIT 300")
def reservoir_draw(spark, d):
    return reservoir.draw(read(spark, d, "events"), 300, "event_id", by=F.expr(DRAW)).select("event_id")


RESERVOIR = f"(SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY pane_id ORDER BY {DRAW}, event_id) AS row_rank, dense_rank() OVER (ORDER BY pane_id DESC) AS pr FROM {EVENTS}) x WHERE row_rank <= 30 AND pr <= 5)"


def event_reservoir(spark, d) -> DataFrame:
    return reservoir.latest_panes(reservoir.draw_each(WORKLOADS["events"].rows(spark, d), 30, "event_id", F.expr(DRAW)), 5)


@query(f"SELECT pane_id, event_id, CAST(row_rank AS INTEGER) AS row_rank FROM {RESERVOIR}")
def reservoir_window(spark, d):
    return event_reservoir(spark, d).select("pane_id", "event_id", "row_rank")


@query(" UNION ALL ".join(f"SELECT '{p.id}' AS pattern_id, round(count(*) FILTER (WHERE {condition(p)}) / CAST(count(*) AS DOUBLE), 6) AS support FROM {RESERVOIR} WHERE pr = 5" for p in ONE))
def expired_support(spark, d):
    held = event_reservoir(spark, d)
    oldest = held.join(F.broadcast(held.agg(F.min("pane_id").alias("pane_id"))), "pane_id", "left_semi")
    return support.support(oldest, ONE).select("pattern_id", r6("support"))


@query(" UNION ALL ".join(f"SELECT '{p.id}' AS pattern_id, round(count(*) FILTER (WHERE {condition(p)}) / CAST(count(*) AS DOUBLE), 6) AS support FROM {RESERVOIR}" for p in TWO))
def reservoir_estimate(spark, d):
    return support.support(event_reservoir(spark, d), TWO).select("pattern_id", r6("support"))


# Updates

STEPS = f"""(SELECT pane_id, pattern_id, CAST(cnt AS DOUBLE) / n AS s, avg(CAST(cnt AS DOUBLE) / n) OVER (PARTITION BY pattern_id ORDER BY pane_id ROWS BETWEEN 5 PRECEDING AND 1 PRECEDING) AS stored,
  lag(CAST(cnt AS DOUBLE) / n, 5) OVER (PARTITION BY pattern_id ORDER BY pane_id) AS expired,
  avg(CAST(cnt AS DOUBLE) / n) OVER (PARTITION BY pattern_id ORDER BY pane_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before,
  row_number() OVER (PARTITION BY pattern_id ORDER BY pane_id) AS k FROM {PANES})"""


def update_steps(spark, d) -> DataFrame:
    s, w = F.col("cnt") / F.col("n"), W.partitionBy("pattern_id").orderBy("pane_id")
    return event_panes(spark, d).select(
        "pane_id", "pattern_id", s.alias("s"), F.avg(s).over(w.rowsBetween(-5, -1)).alias("stored"), F.lag(s, 5).over(w).alias("expired"),
        F.avg(s).over(w.rowsBetween(W.unboundedPreceding, -1)).alias("before"), F.row_number().over(w).alias("k"),
    )


@query(f"SELECT pane_id, pattern_id, round(stored + (s - expired) / 5.0, 6) AS slid FROM {STEPS} WHERE k > 5")
def update_eq6(spark, d):
    slid = E.slide_support(F.col("stored"), F.col("s"), F.col("expired"), 5)
    return update_steps(spark, d).where("k > 5").select("pane_id", "pattern_id", F.round(slid, 6).alias("slid"))


@query(f"SELECT pane_id, pattern_id, round(avg(s) OVER (PARTITION BY pattern_id ORDER BY pane_id ROWS UNBOUNDED PRECEDING), 6) AS actual FROM {STEPS}")
def running_eq7(spark, d):
    mean = F.coalesce(E.running_support(F.col("before"), F.col("s"), F.col("k")), F.col("s"))
    return update_steps(spark, d).select("pane_id", "pattern_id", F.round(mean, 6).alias("actual"))


@query("SELECT round(0.0 + 0.9 / 10 - 0.0 / 10, 6) AS slid, FALSE AS enters")
def candidate_example(spark, d):
    """A pattern in nine of ten rows of one pane: too rare in the window to enter without an estimate."""
    row = spark.range(1).select(E.slide_support(F.lit(0.0), F.lit(0.9), F.lit(0.0), 10).alias("s"))
    return row.select(F.round("s", 6).alias("slid"), (F.col("s") > 0.1).alias("enters"))


BOXES = """(SELECT event_type, CASE WHEN day(ts) <= 15 THEN 1 ELSE 2 END AS half, quantile_disc(value, 0.1) AS l1, quantile_disc(value, 0.8) AS h1,
  quantile_disc(CAST(user_id AS DOUBLE), 0.1) AS l2, quantile_disc(CAST(user_id AS DOUBLE), 0.9) AS h2, 1 + count(*) % 4 AS days FROM events GROUP BY 1, 2)"""
PAIRS = f"(SELECT a.event_type, a.l1, a.h1, a.l2, a.h2, b.l1 AS m1, b.h1 AS g1, b.l2 AS m2, b.h2 AS g2, a.days FROM {BOXES} a JOIN {BOXES} b ON a.half = 1 AND b.half = 2)"


def box_pairs(spark, d) -> DataFrame:
    """Old boxes (first half of the month) by new ones (second half), of every two event types."""
    disc = lambda c, q: F.expr(f"percentile_disc({q}) within group (order by {c})")
    e = read(spark, d, "events").withColumn("u", F.col("user_id").cast("double")).groupBy("event_type", F.when(F.dayofmonth("ts") <= 15, 1).otherwise(2).alias("half"))
    box = e.agg(disc("value", 0.1).alias("l1"), disc("value", 0.8).alias("h1"), disc("u", 0.1).alias("l2"), disc("u", 0.9).alias("h2"), (F.count("*") % 4 + 1).alias("days"))
    side = lambda f, lo, hi: F.struct(F.lit(f).alias("feature"), F.col(lo).alias("lo"), F.col(hi).alias("hi"))
    made = box.select("event_type", "half", "days", F.array(side("value", "l1", "h1"), side("user", "l2", "h2")).alias("box"))
    new = made.where("half = 2").select(F.col("event_type").alias("other"), F.col("box").alias("new"))
    return made.where("half = 1").crossJoin(F.broadcast(new))  # one row for each type


@query(f"SELECT a.event_type, b.event_type AS other, a.l1 <= b.h1 AND b.l1 <= a.h1 AND a.l2 <= b.h2 AND b.l2 <= a.h2 AS meet FROM {BOXES} a, {BOXES} b WHERE a.half = 1 AND b.half = 2")
def box_overlap(spark, d):
    return box_pairs(spark, d).select("event_type", "other", E.boxes_overlap(F.col("box"), F.col("new")).alias("meet"))


@query(f"""SELECT a.event_type, b.event_type AS other, round(coalesce(greatest(least(a.h1, b.h1) - greatest(a.l1, b.l1), 0) * greatest(least(a.h2, b.h2) - greatest(a.l2, b.l2), 0)
  / nullif(least((a.h1 - a.l1) * (a.h2 - a.l2), (b.h1 - b.l1) * (b.h2 - b.l2)), 0), 0), 6) AS ratio FROM {BOXES} a, {BOXES} b WHERE a.half = 1 AND b.half = 2""")
def overlap_ratio(spark, d):
    return box_pairs(spark, d).select("event_type", "other", F.round(E.overlap_ratio(F.col("box"), F.col("new")), 6).alias("ratio"))


@query(f"SELECT a.event_type, b.event_type AS other, round(a.l1 + (b.l1 - a.l1) / a.days, 6) AS lo, round(a.h1 + (b.h1 - a.h1) / a.days, 6) AS hi FROM {BOXES} a, {BOXES} b WHERE a.half = 1 AND b.half = 2")
def move_bounds(spark, d):
    box = E.move_bounds(F.col("box"), F.col("new"), F.col("days"))
    return box_pairs(spark, d).select("event_type", "other", F.round(box[0]["lo"], 6).alias("lo"), F.round(box[0]["hi"], 6).alias("hi"))


# Scores

SCORED = f"""(SELECT user_bucket, 1 + CAST(user_bucket AS INTEGER) % 7 AS days, count(*) / CAST((SELECT count(*) FROM events) AS DOUBLE) AS s,
  count(*) FILTER (WHERE pane_id = 29) / CAST((SELECT count(*) FROM {EVENTS} WHERE pane_id = 29) AS DOUBLE) AS cur,
  count(*) FILTER (WHERE event_type = 'click' AND pane_id >= 28) AS up, count(*) FILTER (WHERE event_type = 'error' AND pane_id >= 28) AS down FROM {EVENTS} GROUP BY 1)"""
SCORES = f"""(SELECT *, 1 - least(days, 5) / 5.0 AS score_age, coalesce(abs(s - cur) / nullif(greatest(s, cur), 0), 0) AS score_change,
  (10 + least(up, 10) - least(down, 10)) / 20.0 AS score_votes FROM {SCORED})"""
TOTALS = f"(SELECT *, score_age / 3 + score_change / 3 + score_votes / 3 AS score, avg(score_age / 3 + score_change / 3 + score_votes / 3) OVER () AS mean FROM {SCORES})"


def scored(spark, d) -> DataFrame:
    """One row for each user bucket, scored as if it were a pattern of the store."""
    e = WORKLOADS["events"].rows(spark, d)
    sizes = e.agg(F.count("*").alias("a"), F.count_if(F.col("pane_id") == 29).alias("b"))  # one row
    new = F.col("pane_id") >= 28
    base = e.groupBy("user_bucket").agg(
        F.count("*").alias("n"), F.count_if(F.col("pane_id") == 29).alias("m"), F.count_if(new & (F.col("event_type") == "click")).alias("up"), F.count_if(new & (F.col("event_type") == "error")).alias("down"),
    )
    rows = base.crossJoin(F.broadcast(sizes))
    s, cur = F.col("n") / F.col("a"), F.try_divide(F.col("m"), F.col("b"))
    out = rows.withColumns(
        {
            "score_age": E.score_age(F.col("user_bucket").cast("int") % 7 + 1, 5),
            "score_change": E.score_change(s, cur),
            "score_votes": E.score_votes(F.col("up"), F.col("down"), 10, 10),
        }
    ).withColumn("score", E.total_score(Config()))
    return out.crossJoin(F.broadcast(out.agg(F.avg("score").alias("mean"))))


for _name in ("score_age", "score_change", "score_votes"):
    query(f"SELECT user_bucket, round({_name}, 6) AS {_name} FROM {SCORES}", _name)(lambda spark, d, c=_name: scored(spark, d).select("user_bucket", r6(c)))


@query(f"SELECT user_bucket, round(score, 6) AS score FROM {TOTALS}")
def score_total(spark, d):
    return scored(spark, d).select("user_bucket", r6("score"))


@query(f"SELECT user_bucket, round(0.2 + 0.6 / (1 + exp(-(score - mean))), 6) AS phi FROM {TOTALS}")
def phi_intent(spark, d):
    return scored(spark, d).select("user_bucket", F.round(E.phi(F.col("score"), F.col("mean"), 0.2, 0.8), 6).alias("phi"))


@query(f"SELECT user_bucket, round(0.2 + 0.6 / (1 + exp(score - mean)), 6) AS phi FROM {TOTALS}")
def phi_as_printed(spark, d):
    return scored(spark, d).select("user_bucket", F.round(E.phi(F.col("score"), F.col("mean"), 0.2, 0.8, "as_printed"), 6).alias("phi"))


@query(f"SELECT user_bucket, round(1 / (0.2 + 0.6 / (1 + exp(-(score - mean)))), 6) AS gap FROM {TOTALS}")
def expected_gap(spark, d):
    return scored(spark, d).select("user_bucket", F.round(1 / E.phi(F.col("score"), F.col("mean"), 0.2, 0.8), 6).alias("gap"))


@query(f"SELECT CAST(CAST(user_bucket AS INTEGER) % 2 AS VARCHAR) AS combo_id, round(max(score), 6) AS score FROM {TOTALS} GROUP BY 1")
def combo_score(spark, d):
    rows = scored(spark, d).withColumn("combo_id", (F.col("user_bucket").cast("int") % 2).cast("string"))
    return scoring.combo_score(rows).select("combo_id", r6("score"))


@query(f"SELECT user_bucket, CAST(rank() OVER (ORDER BY round(score, 9) DESC, user_bucket) AS INTEGER) AS score_rank FROM {TOTALS}")
def rank_in_level(spark, d):
    rows = scored(spark, d).withColumns({"level": F.lit(1), "pattern_id": F.col("user_bucket"), "score": F.round("score", 9)})
    return scoring.rank_scores(rows).select("user_bucket", "score_rank")


VOTES = "(SELECT CAST(user_id AS VARCHAR) AS user_id, user_id % 10 || ':' || event_id % 7 AS pattern_id, CASE WHEN event_type = 'click' THEN 1 ELSE -1 END AS vote, ts AS voted, event_id FROM events WHERE event_type IN ('click', 'error'))"


@query(f"""SELECT p.pattern_id FROM (SELECT DISTINCT pattern_id FROM {VOTES}) p WHERE pattern_id NOT IN (
  SELECT pattern_id FROM (SELECT pattern_id, vote, row_number() OVER (PARTITION BY pattern_id ORDER BY voted DESC) AS k FROM {VOTES} WHERE user_id = '7') x WHERE k = 1 AND vote < 0)""")
def visible_to_user(spark, d):
    e = read(spark, d, "events").where("event_type in ('click', 'error')")
    votes = e.select(F.col("user_id").cast("string").alias("user_id"), F.concat((F.col("user_id") % 10).cast("string"), F.lit(":"), (F.col("event_id") % 7).cast("string")).alias("pattern_id"), F.when(F.col("event_type") == "click", 1).otherwise(-1).alias("vote"), F.col("ts").alias("at"))
    return scoring.visible(votes.select("pattern_id").distinct(), votes, "7")


# Contrasts


def level1_sql(view: str, spec: dict[str, str], predicate: str, versus: str = "rest", least: float = 0.05, delta: float = 0.1) -> str:
    """Level-1 contrasts: categories, and continuous features cut at their lower median."""
    inside, outside = f"coalesce({predicate}, FALSE)", f"NOT coalesce({predicate}, FALSE)" if versus == "rest" else "TRUE"
    parts = []
    for f, kind in spec.items():
        if kind == "categorical":
            parts.append(f"SELECT '{f}' AS feature, CAST({f} AS VARCHAR) AS value, CAST(NULL AS DOUBLE) AS cut, count(*) FILTER (WHERE {inside}) AS a, count(*) FILTER (WHERE {outside}) AS b FROM v WHERE {f} IS NOT NULL GROUP BY {f}")
        else:
            parts.append(f"SELECT '{f}' AS feature, CASE WHEN {f} <= m THEN 'low' ELSE 'high' END AS value, round(m, 6) AS cut, count(*) FILTER (WHERE {inside}) AS a, count(*) FILTER (WHERE {outside}) AS b FROM v, (SELECT quantile_disc({f}, 0.5) AS m FROM v) q WHERE {f} IS NOT NULL GROUP BY 2, 3")
    return f"""WITH v AS (SELECT * FROM {view} t), c AS ({' UNION ALL '.join(parts)}),
 n AS (SELECT count(*) FILTER (WHERE {inside}) AS s, count(*) FILTER (WHERE {outside}) AS p FROM v),
 t AS (SELECT feature, value, cut, a, b, CAST(a AS DOUBLE) / nullif(s, 0) AS x, CAST(b AS DOUBLE) / nullif(p, 0) AS y,
   CASE WHEN CAST(s AS DOUBLE) * p * (a + b) * (s + p - a - b) > 0 THEN CAST(s + p AS DOUBLE) * power(CAST(a AS DOUBLE) * (p - b) - CAST(b AS DOUBLE) * (s - a), 2) / (CAST(s AS DOUBLE) * p * (a + b) * (s + p - a - b)) ELSE 0 END AS chi2
   FROM c, n WHERE a > {least} * s OR b > {least} * p)
SELECT feature, value, cut, CAST(a AS BIGINT) AS cnt_sample, CAST(b AS BIGINT) AS cnt_population, round(coalesce(x, 0), 6) AS sup_sample, round(coalesce(y, 0), 6) AS sup_population, round(chi2, 4) AS chi2,
 abs(coalesce(x, 0) - coalesce(y, 0)) > {delta} AS large, chi2 > {chi2_critical(0.05, 1)} AS significant FROM t"""


def flat(tests: DataFrame) -> DataFrame:
    """Level-1 contrasts as columns that SQL has too."""
    i = F.col("items")[0]
    side = F.when(i["kind"] == "categorical", i["value"]).when(i["lo"] == F.lit(-INF), "low").otherwise("high")
    cut = F.when(i["kind"] == "continuous", F.round(F.when(i["lo"] == F.lit(-INF), i["hi"]).otherwise(i["lo"]), 6))
    return tests.where("level = 1").select(
        i["feature"].alias("feature"), side.alias("value"), cut.alias("cut"), F.col("cnt_sample").cast("bigint").alias("cnt_sample"), F.col("cnt_population").cast("bigint").alias("cnt_population"),
        r6("sup_sample"), r6("sup_population"), F.round("chi2", 4).alias("chi2"), "large", "significant",
    )


def exact_query(name: str, sample: str, versus: str = "rest") -> Query:
    def run(spark, d):
        w = WORKLOADS[name]
        return flat(contrast.contrast_exact(w.rows(spark, d), w.samples[sample], w.spec, Config(max_level=1), versus))

    return run


def left_in(name: str, sample: str) -> dict[str, str]:
    w = WORKLOADS[name]
    out = contrast.referenced(w.samples[sample], list(w.spec))
    return {f: k for f, k in w.spec.items() if f not in out}


for _name, _w in WORKLOADS.items():
    for _sample in _w.samples:
        _key = f"contrast_{_name}" if _sample == "null" or len(_w.samples) == 1 else f"contrast_{_name}_{_sample}"
        query(level1_sql(VIEWS[_name], left_in(_name, _sample), _w.samples[_sample]), _key)(exact_query(_name, _sample))
query(level1_sql(VIEWS["events"], left_in("events", "planted"), WORKLOADS["events"].samples["planted"], "all"), "contrast_events_versus_all")(exact_query("events", "planted", "all"))


def pairs_sql(view: str, spec: dict[str, str], predicate: str, least: float = 0.05) -> str:
    """Contrasts of two items each: categories, and sides of medians."""
    cont = [f for f, k in spec.items() if k == "continuous"]
    medians = ", ".join(f"quantile_disc({f}, 0.5) AS m_{f}" for f in cont) or "1 AS one"
    cells = ", ".join(f"CASE WHEN {f} <= m_{f} THEN 'low' WHEN {f} > m_{f} THEN 'high' END AS {f}" if k == "continuous" else f"CAST({f} AS VARCHAR) AS {f}" for f, k in spec.items())
    parts = " UNION ALL ".join(f"SELECT '{a},{b}' AS combo, {a} || ',' || {b} AS pair, CAST(count(*) FILTER (WHERE _in) AS DOUBLE) AS a, CAST(count(*) FILTER (WHERE NOT _in) AS DOUBLE) AS b FROM v WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY {a}, {b}" for a, b in combinations(sorted(spec), 2))
    return f"""WITH v AS (SELECT {cells}, coalesce({predicate}, FALSE) AS _in FROM {view} t, (SELECT {medians} FROM {view} u) q),
 c AS ({parts}), z AS (SELECT CAST(count(*) FILTER (WHERE _in) AS DOUBLE) AS m, CAST(count(*) FILTER (WHERE NOT _in) AS DOUBLE) AS n FROM v)
 SELECT combo, pair, CAST(a AS BIGINT) AS cnt_sample, CAST(b AS BIGINT) AS cnt_population, round(a / m, 6) AS sup_sample, round(b / n, 6) AS sup_population,
 round((m + n) * power(a * (n - b) - b * (m - a), 2) / (m * n * (a + b) * (m + n - a - b)), 4) AS chi2, abs(a / m - b / n) > 0.1 AS large FROM c, z WHERE a > {least} * m OR b > {least} * n"""


def pairs_query(name: str, sample: str) -> Query:
    def run(spark, d):
        w = WORKLOADS[name]
        tests = contrast.contrast_exact(w.rows(spark, d), w.samples[sample], w.spec, Config(max_level=2)).where("level = 2")
        side = lambda i: F.when(i["kind"] == "categorical", i["value"]).when(i["lo"] == F.lit(-INF), "low").otherwise("high")
        whole = lambda c: F.col(c).cast("bigint").alias(c)
        return tests.select(F.col("combo_id").alias("combo"), F.array_join(F.transform("items", side), ",").alias("pair"), whole("cnt_sample"), whole("cnt_population"), r6("sup_sample"), r6("sup_population"), F.round("chi2", 4).alias("chi2"), "large")

    return run


for _name, _sample in (("orders", "planted"), ("events", "planted"), ("lineitem", "planted"), ("documents", "natural"), ("star", "planted"), ("conversations", "natural")):
    query(pairs_sql(VIEWS[_name], left_in(_name, _sample), WORKLOADS[_name].samples[_sample]), f"contrast_{_name}_pairs")(pairs_query(_name, _sample))
_HOT = simulate.oven_sql(shift=2.0, shifted=7, divide="//").replace("from chips", f"from {CHIPS}")


@query(level1_sql(OVENS.format(_HOT), simulate.SPEC, "batch = 7"))
def contrast_oven_q3(spark, d):
    rows = simulate.oven_stream(spark, shift=2.0, shifted=7)
    return flat(contrast.contrast_exact(rows, "pane_id = 7", simulate.SPEC, Config(max_level=1), exclude=[]))


@query(f"SELECT feature, value, sup_sample, sup_population FROM ({level1_sql(VIEWS['lineitem'], left_in('lineitem', 'planted'), WORKLOADS['lineitem'].samples['planted'])}) x ORDER BY round(abs(sup_sample - sup_population), 9) DESC, feature, value LIMIT 5")
def top_contrasts(spark, d):
    rows = exact_query("lineitem", "planted")(spark, d).withColumns({"pattern_id": F.concat_ws("=", "feature", "value"), "diff": F.col("sup_sample") - F.col("sup_population")})
    return contrast.top_contrasts(rows, 5).select("feature", "value", "sup_sample", "sup_population")


@query(f"SELECT * FROM (SELECT feature, value, CAST(row_number() OVER (PARTITION BY feature ORDER BY round(abs(sup_sample - sup_population), 9) DESC, value) AS INTEGER) AS place FROM ({level1_sql(VIEWS['star'], left_in('star', 'planted'), WORKLOADS['star'].samples['planted'])}) x) y WHERE place <= 2")
def topk_per_level(spark, d):
    rows = exact_query("star", "planted")(spark, d).withColumns({"level": F.col("feature"), "pattern_id": F.col("value"), "diff": F.col("sup_sample") - F.col("sup_population")})
    return contrast.top_by_level(rows, 2).select("feature", "value", "place")


@query(f"SELECT 5 * avg(n) AS population FROM (SELECT pane_id, count(*) AS n FROM {EVENTS} GROUP BY 1 ORDER BY 1 DESC LIMIT 5)")
def population_size(spark, d):
    return contrast.population_size(WORKLOADS["events"].rows(spark, d).groupBy("pane_id").agg(F.count("*").alias("n_rows")), 5)


@query(f"SELECT pattern_id, round(sum(cnt) / CAST(sum(n) AS DOUBLE) * 5 * avg(n), 6) AS n_c FROM {PANES} WHERE pane_id >= 25 GROUP BY 1")
def population_count(spark, d):
    rows = event_panes(spark, d).where("pane_id >= 25").groupBy("pattern_id").agg((F.sum("cnt") / F.sum("n")).alias("s"), (F.avg("n") * 5).alias("population"))
    return rows.select("pattern_id", F.round(F.col("s") * F.col("population"), 6).alias("n_c"))


@query(f"""SELECT pattern_id, round(CAST(n1 + n2 AS DOUBLE) * power(CAST(a AS DOUBLE) * (n2 - b) - CAST(b AS DOUBLE) * (n1 - a), 2) / (CAST(n1 AS DOUBLE) * n2 * (a + b) * (n1 + n2 - a - b)), 4) AS chi2 FROM (
  SELECT pattern_id, sum(cnt) FILTER (WHERE pane_id = 29) AS a, sum(n) FILTER (WHERE pane_id = 29) AS n1, sum(cnt) FILTER (WHERE pane_id BETWEEN 24 AND 28) AS b, sum(n) FILTER (WHERE pane_id BETWEEN 24 AND 28) AS n2 FROM {PANES} GROUP BY 1) x""")
def chi2_pane_vs_store(spark, d):
    now, before = F.col("pane_id") == 29, F.col("pane_id").between(24, 28)
    total = lambda c, w: F.sum(F.when(w, F.col(c)))
    rows = event_panes(spark, d).groupBy("pattern_id").agg(total("cnt", now).alias("a"), total("n", now).alias("n1"), total("cnt", before).alias("b"), total("n", before).alias("n2"))
    return rows.select("pattern_id", F.round(chi2_2x2(F.col("a"), F.col("n1"), F.col("b"), F.col("n2")), 4).alias("chi2"))


# Baselines

GROUP, SIDES = "band", ("a", "b", "c")
BASE_FEATURES = ("o_orderpriority", "c_mktsegment", "r_name", "o_orderstatus")
BAND = "CASE WHEN (o_totalprice > 400000 AND c_mktsegment = 'BUILDING') OR o_totalprice > 450000 THEN 'a' WHEN o_totalprice > 250000 THEN 'b' ELSE 'c' END"
BANDED = f"(SELECT *, {BAND} AS band FROM {ORDERS})"


def banded(spark, d) -> DataFrame:
    """Orders in three groups of price; the dearest has more of one segment."""
    return WORKLOADS["orders"].rows(spark, d).withColumn("band", F.expr(BAND))


def chi_sql(counts: list[str]) -> str:
    have = " + ".join(f"({c})" for c in counts)
    terms = " + ".join(f"coalesce(power({c} - n{k} * p, 2) / nullif(n{k} * p * (1 - p), 0), 0)" for k, c in enumerate(counts))
    return f"(SELECT {terms} FROM (SELECT CAST({have} AS DOUBLE) / (n0 + n1 + n2) AS p))"


def baseline_sql(level: int, having: str = "") -> str:
    parts = []
    for c in combinations(sorted(BASE_FEATURES), level):
        key = " || ' and ' || ".join(f"'{f}=' || {f}" for f in c)
        counts = ", ".join(f"count(*) FILTER (WHERE {GROUP} = '{g}') AS c{k}" for k, g in enumerate(SIDES))
        parts.append(f"SELECT {key} AS pattern_id, {counts} FROM v GROUP BY {', '.join(c)}")
    sizes = ", ".join(f"CAST(count(*) FILTER (WHERE {GROUP} = '{g}') AS DOUBLE) AS n{k}" for k, g in enumerate(SIDES))
    corners = [[f"c{k}" if m >> k & 1 else "0" for k in range(3)] for m in range(1, 8)]
    least = ", ".join(x for k in range(3) for x in (f"n{k} / (n0 + n1 + n2) * (c0 + c1 + c2)", f"n{k} / (n0 + n1 + n2) * (n0 + n1 + n2 - c0 - c1 - c2)"))
    return f"""WITH v AS (SELECT * FROM {BANDED} t), c AS ({' UNION ALL '.join(parts)}), n AS (SELECT {sizes} FROM v)
SELECT pattern_id, round(greatest(c0 / n0, c1 / n1, c2 / n2) - least(c0 / n0, c1 / n1, c2 / n2), 6) AS diff, round({chi_sql(['c0', 'c1', 'c2'])}, 4) AS chi2,
 round(least({least}), 4) AS least_expected, round(greatest({', '.join(chi_sql(k) for k in corners)}), 4) AS bound, greatest(c0 / n0, c1 / n1, c2 / n2) <= 0.1 AS rare FROM c, n {having}"""


def baseline_counts(spark, d, level: int) -> DataFrame:
    rows = banded(spark, d)
    sizes = {r["g"]: r["n"] for r in rows.groupBy(F.col(GROUP).alias("g")).agg(F.count("*").alias("n")).collect()}  # three rows
    counted = baseline.group_counts(rows, mining.pairs(BASE_FEATURES, level), GROUP, SIDES)
    return baseline.judged(counted, [sizes.get(g, 0) for g in SIDES], Config(), 0.05)


def baseline_query(level: int) -> Query:
    def run(spark, d):
        r4 = lambda c: F.round(c, 4).alias(c)
        return baseline_counts(spark, d, level).select("pattern_id", r6("diff"), r4("chi2"), r4("least_expected"), r4("bound"), "rare")

    return run


for _level in (1, 2):
    query(baseline_sql(_level), f"baseline_level{_level}")(baseline_query(_level))


@query(f"SELECT count(*) FILTER (WHERE rare) AS rare, count(*) FILTER (WHERE least_expected < 5) AS few, count(*) FILTER (WHERE bound <= {chi2_critical(0.05, 2)}) AS hopeless FROM ({baseline_sql(2)}) x")
def baseline_pruned(spark, d):
    return baseline_counts(spark, d, 2).agg(F.count_if("rare").alias("rare"), F.count_if(F.col("few")).alias("few"), F.count_if(F.col("hopeless")).alias("hopeless"))


@query(f"SELECT pattern_id, diff, chi2 FROM ({baseline_sql(1)}) x WHERE NOT rare AND least_expected >= 5 AND diff > 0.1 AND chi2 > {chi2_critical(0.05, 2)}")
def baseline_miner(spark, d):
    cfg = Config(max_level=1)
    return baseline.mine_contrasts(banded(spark, d), GROUP, BASE_FEATURES, cfg).select("pattern_id", r6("diff"), F.round("chi2", 4).alias("chi2"))


def two_groups_sql(group: str) -> str:
    """The batch miner on single items of one group against the rest."""
    parts = " UNION ALL ".join(f"SELECT '{f}=' || {f} AS pattern_id, CAST(count(*) FILTER (WHERE {GROUP} = '{group}') AS DOUBLE) AS a, CAST(count(*) FILTER (WHERE {GROUP} <> '{group}') AS DOUBLE) AS b FROM v GROUP BY {f}" for f in BASE_FEATURES)
    return f"""SELECT '{group}' AS sample, pattern_id, round(abs(a / m - b / n), 6) AS diff, round((m + n) * power(a * (n - b) - b * (m - a), 2) / (m * n * (a + b) * (m + n - a - b)), 4) AS chi2
 FROM (WITH v AS (SELECT * FROM {BANDED} t) SELECT * FROM ({parts}) p, (SELECT CAST(count(*) FILTER (WHERE {GROUP} = '{group}') AS DOUBLE) AS m, CAST(count(*) FILTER (WHERE {GROUP} <> '{group}') AS DOUBLE) AS n FROM v) q) x
 WHERE abs(a / m - b / n) > 0.1 AND least(m, n) / (m + n) * least(a + b, m + n - a - b) >= 5 AND (m + n) * power(a * (n - b) - b * (m - a), 2) > {chi2_critical(0.05, 1)} * m * n * (a + b) * (m + n - a - b)"""


@query(" UNION ALL ".join(two_groups_sql(g) for g in SIDES))
def baseline_one_vs_rest(spark, d):
    """One run over all rows for each label: what questions cost without a store."""
    out = None
    for v, rows in baseline.one_vs_rest(banded(spark, d), GROUP, BASE_FEATURES, Config(max_level=1)).items():
        one = rows.select(F.lit(v).alias("sample"), "pattern_id", r6("diff"), F.round("chi2", 4).alias("chi2"))
        out = one if out is None else out.unionByName(one)
    return out


def whole_sql(name: str, sample: str) -> str:
    """Single items of the batch miner on bins, from the SQL of all single items."""
    inside = f"coalesce({WORKLOADS[name].samples[sample]}, FALSE)"
    sizes = f"(SELECT CAST(count(*) FILTER (WHERE {inside}) AS DOUBLE) AS m, CAST(count(*) FILTER (WHERE NOT {inside}) AS DOUBLE) AS n FROM {VIEWS[name]} t)"
    return f"""SELECT feature, value, cut, sup_sample, sup_population, chi2 FROM ({level1_sql(VIEWS[name], left_in(name, sample), WORKLOADS[name].samples[sample])}) x, {sizes} z
 WHERE large AND significant AND least(m, n) / (m + n) * least(cnt_sample + cnt_population, m + n - cnt_sample - cnt_population) >= 5"""


def whole_items(spark, d, name: str, sample: str) -> DataFrame:
    w = WORKLOADS[name]
    rows = baseline.whole_contrasts(w.rows(spark, d), w.samples[sample], left_in(name, sample), Config(max_level=1))
    i = F.col("items")[0]
    side = F.when(i["kind"] == "categorical", i["value"]).when(i["lo"] == F.lit(-INF), "low").otherwise("high")
    cut = F.when(i["kind"] == "continuous", F.round(F.when(i["lo"] == F.lit(-INF), i["hi"]).otherwise(i["lo"]), 6))
    sides = [F.round(F.col("supports")[k], 6).alias(f"sup_{n}") for k, n in enumerate(("sample", "population"))]
    return rows.select(i["feature"].alias("feature"), side.alias("value"), cut.alias("cut"), *sides, F.round("chi2", 4).alias("chi2"))


for _name, _sample in (("orders", "planted"), ("lineitem", "planted"), ("embeddings", "planted"), ("documents", "planted"), ("star", "planted")):
    query(whole_sql(_name, _sample), f"baseline_whole_{_name}")(lambda spark, d, n=_name, x=_sample: whole_items(spark, d, n, x))


@query()
def baseline_whole(spark, d):
    """The batch miner on adaptive bins of the whole table, pairs and joint bins included."""
    w = WORKLOADS["events"]
    return baseline.whole_contrasts(w.rows(spark, d), w.samples["planted"], w.spec, Config(max_level=2))


# Sets of patterns

FOUND = "(SELECT DISTINCT CAST(user_id AS VARCHAR) AS pattern_id, state, sup FROM (SELECT user_id, CASE WHEN count(*) > 3 THEN 'active' ELSE 'candidate' END AS state, count(*) AS sup FROM {} GROUP BY user_id) x)"
OLD, NEW = (FOUND.format(f"(SELECT * FROM events WHERE day(ts) {c} 15)") for c in ("<=", ">"))


def versions(spark, d) -> tuple[DataFrame, DataFrame]:
    """Two versions of a store: users of each half of the month as patterns."""
    e = read(spark, d, "events")

    def one(rows: DataFrame) -> DataFrame:
        counted = rows.groupBy("user_id").agg(F.count("*").alias("support"))
        return counted.select(F.col("user_id").cast("string").alias("pattern_id"), F.when(F.col("support") > 3, "active").otherwise("candidate").alias("state"), "support")

    rare = e.where("event_type = 'error' and value > 100")
    return one(rare.where(F.dayofmonth("ts") <= 15)), one(rare.where(F.dayofmonth("ts") > 15))


_OLD, _NEW = (x.replace("SELECT * FROM events WHERE", "SELECT * FROM events WHERE event_type = 'error' AND value > 100 AND") for x in (OLD, NEW))


@query(f"""SELECT coalesce(a.pattern_id, b.pattern_id) AS pattern_id, CASE WHEN a.pattern_id IS NULL THEN 'added' WHEN b.pattern_id IS NULL THEN 'retired'
  WHEN a.state <> b.state THEN CASE WHEN b.state = 'active' THEN 'promoted' ELSE 'demoted' END ELSE 'changed' END AS change
  FROM {_OLD} a FULL JOIN {_NEW} b ON a.pattern_id = b.pattern_id WHERE a.pattern_id IS NULL OR b.pattern_id IS NULL OR a.state <> b.state OR a.sup <> b.sup""", "store_diff")
def store_diff_(spark, d):
    return store_diff(*versions(spark, d))


@query(f"""SELECT tp, fp, fn, round(tp / CAST(tp + fp AS DOUBLE), 6) AS precision, round(tp / CAST(tp + fn AS DOUBLE), 6) AS recall, round(2.0 * tp / (2 * tp + fp + fn), 6) AS f1 FROM (
  SELECT count(*) FILTER (WHERE a.pattern_id IS NOT NULL AND b.pattern_id IS NOT NULL) AS tp, count(*) FILTER (WHERE b.pattern_id IS NULL) AS fp, count(*) FILTER (WHERE a.pattern_id IS NULL) AS fn
  FROM {_OLD} a FULL JOIN {_NEW} b ON a.pattern_id = b.pattern_id) x""")
def confusion(spark, d):
    return metrics.confusion(*versions(spark, d)).select("tp", "fp", "fn", r6("precision"), r6("recall"), r6("f1"))


@query(f"SELECT round(avg(abs(CAST(a.sup AS DOUBLE) - b.sup)), 6) AS mean_error, CAST(max(abs(a.sup - b.sup)) AS BIGINT) AS max_error FROM {_OLD} a JOIN {_NEW} b ON a.pattern_id = b.pattern_id")
def support_error(spark, d):
    return metrics.support_error(*versions(spark, d)).select(r6("mean_error"), "max_error")


@query(f"SELECT pattern_id FROM {_OLD} INTERSECT SELECT pattern_id FROM {_NEW}")
def set_intersect(spark, d):
    a, b = versions(spark, d)
    return a.select("pattern_id").intersect(b.select("pattern_id"))


@query(f"SELECT pattern_id FROM {_OLD} EXCEPT SELECT pattern_id FROM {_NEW}")
def set_except(spark, d):
    a, b = versions(spark, d)
    return a.select("pattern_id").exceptAll(b.select("pattern_id"))


@query(f"SELECT pattern_id, sup AS support FROM {_NEW} n WHERE NOT EXISTS (SELECT 1 FROM {_OLD} o WHERE o.pattern_id = n.pattern_id)")
def unknown_patterns(spark, d):
    a, b = versions(spark, d)
    return b.join(a, "pattern_id", "left_anti").select("pattern_id", "support")


@query(f"SELECT p.pane_id, max(v.v) AS version FROM (SELECT DISTINCT pane_id FROM {EVENTS}) p LEFT JOIN (SELECT range * 7 AS v FROM range(1, 4)) v ON v.v <= p.pane_id GROUP BY 1")
def asof_version(spark, d):
    panes = WORKLOADS["events"].rows(spark, d).select("pane_id").distinct()
    return as_of(panes, spark.range(1, 4).select((F.col("id") * 7).alias("version")))


# Features


@query(f"SELECT k, count(*) AS n, round(avg(value), 6) AS mean FROM {EVENTS} GROUP BY k")
def json_feature(spark, d):
    return WORKLOADS["events"].rows(spark, d).groupBy("k").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"))


@query(f"SELECT doc_id, lang, source, n_chars, words, lines, round(digit_share, 6) AS digit_share, round(upper_share, 6) AS upper_share, round(mark_share, 6) AS mark_share, quality, toxic FROM {DOCUMENTS}")
def doc_features(spark, d):
    return WORKLOADS["documents"].rows(spark, d).select("doc_id", "lang", "source", "n_chars", "words", "lines", r6("digit_share"), r6("upper_share"), r6("mark_share"), "quality", "toxic")


@query(f"SELECT page_id, domain, scheme, page_lang, html_length, paragraphs FROM {PAGES}")
def page_features(spark, d):
    return WORKLOADS["pages"].rows(spark, d).drop("pane_id")


@query(f"SELECT c_region, s_region, p_type, count(*) AS n, round(sum(l_extendedprice), 2) AS price FROM {STAR} GROUP BY 1, 2, 3")
def star_features(spark, d):
    return WORKLOADS["star"].rows(spark, d).groupBy("c_region", "s_region", "p_type").agg(F.count("*").alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query("SELECT event_id, user_id, value FROM events WHERE event_type IN ('error', 'click') AND value BETWEEN 50 AND 60 AND props LIKE '%1%'")
def sample_where(spark, d):
    return read(spark, d, "events").where("event_type in ('error', 'click') and value between 50 and 60 and props like '%1%'").select("event_id", "user_id", "value")


@query("SELECT event_id % 5 AS pane_id, count(*) AS n FROM events GROUP BY 1")
def random_partition(spark, d):
    return random_panes(read(spark, d, "events"), "event_id", hashed=False).groupBy("pane_id").agg(F.count("*").alias("n"))


@query(f"SELECT oven, response, count(*) AS n, round(avg(temperature), 4) AS mean FROM {VIEWS['ovens']} t GROUP BY 1, 2")
def oven_summary(spark, d):
    return simulate.oven_stream(spark).groupBy("oven", "response").agg(F.count("*").alias("n"), F.round(F.avg("temperature"), 4).alias("mean"))


OVEN_CELLS = f"(SELECT oven, response, CASE WHEN temperature <= m THEN 'low' ELSE 'high' END AS temperature FROM {VIEWS['ovens']} t, (SELECT quantile_disc(temperature, 0.5) AS m FROM {VIEWS['ovens']} u) q)"


@query(" UNION ALL ".join(f"SELECT {' || chr(32) || '.join(f"'{f}=' || {f}" for f in c)} AS item, count(*) AS n, round(count(*) / 6000.0, 6) AS support FROM {OVEN_CELLS} x GROUP BY {', '.join(c)} HAVING count(*) > 300" for level in (1, 2) for c in combinations(sorted(simulate.SPEC), level)))
def oven_items(spark, d):
    """Frequent itemsets of the oven line, of one and two items, with the temperature on either side of its median."""
    rows = simulate.oven_stream(spark).select(*simulate.SPEC)
    ready, meaning = mining.discretised(rows, binning.fit(rows, [binning.Combo((), ("temperature",))], Config()))
    counted = support.count_combos(ready, [c for level in (1, 2) for c in mining.pairs(list(simulate.SPEC), level)])
    side = lambda i: F.when(~i["feature"].isin(list(meaning)), i["value"]).when(i["value"].like("temperature<=%"), "low").otherwise("high")
    name = F.array_join(F.transform("items", lambda i: F.concat(i["feature"], F.lit("="), side(i))), " ")
    return counted.where("cnt > 300").select(name.alias("item"), F.col("cnt").alias("n"), F.round(F.col("cnt") / 6000, 6).alias("support"))


@query("SELECT CAST(user_id % 3 + 1 AS VARCHAR) AS oven, count(*) AS n, count(*) FILTER (WHERE event_type = 'error') AS failed FROM events GROUP BY 1")
def oven_overlay(spark, d):
    return simulate.oven_overlay(read(spark, d, "events")).groupBy("oven").agg(F.count("*").alias("n"), F.count_if(F.col("response") == "1").alias("failed"))


# The engine as a whole, which SQL cannot say


@query()
def stream_store(spark, d):
    """The store after all days of events."""
    return experiments.feed(WORKLOADS["events"].rows(spark, d), WORKLOADS["events"], Config()).table(spark)


@query()
def stream_store_exact(spark, d):
    """The same with exact supports of the panes that leave."""
    return experiments.feed(WORKLOADS["events"].rows(spark, d), WORKLOADS["events"], Config(expired="exact", max_level=1), sampling=False).table(spark)


@query(" UNION ALL ".join(f"SELECT '{f}=' || {f} AS pattern_id, round(count(*) / CAST((SELECT count(*) FROM {EVENTS} WHERE pane_id >= 25) AS DOUBLE), 6) AS support FROM {EVENTS} WHERE pane_id >= 25 GROUP BY {f} HAVING count(*) > 0.05 * (SELECT count(*) FROM {EVENTS} WHERE pane_id >= 25)" for f in ("event_type",)))
def stream_store_categories(spark, d):
    """Active categorical itemsets after all days, with the window's exact supports."""
    w = WORKLOADS["events"]
    spec = {"event_type": "categorical"}
    state = experiments.feed(w.rows(spark, d), experiments.Workload(w.rows, w.key, spec, w.samples), Config(expired="exact", max_level=1), sampling=False)
    return state.table(spark).where("state = 'active'").select("pattern_id", r6("support"))


@query()
def stream_rebuild(spark, d):
    """The store mined anew from the window at each pane: what updating saves."""
    return experiments.feed(WORKLOADS["events"].rows(spark, d), WORKLOADS["events"], Config(max_level=1), policy="rebuild").table(spark)


@query()
def store_contrasts(spark, d):
    """A sample against the store: nothing of history is read."""
    w, cfg = WORKLOADS["orders"], Config()
    rows = w.rows(spark, d)
    state = experiments.feed(rows, w, cfg)
    return contrast.contrast_where(spark, rows, w.samples["planted"], state, cfg)


@query()
def oven_questions(spark, d):
    rows = [(q, *r) for q, found in experiments.oven_questions(spark, Config()).items() for r in found]
    return spark.createDataFrame(rows, "question string, contrast string, sup_sample double, sup_population double, diff double, source string")


@query()
def whole_comparison(spark, d):
    """True and false contrasts of the store against the batch miner on the whole table, for the five stand-ins."""
    rows = experiments.compare_all(spark, d)
    keep = ("workload", "sample", "tp", "fp", "fn", "store_seconds", "whole_seconds")
    return spark.createDataFrame([tuple(r[k] for k in keep) for r in rows], "workload string, sample string, tp int, fp int, fn int, store_seconds double, whole_seconds double")


@query()
def ablation(spark, d):
    got = experiments.sampling_ablation(spark, d, "events", "planted", Config(max_level=1))
    return spark.createDataFrame([(k, float(v)) for k, v in got.items() if v is not None], "measure string, value double")


@query()
def date_lesson(spark, d):
    before, after = experiments.date_feature_lesson(spark, Config(max_level=1))
    return spark.createDataFrame([(before, after)], "phi_before double, phi_after double")


@query()
def population_choice(spark, d):
    return spark.createDataFrame(list(experiments.population_choice(spark, d, Config(max_level=1)).items()), "population string, contrasts bigint")


@query()
def wilcoxon(spark, d):
    """Wilcoxon's test of the daily support of errors against clicks, by user bucket, as a grouped aggregate."""
    ship(spark)
    wide = WORKLOADS["events"].rows(spark, d).groupBy("user_bucket", "pane_id").agg((F.count_if(F.col("event_type") == "error") - F.count_if(F.col("event_type") == "click")).cast("double").alias("x"))
    return wide.groupBy("user_bucket").agg(F.round(wilcoxon_p("x"), 6).alias("p"))


@query()
def wilcoxon_example(spark, d):
    got = wilcoxon_signed_rank([1.5, -0.5, 2.0, 0.0, 3.0, -1.0, 2.5, 0.5])
    return spark.createDataFrame([(float(got["n"]), got["w"], got["z"], got["p"])], "n double, w double, z double, p double")


@query(f"""SELECT 'event_type=' || event_type AS item, round(coalesce(CAST(n1 + n2 AS DOUBLE) * power(CAST(a AS DOUBLE) * (n2 - b) - CAST(b AS DOUBLE) * (n1 - a), 2) / nullif(CAST(n1 AS DOUBLE) * n2 * (a + b) * (n1 + n2 - a - b), 0), 0), 4) AS chi2,
  round(greatest(least(h1, h2) - greatest(l1, l2), 0) / nullif(least(h1 - l1, h2 - l2), 0), 6) AS shared FROM (
  SELECT event_type, count(*) FILTER (WHERE pane_id < 15) AS a, count(*) FILTER (WHERE pane_id >= 15) AS b, (SELECT count(*) FROM {EVENTS} WHERE pane_id < 15) AS n1, (SELECT count(*) FROM {EVENTS} WHERE pane_id >= 15) AS n2,
  min(value) FILTER (WHERE pane_id < 15) AS l1, max(value) FILTER (WHERE pane_id < 15) AS h1, min(value) FILTER (WHERE pane_id >= 15) AS l2, max(value) FILTER (WHERE pane_id >= 15) AS h2 FROM {EVENTS} GROUP BY 1) x""")
def sql_functions(spark, d):
    """The engine's SQL functions, used in SQL."""
    from driftcontrast.functions.udfs import register

    register(spark)
    return spark.sql(
        """SELECT item_key('event_type', event_type) AS item, round(chi2_2x2(a, n1, b, n2), 4) AS chi2, round(overlap_1d(l1, h1, l2, h2), 6) AS shared FROM (
        SELECT event_type, count_if(pane_id < 15) AS a, count_if(pane_id >= 15) AS b, min(value) FILTER (WHERE pane_id < 15) AS l1, max(value) FILTER (WHERE pane_id < 15) AS h1,
        min(value) FILTER (WHERE pane_id >= 15) AS l2, max(value) FILTER (WHERE pane_id >= 15) AS h2 FROM {events} GROUP BY 1) CROSS JOIN (
        SELECT count_if(pane_id < 15) AS n1, count_if(pane_id >= 15) AS n2 FROM {events})""",
        events=WORKLOADS["events"].rows(spark, d),
    )


@query()
def support_sweep(spark, d):
    """Seconds of a pane and frequent single items by least support, over all panes of the five stand-ins."""
    rows = []
    for name, *_ in experiments.COMPARED:
        for s, (seconds, active, held) in experiments.sweep_support(spark, d, name, Config(max_level=1)).items():
            rows.append((name, s, seconds, active, held))
    return spark.createDataFrame(rows, "workload string, min_support double, pane_seconds double, active bigint, held bigint")


@query()
def pane_alerts(spark, d):
    """What the last pane shows against the store of those before it."""
    w = WORKLOADS["events"]
    rows = w.rows(spark, d)
    *before, last = [r[0] for r in rows.select("pane_id").where("pane_id is not null").distinct().orderBy("pane_id").collect()]  # one row for each pane
    state = experiments.feed(rows, w, Config(max_level=1), before)
    return contrast.contrast_sample(spark, rows.where(F.col("pane_id") == last), state, Config(max_level=1))


@query()
def pvalues(spark, d):
    """p-values of contrasts for display."""
    from driftcontrast.functions.udfs import pvalue

    ship(spark)
    return exact_query("conversations", "natural")(spark, d).select("feature", "value", "chi2", F.round(pvalue("chi2", F.lit(1)), 9).alias("p"))


@query()
def feature_kinds(spark, d):
    """Kinds of features, inferred from types and numbers of distinct values."""
    found = infer_features(read(spark, d, "events"), leave_out=["event_id", "props"])
    return spark.createDataFrame(sorted(found.items()), "feature string, kind string")


@query()
def enumerated_combos(spark, d):
    """The table function that lists combinations of features."""
    from driftcontrast.functions.udfs import register

    ship(spark)
    register(spark)
    return spark.sql("SELECT combo, level FROM enumerate_combos('a,b,c,d', 2)")
