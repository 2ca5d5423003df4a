"""The experiments' inputs on the given tables: features, panes, and the samples that are asked about."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.sources import simulate
from driftcontrast.sources.tables import day_index, read

CAT, CONT = "categorical", "continuous"


@dataclass(frozen=True)
class Workload:
    """rows(spark, sf_dir) has the key, the features and pane_id; samples are predicates on it."""

    rows: Callable[[SparkSession, str], DataFrame]
    key: str
    spec: dict[str, str]
    samples: dict[str, str]


def orders_mixed(spark: SparkSession, d: str) -> DataFrame:
    """Orders with their customer's segment and region: three small dimensions are broadcast by their statistics."""
    o, c, n, r = (read(spark, d, t) for t in ("orders", "customer", "nation", "region"))
    star = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)  # 25 and 5 rows
    return star.select("o_orderkey", "o_orderpriority", "o_orderstatus", "c_mktsegment", "r_name", "o_totalprice", "c_acctbal", F.month("o_orderdate").cast("double").alias("o_month"), (F.col("o_orderkey") % 5).alias("pane_id"))


def embedding_wide(spark: SparkSession, d: str, n: int = 57) -> DataFrame:
    v = read(spark, d, "embeddings")
    return v.select("vec_id", *(F.col("embedding")[k].cast("double").alias(f"e{k + 1}") for k in range(n)), F.col("label").cast("string").alias("label"), (F.col("vec_id") % 5).alias("pane_id"))


def lineitem_numeric(spark: SparkSession, d: str) -> DataFrame:
    line = read(spark, d, "lineitem")
    return line.select(
        F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey").alias("line"), "l_quantity", "l_extendedprice", "l_discount", "l_tax",
        F.try_divide("l_extendedprice", "l_quantity").alias("unit_price"), F.dayofyear("l_shipdate").cast("double").alias("ship_day"), "l_returnflag", (F.col("l_orderkey") % 5).alias("pane_id"),
    )


def document_measures(spark: SparkSession, d: str) -> DataFrame:
    """Shares and counts of documents, with their labels."""
    docs, labels = read(spark, d, "documents"), read(spark, d, "labels")
    share = lambda p: F.coalesce(F.try_divide(F.regexp_count("text", F.lit(p)).cast("double"), F.length("text").cast("double")), F.lit(0.0))
    return docs.join(labels, "doc_id").select(
        "doc_id", "lang", "source", F.col("n_chars").cast("double").alias("n_chars"), F.regexp_count("text", F.lit(r"[^ \n]+")).cast("double").alias("words"),
        F.size(F.split("text", "\n")).cast("double").alias("lines"), share("[0-9]").alias("digit_share"), share("[A-Z]").alias("upper_share"), share("[.,!?;:]").alias("mark_share"),
        F.col("quality").cast("string").alias("quality"), F.col("toxic").cast("string").alias("toxic"), (F.col("doc_id") % 5).alias("pane_id"),
    )


def star_wide(spark: SparkSession, d: str) -> DataFrame:
    """Order lines with all their dimensions. Nations and regions are of fixed size; the others are joined as Spark finds best."""
    line, o, c, s, p = (read(spark, d, t) for t in ("lineitem", "orders", "customer", "supplier", "part"))
    places = read(spark, d, "nation").join(F.broadcast(read(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_name")
    c = c.join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_mktsegment", "c_acctbal", F.col("r_name").alias("c_region"))
    s = s.join(F.broadcast(places), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "s_acctbal", F.col("r_name").alias("s_region"))
    o = o.join(c, F.col("o_custkey") == F.col("c_custkey"))
    star = line.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return star.select(
        F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey").alias("line"), "l_returnflag", "l_linestatus", "p_type", "p_brand", "o_orderpriority", "o_orderstatus", "c_mktsegment", "c_region", "s_region",
        F.col("p_size").cast("double").alias("p_size"), "p_retailprice", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "c_acctbal", "s_acctbal", (F.col("l_orderkey") % 5).alias("pane_id"),
    )


def event_stream(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events")
    return e.select(
        "event_id", "ts", "event_type", (F.col("user_id") % 10).cast("string").alias("user_bucket"), "value", F.hour("ts").cast("double").alias("hour"),
        F.get_json_object("props", "$.k").cast("double").alias("k"), day_index("ts", "2024-01-01").alias("pane_id"),
    )


def dialogue(spark: SparkSession, d: str) -> DataFrame:
    c = read(spark, d, "conversations")
    return c.select((F.col("conv_id") * 100 + F.col("turn")).alias("turn_id"), "role", F.length("text").cast("double").alias("length"), F.col("turn").cast("double").alias("turn"), (F.col("conv_id") % 5).alias("pane_id"))


def page_measures(spark: SparkSession, d: str) -> DataFrame:
    p = read(spark, d, "pages")
    host = F.regexp_extract("url", r"^(?:https?://)?([^/?#]+)", 1)
    return p.select(
        "page_id", F.regexp_extract(host, r"([^.]+)$", 1).alias("domain"), F.regexp_extract("url", "^([a-z]+):", 1).alias("scheme"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("page_lang"),
        F.length("html").cast("double").alias("html_length"), F.regexp_count("html", F.lit("<p>")).cast("double").alias("paragraphs"), (F.col("page_id") % 5).alias("pane_id"),
    )


def ovens(spark: SparkSession, d: str) -> DataFrame:
    return simulate.oven_stream(spark)


WORKLOADS: dict[str, Workload] = {
    "orders": Workload(
        orders_mixed, "o_orderkey", {"o_orderpriority": CAT, "o_orderstatus": CAT, "c_mktsegment": CAT, "r_name": CAT, "o_totalprice": CONT, "c_acctbal": CONT, "o_month": CONT},
        {"null": "o_orderpriority = '1-URGENT'", "planted": "(o_totalprice > 400000 and c_mktsegment = 'BUILDING') or o_totalprice > 450000"},
    ),
    "embeddings": Workload(embedding_wide, "vec_id", {f"e{k}": CONT for k in range(1, 58)}, {"null": "label = '6'", "planted": "label = '6' and e1 < 0"}),
    "lineitem": Workload(lineitem_numeric, "line", dict.fromkeys(("l_quantity", "l_extendedprice", "l_discount", "l_tax", "unit_price", "ship_day"), CONT), {"null": "l_returnflag = 'R'", "planted": "unit_price > 5000"}),
    "documents": Workload(
        document_measures, "doc_id", {"lang": CAT, "source": CAT} | dict.fromkeys(("n_chars", "words", "lines", "digit_share", "upper_share", "mark_share"), CONT),
        {"null": "toxic = '1'", "natural": "quality = '0'", "planted": "n_chars > 5000"},
    ),
    "star": Workload(
        star_wide, "line",
        dict.fromkeys(("l_returnflag", "l_linestatus", "p_type", "p_brand", "o_orderpriority", "o_orderstatus", "c_mktsegment", "c_region", "s_region"), CAT)
        | dict.fromkeys(("p_size", "p_retailprice", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "c_acctbal", "s_acctbal"), CONT),
        {"null": "l_linestatus = 'O'", "planted": "l_extendedprice / l_quantity < 1200"},
    ),
    "events": Workload(event_stream, "event_id", {"event_type": CAT, "user_bucket": CAT, "value": CONT, "hour": CONT, "k": CONT}, {"null": "event_type = 'error'", "planted": "value > 100"}),
    "conversations": Workload(dialogue, "turn_id", {"role": CAT, "length": CONT, "turn": CONT}, {"natural": "role = 'assistant'"}),
    "pages": Workload(page_measures, "page_id", {"domain": CAT, "scheme": CAT, "page_lang": CAT, "html_length": CONT, "paragraphs": CONT}, {"planted": "html_length > 6000"}),
    "ovens": Workload(ovens, "id", simulate.SPEC, {"oven": "oven = '1'", "failed": "response = '1'"}),
}
