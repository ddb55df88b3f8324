"""Typed scans of the given tables, and the trace sets made of them as ordered visits."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "labels": "doc_id long, quality int, toxic int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "conversations": "conv_id long, turn long, role string, text string",
    "embeddings": "vec_id long, embedding array<float>, label int",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A scan with a declared schema, so no footer is read to infer one."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def shipments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set S: a trace is an order, a visit the nation of a line's supplier, in shipping order."""
    li, su = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "supplier")
    return li.join(su, li["l_suppkey"] == su["s_suppkey"]).select(
        F.col("l_orderkey").alias("rec_id"),
        F.col("s_nationkey").cast("string").alias("node"),
        F.struct("l_shipdate", "l_linenumber", "l_partkey", "l_suppkey").alias("at"),
        F.col("l_shipdate").cast("date").alias("day"),
        F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
        F.col("l_quantity").cast("long").alias("qty"),
    )


def histories(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set C: a trace is a customer, over all orders."""
    li, su, o = (table(spark, sf_dir, t) for t in ("lineitem", "supplier", "orders"))
    return (
        li.join(su, li["l_suppkey"] == su["s_suppkey"])
        .join(o, li["l_orderkey"] == o["o_orderkey"])
        .select(
            F.col("o_custkey").alias("rec_id"),
            F.col("s_nationkey").cast("string").alias("node"),
            F.struct("o_orderdate", "o_orderkey", "l_shipdate", "l_linenumber", "l_partkey", "l_suppkey").alias("at"),
            F.col("l_shipdate").cast("date").alias("day"),
            F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents"),
            F.col("l_quantity").cast("long").alias("qty"),
        )
    )


def journeys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set J: a trace is a user's day, a visit an event's type."""
    return table(spark, sf_dir, "events").select(
        F.concat_ws("/", F.col("user_id").cast("string"), F.col("ts").cast("date").cast("string")).alias("rec_id"),
        F.col("event_type").alias("node"),
        F.struct("ts", "event_id").alias("at"),
        F.col("ts").cast("date").alias("day"),
        F.round(F.col("value") * 100).cast("long").alias("cents"),
        F.lit(1).cast("long").alias("qty"),
    )


def dialogues(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set D: a trace is a conversation, a visit a role."""
    return table(spark, sf_dir, "conversations").select(
        F.col("conv_id").alias("rec_id"), F.col("role").alias("node"), F.struct("turn", "text").alias("at"), F.lit(None).cast("date").alias("day"), F.length("text").cast("long").alias("cents"), F.lit(None).cast("long").alias("qty")
    )


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set B: a trace is a document, a visit a lower-case word."""
    d = table(spark, sf_dir, "documents")
    return d.select("doc_id", F.posexplode(F.split(F.lower("text"), "[ \n]+"))).where("col <> ''").select(
        F.col("doc_id").alias("rec_id"), F.col("col").alias("node"), F.struct("pos").alias("at"), F.lit(None).cast("date").alias("day"), F.lit(1).cast("long").alias("cents"), F.lit(None).cast("long").alias("qty")
    )


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Set G as explicit edges: a page's host to the first segment of each link."""
    p = table(spark, sf_dir, "pages")
    links = p.select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("src"), F.posexplode(F.regexp_extract_all("html", F.lit('href="/([^/"]*)'), F.lit(1))))
    return links.select(F.col("page_id").alias("rec_id"), (F.col("pos") + 1).cast("long").alias("pos"), "src", F.col("col").alias("dst"), F.lit(1).cast("long").alias("cents"))


VISITS = {"S": shipments, "C": histories, "J": journeys, "D": dialogues, "B": words}
