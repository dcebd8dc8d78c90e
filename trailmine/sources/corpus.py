"""Posts and places on the given tables. All coordinates are whole numbers, so any engine gets the same ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import text
from ..plans import small
from . import table

LATTICE = 10


def order_trails(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers as users who post near suppliers; words of the part's name, its type and its brand are keywords."""
    li = table(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")
    od = table(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    pt = table(spark, sf_dir, "part", "p_partkey", "p_name", "p_type", "p_brand")
    at = order_places(spark, sf_dir).select("place_id", "x", "y")
    df = li.join(od, li.l_orderkey == od.o_orderkey).join(pt, li.l_partkey == pt.p_partkey).join(small(at, at.count()), F.col("l_suppkey") == F.col("place_id"))
    gx = F.col("x") + F.expr("(l_orderkey * 37 + l_linenumber * 11) % 181 - 90")
    gy = F.col("y") + F.expr("(l_orderkey * 53 + l_linenumber * 29) % 181 - 90")
    kws = F.array_distinct(F.concat(F.split("p_name", " "), F.array("p_type", "p_brand")))
    return df.select(F.lit(None).cast("long").alias("post_id"), F.col("o_custkey").alias("user_id"), gx.cast("long").alias("gx"), gy.cast("long").alias("gy"), F.col("o_orderdate").cast("timestamp").alias("ts"), kws.alias("kws"))


def order_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Suppliers in five by five districts."""
    x, y = F.expr("(s_nationkey % 5) * 2000 + (s_suppkey * 7919) % 1500"), F.expr("(s_nationkey div 5) * 2000 + (s_suppkey * 6101) % 1500")
    return table(spark, sf_dir, "supplier", "s_suppkey", "s_name", "s_nationkey").select(F.col("s_suppkey").alias("place_id"), x.cast("long").alias("x"), y.cast("long").alias("y"), F.col("s_name").alias("name"))


def event_trails(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Event users around a lattice; the event's type and the band of its value are keywords."""
    ev = table(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value", "props")
    k = F.from_json("props", "k long")["k"]
    band = F.when(F.col("value") < 15, "low").when(F.col("value") < 70, "mid").otherwise("high")
    df = ev.withColumn("k", k)
    gx = F.expr(f"(k % {LATTICE}) * 120 + (event_id * 37) % 121 - 60")
    gy = F.expr(f"(k div {LATTICE}) * 120 + (event_id * 53) % 121 - 60")
    return df.select(F.col("event_id").alias("post_id"), "user_id", gx.cast("long").alias("gx"), gy.cast("long").alias("gy"), F.col("ts").cast("timestamp").alias("ts"), F.array("event_type", band).alias("kws"))


def lattice_places(spark: SparkSession, *_: str) -> DataFrame:
    df = spark.range(LATTICE * LATTICE)
    return df.select(F.col("id").alias("place_id"), (F.col("id") % LATTICE * 120).alias("x"), (F.expr(f"id div {LATTICE}") * 120).alias("y"), F.concat(F.lit("lattice "), F.col("id")).alias("name"))


def event_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The points of the lattice that events name."""
    k = table(spark, sf_dir, "events", "props").select(F.from_json("props", "k long")["k"].alias("k")).where("k is not null").distinct()
    return k.select(F.col("k").alias("place_id"), (F.col("k") % LATTICE * 120).alias("x"), (F.expr(f"k div {LATTICE}") * 120).alias("y"), F.concat(F.lit("lattice "), F.col("k")).alias("name"))


def document_trails(spark: SparkSession, sf_dir: str, good_only: bool = False) -> DataFrame:
    """Documents of a source as its posts; the first two components of the vector of the same id are the geotag."""
    d = table(spark, sf_dir, "documents", "doc_id", "text", "source")
    e = table(spark, sf_dir, "embeddings", "vec_id", "embedding", "label")
    if good_only:
        d = d.join(table(spark, sf_dir, "labels", "doc_id", "quality").where("quality = 1").select("doc_id").distinct(), "doc_id", "left_semi")
    at = lambda i: F.floor(F.col("embedding")[i].cast("double") * 1000).cast("long")
    df = d.join(e, d.doc_id == e.vec_id)
    return df.select(F.col("doc_id").alias("post_id"), F.col("source").alias("user_id"), at(0).alias("gx"), at(1).alias("gy"), F.lit(None).cast("timestamp").alias("ts"), text.tokens(F.col("text")).alias("kws"), F.col("label").cast("long").alias("label"))


def message_trails(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Messages of a conversation; the turn is a symbolic place."""
    c = table(spark, sf_dir, "conversations", "conv_id", "turn", "text")
    return c.select(F.lit(None).cast("long").alias("post_id"), F.col("conv_id").alias("user_id"), F.col("turn").alias("at"), text.tokens(F.col("text")).alias("kws"))


def page_trails(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages of a host; the first segment of the path is a symbolic place, the title gives the keywords."""
    p = table(spark, sf_dir, "pages", "page_id", "url", "html")
    return p.select(F.col("page_id").alias("post_id"), text.url_host(F.col("url")).alias("user_id"), text.url_first_segment(F.col("url")).alias("at"), text.tokens(text.html_title(F.col("html"))).alias("kws"))


def symbolic_local(posts: DataFrame) -> DataFrame:
    """Symbolic locality: a post is local to the place that it names."""
    return posts.where("user_id is not null and at is not null").select("user_id", F.col("at").alias("place_id"), "kws")
