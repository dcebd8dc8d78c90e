"""Readers of tables and posts, corpora and place tables, and sinks of indexes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..schema import POSTS


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table; named columns are selected at the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def _with_corrupt() -> T.StructType:
    return T.StructType([*POSTS.fields, T.StructField("_corrupt", T.StringType())])


def posts_json(spark: SparkSession, path: str) -> DataFrame:
    """Posts as JSON lines with the declared schema; what does not parse stays in _corrupt."""
    return spark.read.schema(_with_corrupt()).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").json(path)


def posts_csv(spark: SparkSession, path: str) -> DataFrame:
    """Posts as CSV with a header, keywords separated by |; what does not parse stays in _corrupt."""
    flat = T.StructType([f if f.name != "kws" else T.StructField("kws", T.StringType()) for f in _with_corrupt().fields])
    df = spark.read.schema(flat).option("header", True).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt").csv(path)
    return df.withColumn("kws", F.filter(F.split("kws", r"\|"), lambda w: w != ""))


def write_posts_csv(posts: DataFrame, path: str) -> None:
    posts.select("post_id", "user_id", "gx", "gy", "ts", F.array_join("kws", "|").alias("kws")).write.option("header", True).csv(path)


def text(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path)


def orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)
