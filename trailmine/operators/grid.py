"""A spatio-textual grid index: posts by keyword bucket and cell, for range queries of any radius."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import geo
from .postings import bucket


@dataclass
class Grid:
    """Rows (kw, cx, cy, user_id, gx, gy, post) of cells of a side; post tells posts apart."""

    rows: DataFrame
    side: int


def build(posts: DataFrame, side: int = 100, path: str | None = None, once: bool = True) -> Grid:
    """The index; with a path, a table partitioned by keyword bucket and sorted by keyword and cell.

    Without once, equal posts stay apart, which saves a shuffle where only evidence is asked for.
    """
    ok = posts.where("user_id is not null and gx is not null and gy is not null")
    rows = ok.select(F.explode("kws").alias("kw"), geo.cell(F.col("gx"), side).alias("cx"), geo.cell(F.col("gy"), side).alias("cy"), "user_id", "gx", "gy", F.xxhash64("user_id", "gx", "gy", "kws").alias("post"))
    rows = rows.distinct() if once else rows
    if path is None:
        return Grid(rows, side)
    rows.withColumn("kw_bucket", bucket(F.col("kw"))).repartition("kw_bucket", "kw").sortWithinPartitions("kw", "cx", "cy").write.partitionBy("kw_bucket").parquet(path)
    return Grid(posts.sparkSession.read.parquet(path), side)


def load(spark: SparkSession, path: str, side: int) -> Grid:
    return Grid(spark.read.parquet(path), side)


def _hits(index: Grid, centres: DataFrame, eps: float, query: Sequence[str], metric: str) -> DataFrame:
    """(place_id, user_id, post, mask): a row for each keyword of the posts within eps of each centre."""
    reach = math.ceil(eps / index.side)
    steps = F.array(*[F.lit(d).cast("long") for d in range(-reach, reach + 1)])
    c = centres.select("place_id", F.col("x").alias("_x"), F.col("y").alias("_y"))
    c = c.withColumn("dx", F.explode(steps)).withColumn("dy", F.explode(steps))
    c = c.select("place_id", "_x", "_y", (geo.cell(F.col("_x"), index.side) + F.col("dx")).alias("cx"), (geo.cell(F.col("_y"), index.side) + F.col("dy")).alias("cy"))
    rows = index.rows.where(F.col("kw").isin(list(query)))
    hit = rows.join(c, ["cx", "cy"]).where(geo.within(metric, F.col("gx"), F.col("gy"), F.col("_x"), F.col("_y"), eps))
    bit = F.lit(0).cast("long")
    for i, q in enumerate(query):
        bit = F.when(F.col("kw") == q, F.lit(1 << i).cast("long")).otherwise(bit)
    return hit.select("place_id", "user_id", "post", bit.alias("mask"))


def range_query(index: Grid, centres: DataFrame, eps: float, query: Sequence[str], semantics: str = "or", metric: str = "euclidean") -> DataFrame:
    """(place_id, user_id, post, mask): posts within eps of each centre with any (or all) of the keywords."""
    if semantics not in ("or", "and"):
        raise ValueError(f"unknown semantics {semantics!r}")
    found = _hits(index, centres, eps, query, metric).groupBy("place_id", "user_id", "post").agg(F.bit_or("mask").alias("mask"))
    return found if semantics == "or" else found.where(F.col("mask") == (1 << len(query)) - 1)


def evidence(index: Grid, centres: DataFrame, eps: float, query: Sequence[str], metric: str = "euclidean") -> DataFrame:
    """(user_id, place_id, mask) from one range query per centre."""
    return _hits(index, centres, eps, query, metric).groupBy("user_id", "place_id").agg(F.bit_or("mask").alias("mask"))
