"""The inverted index for one radius: place, keyword, users; and supports by user bitmaps."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .graph import edges
from .locality import local_pairs

BUCKETS = 32
#: Users of one bitmap, fixed by the engine's bitmap functions.
BITMAP_USERS = 32_768


def bucket(kw) -> F.Column:
    return F.pmod(F.hash(kw), F.lit(BUCKETS))


@dataclass
class Postings:
    """Lists (place_id, kw, user_id) and what they were built with."""

    lists: DataFrame
    eps: float
    metric: str
    users: int

    def of(self, query: Sequence[str]) -> DataFrame:
        """The lists of the keywords; a stored index is read in their partitions only."""
        df = self.lists.where(F.col("kw").isin(list(query)))
        if "kw_bucket" in df.columns:
            spark = df.sparkSession
            wanted = [r["b"] for r in spark.createDataFrame([(q,) for q in query], "kw string").select(bucket(F.col("kw")).alias("b")).distinct().collect()]
            df = df.where(F.col("kw_bucket").isin(wanted))
        return df.select("place_id", "kw", "user_id")

    def evidence(self, query: Sequence[str]) -> DataFrame:
        """(user_id, place_id, mask): the union of a place's lists, with the keywords as bits."""
        bit = F.lit(0).cast("long")
        for i, q in enumerate(query):
            bit = F.when(F.col("kw") == q, F.lit(1 << i).cast("long")).otherwise(bit)
        return self.of(query).groupBy("user_id", "place_id").agg(F.bit_or(bit).alias("mask"))

    def check(self, eps: float) -> None:
        if eps != self.eps:
            raise ValueError(f"the index was built for a radius of {self.eps}; the query asks for {eps}")


def build(posts: DataFrame, places: DataFrame, eps: float, metric: str = "euclidean", path: str | None = None) -> Postings:
    """Lists of all places and keywords; with a path, a table partitioned by keyword bucket and sorted, and a manifest."""
    lists = edges(local_pairs(posts, places, eps, metric)).select("place_id", "kw", "user_id")
    spark = posts.sparkSession
    if path is None:
        return Postings(lists, eps, metric, -1)
    users = posts.agg(F.count_distinct("user_id").alias("n")).first()["n"]
    lists.withColumn("kw_bucket", bucket(F.col("kw"))).repartition("kw_bucket", "kw").sortWithinPartitions("kw", "place_id").write.partitionBy("kw_bucket").parquet(f"{path}/lists")
    spark.createDataFrame([(json.dumps({"eps": eps, "metric": metric, "users": users, "version": 1}),)], "manifest string").coalesce(1).write.text(f"{path}/manifest")
    return load(spark, path, eps)


def load(spark: SparkSession, path: str, eps: float | None = None) -> Postings:
    """A stored index; another radius than its own is refused."""
    told = json.loads(spark.read.text(f"{path}/manifest").first()["value"])
    index = Postings(spark.read.parquet(f"{path}/lists"), told["eps"], told["metric"], told["users"])
    if eps is not None:
        index.check(eps)
    return index


def numbered_users(lists: DataFrame) -> DataFrame:
    """(user_id, uid): whole numbers from 0, nearly dense, given out in hash buckets."""
    buckets = 64
    users = lists.select("user_id").distinct().withColumn("b", F.pmod(F.xxhash64("user_id"), F.lit(buckets)))
    rank = F.row_number().over(W.partitionBy("b").orderBy("user_id")) - 1
    return users.select("user_id", (rank * buckets + F.col("b")).cast("long").alias("uid"))


def vertical_supports(index: Postings, query: Sequence[str], eligible: DataFrame, sets: DataFrame, sigma: int = 1) -> DataFrame:
    """(set_key, support, eligible_cover) by unions and intersections of user bitmaps; sets below sigma are left out early.

    A bitmap of a bucket is absent where it is empty, so intersections also ask for as many
    bitmaps as they have members.
    """
    from .supports import set_key

    lists = index.of(query)
    numbers = numbered_users(lists)
    ids = lists.join(numbers, "user_id").select("place_id", "kw", F.bitmap_bucket_number("uid").alias("bucket"), F.bitmap_bit_position("uid").alias("bit"))
    maps = ids.groupBy("place_id", "kw", "bucket").agg(F.bitmap_construct_agg("bit").alias("users"))
    able = eligible.join(numbers, "user_id").groupBy(F.bitmap_bucket_number("uid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("uid")).alias("users"))
    named = sets.select(F.array_sort("place_set").alias("place_set")).distinct().withColumn("set_key", set_key(F.col("place_set")))
    of_set = named.select("set_key", F.size("place_set").alias("size"), F.explode("place_set").alias("place_id"))
    # Cover: any keyword at each place, at all places; then the eligible ones.
    any_kw = maps.groupBy("place_id", "bucket").agg(F.bitmap_or_agg("users").alias("users"))
    cover = of_set.join(any_kw, "place_id").groupBy("set_key", "size", "bucket").agg(F.bitmap_and_agg("users").alias("users"), F.count("*").alias("n")).where("n = size")
    both = cover.select("set_key", "bucket", "users").unionByName(cover.select("set_key", "bucket").join(able, "bucket").select("set_key", "bucket", "users"))
    good = both.groupBy("set_key", "bucket").agg(F.bitmap_and_agg("users").alias("users"), F.count("*").alias("n")).where("n = 2").drop("n")
    enough = good.groupBy("set_key").agg(F.sum(F.bitmap_count("users")).alias("eligible_cover")).where(F.col("eligible_cover") >= sigma)
    # Theme cover: each keyword at any place, all keywords; only for what is left.
    alive = of_set.join(enough.select("set_key"), "set_key", "left_semi")
    per_kw = alive.join(maps, "place_id").groupBy("set_key", "kw", "bucket").agg(F.bitmap_or_agg("users").alias("users"))
    theme = per_kw.groupBy("set_key", "bucket").agg(F.bitmap_and_agg("users").alias("users"), F.count("*").alias("n")).where(F.col("n") == len(query)).drop("n")
    meet = theme.unionByName(good.join(enough.select("set_key"), "set_key", "left_semi")).groupBy("set_key", "bucket").agg(F.bitmap_and_agg("users").alias("users"), F.count("*").alias("n")).where("n = 2")
    support = meet.groupBy("set_key").agg(F.sum(F.bitmap_count("users")).alias("support"))
    return enough.join(support, "set_key", "left").select("set_key", F.coalesce("support", F.lit(0)).cast("long").alias("support"), F.col("eligible_cover").cast("long").alias("eligible_cover"))
