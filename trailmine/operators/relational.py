"""Relational operators around the methods: joins in time, groupings, windows, sampling, estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def in_box(posts: DataFrame, x1: int, y1: int, x2: int, y2: int) -> DataFrame:
    return posts.where(F.col("gx").between(x1, x2) & F.col("gy").between(y1, y2))


def in_time(posts: DataFrame, start: str, stop: str) -> DataFrame:
    """Posts from start on and before stop."""
    return posts.where((F.col("ts") >= F.lit(start).cast("timestamp")) & (F.col("ts") < F.lit(stop).cast("timestamp")))


def of_segment(posts: DataFrame, customers: DataFrame, segment: str) -> DataFrame:
    """Posts of customers of a market segment."""
    some = customers.where(F.col("c_mktsegment") == segment).select(F.col("c_custkey").alias("user_id"))
    return posts.join(some, "user_id", "left_semi")


def asof_previous(posts: DataFrame) -> DataFrame:
    """Each post with the one before it in the user's trail (previous_post), by time and id: an as-of join to itself."""
    before = F.last("post_id", ignorenulls=True).over(W.partitionBy("user_id").orderBy("ts", "post_id").rowsBetween(W.unboundedPreceding, -1))
    return posts.withColumn("previous_post", before)


def asof_join(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """left with the last value of right at or before each row's time, per key: one sort, no range join."""
    a = left.withColumns({"_side": F.lit(1), "_v": F.lit(None).cast(right.schema[value].dataType)})
    b = right.select(by, ts, F.col(value).alias("_v"), F.lit(0).alias("_side"))
    last = F.last("_v", ignorenulls=True).over(W.partitionBy(by).orderBy(ts, "_side").rowsBetween(W.unboundedPreceding, 0))
    both = a.unionByName(b, allowMissingColumns=True).withColumn(f"asof_{value}", last)
    return both.where("_side = 1").drop("_side", "_v")


def within_seconds(posts: DataFrame, seconds: int) -> DataFrame:
    """(user_id, a, b): pairs of a user's posts at most so many seconds apart, the earlier first.

    An interval join by time buckets: each post meets its own bucket and the next one.
    """
    p = posts.where("ts is not null").select("user_id", "post_id", F.unix_micros("ts").alias("t"))
    wide = seconds * 1_000_000
    a = p.select("user_id", F.col("post_id").alias("a"), F.col("t").alias("ta"), F.expr(f"t div {wide}").alias("bucket"))
    a = a.withColumn("bucket", F.explode(F.array("bucket", F.col("bucket") + 1)))
    b = p.select("user_id", F.col("post_id").alias("b"), F.col("t").alias("tb"), F.expr(f"t div {wide}").alias("bucket"))
    near = (F.col("tb") - F.col("ta")).between(0, wide) & ((F.col("ta") < F.col("tb")) | (F.col("a") < F.col("b")))
    return a.join(b, ["user_id", "bucket"]).where(near).select("user_id", "a", "b")


def users_grouped(local: DataFrame, region_of: DataFrame, how: str) -> DataFrame:
    """Distinct users by region, nation and keyword under cube, rollup or grouping sets; missing keys read (all)."""
    df = local.select("user_id", "place_id", F.explode("kws").alias("kw")).join(region_of, "place_id").select("user_id", "region", "nation", "kw").distinct()
    keys = ["region", "nation", "kw"]
    if how == "cube":
        g = df.cube(*keys)
    elif how == "rollup":
        g = df.rollup(*keys)
    elif how == "sets":
        g = df.groupingSets([[F.col("region"), F.col("kw")], [F.col("nation")]], *[F.col(k) for k in keys])
    else:
        raise ValueError(f"unknown grouping {how!r}")
    return g.agg(F.count_distinct("user_id").alias("users")).select(*[F.coalesce(k, F.lit("(all)")).alias(k) for k in keys], "users")


def place_rank(edge_strength: DataFrame, top: int = 3) -> DataFrame:
    """The places of most users per keyword, with rank, dense rank and quartile."""
    w = W.partitionBy("kw").orderBy(F.desc("users"), "place_id")
    same = W.partitionBy("kw").orderBy(F.desc("users"))
    ranked = edge_strength.withColumns({"pos": F.row_number().over(w), "rnk": F.rank().over(same), "dense": F.dense_rank().over(same), "quartile": F.ntile(4).over(w)})
    return ranked.where(F.col("pos") <= top)


def trail_steps(posts: DataFrame) -> DataFrame:
    """(user_id, post_id, prev_post, next_post, seen): trail order with a running count."""
    w = W.partitionBy("user_id").orderBy("ts", "post_id")
    return posts.where("ts is not null").select("user_id", "post_id", F.lag("post_id").over(w).alias("prev_post"), F.lead("post_id").over(w).alias("next_post"), F.count("*").over(w.rowsBetween(W.unboundedPreceding, 0)).alias("seen"))


def users_in_days(posts: DataFrame, days: int = 7) -> DataFrame:
    """(day, posts, posts_7d): posts of each day and of the days up to it, by a range frame."""
    daily = posts.where("ts is not null").groupBy(F.to_date("ts").alias("day")).agg(F.count("*").alias("posts"))
    w = W.orderBy(F.unix_date("day")).rangeBetween(-(days - 1), 0)  # one row a day
    return daily.withColumn("posts_7d", F.sum("posts").over(w))


def sample_users(posts: DataFrame, share_of_64: int) -> DataFrame:
    """Whole trails of a share of the users, by a hash: the same ones at every run."""
    return posts.where(F.pmod(F.xxhash64("user_id"), F.lit(64)) < share_of_64)


def approximate_users(posts: DataFrame) -> DataFrame:
    """(kw, users): estimates for reports; never used to prune, as an estimate is no bound."""
    return posts.select("user_id", F.explode("kws").alias("kw")).groupBy("kw").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


def trail_length_percentiles(posts: DataFrame) -> DataFrame:
    n = posts.where("user_id is not null").groupBy("user_id").agg(F.count("*").alias("n"))
    return n.agg(F.percentile_approx("n", F.array(F.lit(0.5), F.lit(0.9)), F.lit(10_000)).alias("p"))


def place_masks(evidence: DataFrame) -> DataFrame:
    """(user_id, masks): each user's evidence as a map of place to mask; as wide as a trail."""
    return evidence.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("place_id", "mask")))).alias("masks"))
