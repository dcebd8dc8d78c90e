"""Keyword masks and keyword popularity."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def mask(kws: Column, query: Sequence[str]) -> Column:
    """Bit i is one if the keywords hold query[i]."""
    bits = [F.when(F.array_contains(kws, q), F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, q in enumerate(query)]
    return reduce(lambda a, b: a.bitwiseOR(b), bits)


def any_of(kws: Column, query: Sequence[str]) -> Column:
    return F.arrays_overlap(kws, F.array(*[F.lit(q) for q in query]))


def only(kws: Column, query: Sequence[str]) -> Column:
    """The keywords that are in the query, each once; none for null."""
    return F.coalesce(F.array_intersect(kws, F.array(*[F.lit(q) for q in query])), F.array().cast("array<string>"))


def by_users(posts: DataFrame) -> DataFrame:
    """(kw, users): how many users have each keyword."""
    return posts.where("user_id is not null").select("user_id", F.explode("kws").alias("kw")).distinct().groupBy("kw").agg(F.count("*").alias("users"))


def pool(posts: DataFrame, top: int = 100, keep: int = 30, max_user_share: float = 1.0) -> DataFrame:
    """The most frequent keywords by users, without those that more than a share of all users have: (kw, users)."""
    total = posts.agg(F.count_distinct("user_id").alias("n")).first()["n"]
    best = by_users(posts).orderBy(F.desc("users"), "kw").limit(top)
    return best.where(F.col("users") <= max_user_share * total).orderBy(F.desc("users"), "kw").limit(keep)


def sets_by_users(posts: DataFrame, keywords: Sequence[str], size: int, top: int = 20) -> DataFrame:
    """(kw_set, users) of the keyword sets of a size that most users have: all of the keywords, in any posts.

    A user is a mask over the pool (at most 62 keywords), so the users are counted by mask, and the
    sets, whose number depends on the pool alone, are counted against the masks.
    """
    words = sorted(dict.fromkeys(keywords))
    users = posts.where(any_of(F.col("kws"), words)).groupBy("user_id").agg(F.bit_or(mask(F.col("kws"), words)).alias("mask"))
    counts = users.where("user_id is not null").groupBy("mask").agg(F.count("*").alias("n"))
    spark = posts.sparkSession
    sets = spark.createDataFrame([(sum(1 << i for i in c), "|".join(words[i] for i in c)) for c in combinations(range(len(words)), size)], "bits long, kw_set string")
    hit = counts.join(F.broadcast(sets), F.col("mask").bitwiseAND(F.col("bits")) == F.col("bits"))
    return hit.groupBy("kw_set").agg(F.sum("n").alias("users")).orderBy(F.desc("users"), "kw_set").limit(top)
