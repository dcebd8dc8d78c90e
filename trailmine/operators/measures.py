"""Measures of results and of data."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def profile(posts: DataFrame, places: DataFrame) -> DataFrame:
    """One row: posts, users, keywords, keyword occurrences, distinct keywords of users, places; means are their ratios."""
    p = posts.where("user_id is not null")
    base = p.agg(F.count("*").alias("posts"), F.count_distinct("user_id").alias("users"), F.coalesce(F.sum(F.size(F.array_distinct("kws"))), F.lit(0)).cast("long").alias("post_keywords"))
    words = p.select("user_id", F.explode("kws").alias("kw")).distinct()
    per = words.agg(F.count("*").alias("user_keywords"), F.count_distinct("kw").alias("keywords"))
    return base.join(per).join(places.agg(F.count_distinct("place_id").alias("places")))  # one row each


def jaccard(a: DataFrame, b: DataFrame) -> float:
    """Overlap of two small result collections; an element is a whole place set."""
    x, y = ({r["set_key"] for r in d.select("set_key").collect()} for d in (a, b))
    return len(x & y) / len(x | y) if x | y else 0.0


def mean_by_cardinality(values: list[tuple[int, float]]) -> dict[int, float]:
    """Mean over the queries with equally many keywords."""
    return {n: sum(v for k, v in values if k == n) / sum(k == n for k, _ in values) for n in sorted({k for k, _ in values})}


def survivor_ratio(survivors: DataFrame, sigma: int) -> DataFrame:
    """(size, frequent, survivors): sets whose support reaches sigma, of those whose cover does."""
    return survivors.groupBy("size").agg(F.count_if(F.col("support") >= sigma).alias("frequent"), F.count("*").alias("survivors"))


def result_count(found: DataFrame) -> DataFrame:
    return found.agg(F.count("*").alias("results"), F.coalesce(F.max("support"), F.lit(0)).alias("max_support"))


def recall(found: DataFrame, exact: DataFrame) -> float:
    """Share of the exact sets that were found."""
    n = exact.count()
    return exact.join(found.select("set_key"), "set_key", "left_semi").count() / n if n else 1.0
