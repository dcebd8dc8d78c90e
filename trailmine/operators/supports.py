"""User sets of a place set and keywords, and their sizes."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans import small


def set_key(members: Column) -> Column:
    """A set's members in order as text."""
    return F.array_join(F.transform(F.array_sort(members), lambda x: x.cast("string")), "|")


def _by_user(evidence: DataFrame, places: Sequence) -> DataFrame:
    chosen = evidence.where(F.col("place_id").isin(list(dict.fromkeys(places))))
    return chosen.groupBy("user_id").agg(F.count("*").alias("hits"), F.bit_or("mask").alias("mask"))


def cover_users(evidence: DataFrame, places: Sequence) -> DataFrame:
    """Users with evidence at every place of the set."""
    return _by_user(evidence, places).where(F.col("hits") == len(set(places))).select("user_id")


def theme_cover_users(evidence: DataFrame, places: Sequence, full: int) -> DataFrame:
    """Users whose evidence at the places holds every keyword."""
    return _by_user(evidence, places).where(F.col("mask") == full).select("user_id")


def supporting_users(evidence: DataFrame, places: Sequence, full: int) -> DataFrame:
    """Users who do both."""
    return _by_user(evidence, places).where((F.col("hits") == len(set(places))) & (F.col("mask") == full)).select("user_id")


def present_users(local: DataFrame, places: Sequence) -> DataFrame:
    """Users with any post near every place, whatever its keywords."""
    near = local.where(F.col("place_id").isin(list(places))).select("user_id", "place_id").distinct()
    return near.groupBy("user_id").agg(F.count("*").alias("n")).where(F.col("n") == len(set(places))).select("user_id")


def support(evidence: DataFrame, places: Sequence, full: int) -> int:
    return supporting_users(evidence, places, full).count()


def cover_support(evidence: DataFrame, places: Sequence) -> int:
    return cover_users(evidence, places).count()


def eligible_cover_support(evidence: DataFrame, eligible: DataFrame, places: Sequence) -> int:
    return cover_users(evidence, places).join(eligible, "user_id", "left_semi").count()


def check_identity(evidence: DataFrame, places: Sequence, full: int) -> DataFrame:
    """Supporting users as the intersection of cover and theme cover."""
    return cover_users(evidence, places).intersect(theme_cover_users(evidence, places, full))


def measure_sets(evidence: DataFrame, eligible: DataFrame, sets: DataFrame, full: int) -> DataFrame:
    """(set_key, size, support, cover, eligible_cover, theme_cover, place_set) of many sets in one pass.

    sets has place_set, arrays of distinct places. Every set gets its row, also with zeros.
    """
    named = sets.select(F.array_sort("place_set").alias("place_set")).distinct().withColumn("set_key", set_key(F.col("place_set")))
    members = named.select("set_key", F.size("place_set").alias("size"), F.explode("place_set").alias("place_id"))
    hits = members.join(evidence, "place_id").groupBy("set_key", "size", "user_id").agg(F.count("*").alias("hits"), F.bit_or("mask").alias("mask"))
    hits = hits.join(eligible.withColumn("ok", F.lit(True)), "user_id", "left")
    here, whole = F.col("hits") == F.col("size"), F.col("mask") == full
    counts = hits.groupBy("set_key").agg(F.count_if(here & whole).alias("support"), F.count_if(here).alias("cover"), F.count_if(here & F.col("ok")).alias("eligible_cover"), F.count_if(whole).alias("theme_cover"))
    zero = {c: F.coalesce(c, F.lit(0)) for c in ("support", "cover", "eligible_cover", "theme_cover")}
    return named.join(counts, "set_key", "left").select("set_key", F.size("place_set").alias("size"), *[v.alias(k) for k, v in zero.items()], "place_set")


def from_posts(posts: DataFrame, places: DataFrame, eligible: DataFrame, sets: DataFrame, query: Sequence[str], eps: float, metric: str = "euclidean") -> DataFrame:
    """measure_sets with locality derived anew from the posts, for the places of these sets only."""
    from .evidence import build

    needed = sets.select(F.explode("place_set").alias("place_id")).distinct()
    few = places.join(needed, "place_id", "left_semi")
    return measure_sets(build(posts, few, query, eps, metric), eligible, sets, (1 << len(query)) - 1)


def venn(evidence: DataFrame, eligible: DataFrame, places: Sequence, full: int) -> DataFrame:
    """(in_cover, in_theme, is_eligible, users): sizes of the regions of the user-set relations."""
    flags = [(cover_users(evidence, places), "in_cover"), (theme_cover_users(evidence, places, full), "in_theme"), (eligible, "is_eligible")]
    df = None
    for users, name in flags:
        users = users.select("user_id", F.lit(True).alias(name))
        df = users if df is None else df.join(users, "user_id", "full_outer")
    names = [n for _, n in flags]
    return df.na.fill(False, names).groupBy(*names).agg(F.count("*").alias("users"))


def with_eligibility(evidence: DataFrame, eligible: DataFrame, rows: int | None = None) -> DataFrame:
    """evidence with elig: whether the user is eligible."""
    users = eligible.select("user_id", F.lit(True).alias("elig"))
    joined = evidence.join(small(users, rows) if rows is not None else users, "user_id", "left")
    return joined.withColumn("elig", F.coalesce("elig", F.lit(False)))
