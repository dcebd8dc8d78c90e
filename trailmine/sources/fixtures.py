"""Small worked inputs for tests and demonstrations; places lie so far apart that each post is local to one."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..schema import POSTS

FAR = 10_000


def build(spark: SparkSession, trails: dict[int, list[tuple[int, tuple[str, ...]]]]) -> tuple[DataFrame, DataFrame]:
    """(posts, places) from user -> [(place, keywords)]."""
    ids = sorted({p for t in trails.values() for p, _ in t})
    posts = [(None, u, p * FAR, 0, None, list(k)) for u, t in trails.items() for p, k in t]
    return spark.createDataFrame(posts, POSTS), spark.createDataFrame([(p, p * FAR, 0, f"p{p}") for p in ids], "place_id long, x long, y long, name string")


def running_example(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """Five users, three places, the keywords a and b."""
    return build(spark, {
        1: [(1, ("a",)), (2, ("a", "b")), (3, ("a",))],
        2: [(1, ("a",)), (2, ("a",))],
        3: [(1, ("b",)), (2, ("a",)), (3, ("a",))],
        4: [(2, ("b",)), (3, ("a",))],
        5: [(1, ("a", "b"))],
    })


def growth_witness(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """Two users whose support grows when the fourth place is added."""
    return build(spark, {1: [(i + 1, (k,)) for i, k in enumerate("abcc")], 2: [(i + 1, (k,)) for i, k in enumerate("aabc")]})
