"""The association graph of keywords and places, whose edges are labelled with users."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def edges(local: DataFrame) -> DataFrame:
    """(kw, place_id, user_id), each once."""
    return local.select(F.explode("kws").alias("kw"), "place_id", "user_id").distinct()


def edge_strength(edges_: DataFrame) -> DataFrame:
    """(kw, place_id, users)."""
    return edges_.groupBy("kw", "place_id").agg(F.count("*").alias("users"))


def subgraph(edges_: DataFrame, places: Sequence, keywords: Sequence[str]) -> DataFrame:
    return edges_.where(F.col("place_id").isin(list(places)) & F.col("kw").isin(list(keywords)))


def edge_pivot(edges_: DataFrame, keywords: Sequence[str]) -> DataFrame:
    """place_id and a column of users for each keyword."""
    return edges_.groupBy("place_id").pivot("kw", list(keywords)).agg(F.count(F.lit(1))).na.fill(0)
