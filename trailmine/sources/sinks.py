"""Writers: bucketed tables, indexes, ORC."""

from __future__ import annotations

from pyspark.sql import DataFrame


def save_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int = 16, mode: str = "errorifexists") -> None:
    """A catalog table bucketed and sorted by keys, so that joins on them need no exchange."""
    df.repartition(buckets, *keys).write.bucketBy(buckets, *keys).sortBy(*keys).mode(mode).saveAsTable(name)


def write_orc(df: DataFrame, path: str) -> None:
    df.write.orc(path)


def write_partitioned(df: DataFrame, path: str, *keys: str) -> None:
    """Parquet in folders by keys, a file or a few for each."""
    df.repartition(*keys).write.partitionBy(*keys).parquet(path)
