"""Lineage cuts, checked broadcasts, and checks of physical plans."""

from __future__ import annotations

import atexit
import contextlib
import io
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a few numbers that a broadcast may hold; larger sides are shuffled.
BROADCAST_ROWS = 200_000


def _folder(spark: SparkSession) -> str:
    """The folder that the cluster names; a temporary one only where none is set and Spark runs in one process."""
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="trailmine-lineage-")
        atexit.register(shutil.rmtree, folder, ignore_errors=True)
        context.setCheckpointDir(f"file://{folder}")
        named = context.getCheckpointDir()
    return named.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """df with its lineage cut by a reliable checkpoint in the shared folder."""
    _folder(df.sparkSession)
    return df.checkpoint(eager=True)


def store(df: DataFrame) -> DataFrame:
    """df as a table in the shared folder: for many rows, as checkpoints are not packed. The shuffles that made it go."""
    spark, key = df.sparkSession, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"  # without "classic" it only counts for Spark Connect
    path, before = f"{_folder(spark)}/trail-table-{uuid.uuid4().hex}", spark.conf.get(key, "false")
    spark.conf.set(key, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(key, before)
    return spark.read.schema(df.schema).parquet(path)


def small(df: DataFrame, rows: int, limit: int = BROADCAST_ROWS) -> DataFrame:
    """df with a broadcast hint if its known number of rows allows it; else as it is, to be shuffled."""
    return F.broadcast(df) if rows <= limit else df


def explained(df: DataFrame) -> str:
    """The formatted physical plan."""
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def nodes(df: DataFrame) -> list[str]:
    """The physical plan's node names, top first."""
    tree = explained(df).split("\n\n")[0]
    return re.findall(r"(?:^|[+\-:* ])([A-Z][A-Za-z]+)(?= |\()", tree.split("== Physical Plan ==")[-1])


def has_node(df: DataFrame, *names: str) -> bool:
    found = set(nodes(df))
    return any(n in found for n in names)


def pushed_filters(df: DataFrame) -> str:
    """What the scans push down, and the columns that they read."""
    return "\n".join(x.strip() for x in explained(df).splitlines() if "PushedFilters" in x or "ReadSchema" in x or "PartitionFilters" in x)
