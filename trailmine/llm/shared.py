"""Helpers of the operators: scratch tables in the shared folder, connected components, links of equal keys."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a batch that goes to a Python worker.
BATCH_ROWS = 1000


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names in spark.checkpoint.dir; a temporary one where it is unset and Spark runs in one process, as in tests."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    own = spark.sparkContext.getCheckpointDir()
    if own:
        return own.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    folder = tempfile.mkdtemp(prefix="trailmine-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(f"file://{folder}")
    return f"file://{folder}"


@contextlib.contextmanager
def while_writing(spark: SparkSession) -> Iterator[None]:
    """Settings for the writing of a table, and as they were afterwards.

    Once the table is there, nothing reads the shuffles that made it, so their files go. Batches of few
    rows keep whole texts small in the memory of Python workers.
    """
    wanted = {"spark.sql.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.execution.arrow.maxRecordsPerBatch": str(BATCH_ROWS)}
    before = {k: spark.conf.get(k) for k in wanted}
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


class Scratch:
    """Tables written to the shared folder: they cut lineage, and any executor can read them after a loss.

    ``keep`` writes a DataFrame and reads it back; ``drop`` removes a table that no later step reads.
    The tables of the last step stay, as the returned DataFrame still reads them.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
        self.paths: dict[str, str] = {}

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """df, written once and read back; a table of the same name is replaced only after that."""
        path = f"{self.root}/{name}-{uuid.uuid4().hex[:8]}"
        with while_writing(self.spark):
            df.write.parquet(path)
        old = self.paths.get(name)
        self.paths[name] = path
        if old:
            remove_table(self.spark, old)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        """Remove tables that nothing will read again."""
        for name in names:
            if name in self.paths:
                remove_table(self.spark, self.paths.pop(name))


def _folder(spark: SparkSession, path: str):
    """A path of any of Hadoop's file systems, and its file system."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p, p.getFileSystem(spark._jsc.hadoopConfiguration())


def remove_table(spark: SparkSession, path: str) -> None:
    """Delete a table or folder, if there is one."""
    p, fs = _folder(spark, path)
    fs.delete(p, True)


def names_in(spark: SparkSession, path: str) -> list[str]:
    """Names of a folder's tables that were written to their end; none where there is no such folder."""
    p, fs = _folder(spark, path)
    found = [x.getPath() for x in fs.listStatus(p)] if fs.exists(p) else []
    done = [x for x in found if fs.exists(_folder(spark, f"{x.toString()}/_SUCCESS")[0])]
    return [x.getName() for x in done]


def components(scratch: Scratch, edges: DataFrame, src: str, dst: str) -> DataFrame:
    """Connected components of undirected edges: (node, root), root the smallest node of its component.

    Alternates large-star and small-star rounds, each a distributed aggregate and join, until the
    edges stay as they are; every round is written out. No adjacency list or component is gathered
    in a task or on the driver, and only a count and a checksum per round come back to it.
    """
    e = edges.select(F.greatest(src, dst).alias("u"), F.least(src, dst).alias("v")).where(F.col("u") != F.col("v")).distinct()
    e = scratch.keep(e, "edges")
    before = None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("x")).select("x.u", "x.v").where("u != v").distinct()
        e = scratch.keep(small, "edges")
        now = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == before:
            return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = now


def text_or_empty(col: Column) -> Column:
    """A null text counts as empty."""
    return F.coalesce(col.cast("string"), F.lit(""))


def by_key(df: DataFrame, *keys: str) -> DataFrame:
    """Rows of a key side by side in one partition, in the order of the key."""
    return df.repartition(*keys).sortWithinPartitions(*keys)


def whole_groups(batches: Iterator[pd.DataFrame], key: str) -> Iterator[pd.DataFrame]:
    """Batches of a partition sorted by key, cut anew so that no group straddles two of them."""
    held: list[pd.DataFrame] = []
    for b in batches:
        if not len(b):
            continue
        k = b[key].to_numpy()
        if held and held[-1][key].iat[-1] != k[0]:
            yield pd.concat(held, ignore_index=True) if len(held) > 1 else held[0]
            held = []
        cut = int(np.flatnonzero(k != k[-1])[-1]) + 1 if (k != k[-1]).any() else 0
        if cut:
            yield pd.concat([*held, b.iloc[:cut]], ignore_index=True)
            held = []
        held.append(b.iloc[cut:])
    if held:
        yield pd.concat(held, ignore_index=True)


def group_bounds(key: np.ndarray) -> np.ndarray:
    """First position of each run of equal keys, and the length at the end."""
    return np.concatenate(([0], np.flatnonzero(key[1:] != key[:-1]) + 1, [len(key)])) if len(key) else np.array([0])
