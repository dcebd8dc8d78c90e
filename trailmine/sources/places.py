"""Place tables: the posts' own geotags, points of interest, or centres of clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def from_table(df: DataFrame, place_id: str, x: str, y: str, name: str | None = None) -> DataFrame:
    return df.select(F.col(place_id).alias("place_id"), F.col(x).alias("x"), F.col(y).alias("y"), (F.col(name) if name else F.lit(None).cast("string")).alias("name"))


def from_geotags(posts: DataFrame) -> DataFrame:
    """Distinct geotags; the id follows from the point (for coordinates below 2**31 in size)."""
    d = posts.where("gx is not null and gy is not null").select(F.col("gx").alias("x"), F.col("gy").alias("y")).distinct()
    return d.select((F.shiftleft(F.col("x").cast("long"), 32) + F.col("y").cast("long").bitwiseAND(F.lit((1 << 32) - 1))).alias("place_id"), "x", "y")


def from_grid_clusters(posts: DataFrame, side: int = 100) -> DataFrame:
    """Centres of the cells that hold posts."""
    d = posts.where("gx is not null and gy is not null").select(F.floor(F.col("gx") / side).cast("long").alias("cx"), F.floor(F.col("gy") / side).cast("long").alias("cy")).distinct()
    return d.select(((F.col("cx") + 100) * 1000 + F.col("cy") + 100).alias("place_id"), (F.col("cx") * side + side // 2).alias("x"), (F.col("cy") * side + side // 2).alias("y"))


def from_labels(posts: DataFrame, label: str = "label") -> DataFrame:
    """Centres of given groups, in whole numbers."""
    g = posts.where(F.col(label).isNotNull()).groupBy(F.col(label).alias("place_id")).agg(F.sum("gx").alias("sx"), F.sum("gy").alias("sy"), F.count("*").alias("n"))
    return g.select(F.col("place_id").cast("long").alias("place_id"), F.floor(F.col("sx") / F.col("n")).cast("long").alias("x"), F.floor(F.col("sy") / F.col("n")).cast("long").alias("y"))


def from_kmeans(posts: DataFrame, k: int = 10, seed: int = 7) -> DataFrame:
    """Centres that k-means finds."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    points = VectorAssembler(inputCols=["gx", "gy"], outputCol="features").transform(posts.where("gx is not null and gy is not null").select("gx", "gy"))
    model = KMeans(k=k, seed=seed).fit(points)
    rows = [(i, int(round(c[0])), int(round(c[1]))) for i, c in enumerate(model.clusterCenters())]  # k rows
    return posts.sparkSession.createDataFrame(rows, "place_id long, x long, y long")
