"""Which posts are local to which places: the distance join."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geo
from ..plans import BROADCAST_ROWS, small
from ..schema import check_places, check_posts

STRATEGIES = ("grid", "broadcast", "nested", "symbolic")
_M_PER_DEGREE = 111_194.9


def local_pairs(posts: DataFrame, places: DataFrame, eps: float, metric: str = "euclidean", strategy: str = "grid") -> DataFrame:
    """Each post with each place within eps of it (inclusive): the posts' columns and place_id.

    grid joins on cells of side eps: each place is sent to the nine cells around it, each post stays
    in its own, and the exact test follows. broadcast is the same join with the places' cells
    broadcast, if their number allows. nested tests all pairs, for reference on small inputs.
    symbolic joins posts to the place that they name in the column ``at``.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"unknown strategy {strategy!r}; there are {STRATEGIES}")
    if strategy == "symbolic":
        return posts.where("user_id is not null").withColumnRenamed("at", "place_id").where("place_id is not null")
    check_posts(posts)
    p = check_places(places).select("place_id", F.col("x").alias("_x"), F.col("y").alias("_y")).where("place_id is not null and _x is not null and _y is not null")
    u = posts.where("user_id is not null and gx is not null and gy is not null")
    exact = geo.within(metric, F.col("gx"), F.col("gy"), F.col("_x"), F.col("_y"), eps)
    if strategy == "nested":
        return u.crossJoin(p).where(exact).drop("_x", "_y")
    p, u = (_degree_cells if metric == "haversine" else _cells)(p, u, eps)
    if strategy == "broadcast":
        p = small(p, p.limit(BROADCAST_ROWS + 1).count())
    return u.join(p, ["_cx", "_cy"]).where(exact).drop("_x", "_y", "_cx", "_cy")


def _around(c):
    return F.explode(F.array(*[c + F.lit(d).cast("long") for d in (-1, 0, 1)]))


def _cells(p: DataFrame, u: DataFrame, eps: float) -> tuple[DataFrame, DataFrame]:
    side = max(float(eps), 1.0)
    p = p.withColumn("_cx", _around(geo.cell(F.col("_x"), side))).withColumn("_cy", _around(geo.cell(F.col("_y"), side)))
    return p, u.withColumn("_cx", geo.cell(F.col("gx"), side)).withColumn("_cy", geo.cell(F.col("gy"), side))


def _degree_cells(p: DataFrame, u: DataFrame, eps: float) -> tuple[DataFrame, DataFrame]:
    """Rows of latitude of the height of eps; a row's cells are as wide as eps is at the row's far edge."""
    height = max(float(eps), 1.0) / _M_PER_DEGREE * 1.0001

    def column(lon, row):
        edge = F.least(F.lit(89.0), (F.greatest(F.abs(row), F.abs(row + 1)) + 1) * height)
        return F.floor(lon / (F.lit(height) / F.cos(F.radians(edge)))).cast("long")

    # Points near the date line also count one turn further on.
    p = p.withColumn("_lon", F.explode(F.array(F.col("_x").cast("double"), F.col("_x") - 360.0, F.col("_x") + 360.0))).where("abs(_lon) <= 185")
    p = p.withColumn("_cy", _around(geo.cell(F.col("_y"), height)))
    p = p.withColumn("_cx", _around(column(F.col("_lon"), F.col("_cy")))).drop("_lon")
    u = u.withColumn("_cy", geo.cell(F.col("gy"), height))
    return p, u.withColumn("_cx", column(F.col("gx"), F.col("_cy")))


def places_without_posts(posts: DataFrame, places: DataFrame, eps: float) -> DataFrame:
    """Places that no post is local to."""
    return places.join(local_pairs(posts, places, eps).select("place_id").distinct(), "place_id", "left_anti")
