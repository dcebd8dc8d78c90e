"""Schemas of posts, places and results, and the query object."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import types as T

POSTS = T.StructType([
    T.StructField("post_id", T.LongType()),
    T.StructField("user_id", T.LongType()),
    T.StructField("gx", T.LongType()),
    T.StructField("gy", T.LongType()),
    T.StructField("ts", T.TimestampType()),
    T.StructField("kws", T.ArrayType(T.StringType())),
])
PLACES = T.StructType([
    T.StructField("place_id", T.LongType()),
    T.StructField("x", T.LongType()),
    T.StructField("y", T.LongType()),
    T.StructField("name", T.StringType()),
    T.StructField("kws", T.ArrayType(T.StringType())),
])


def check_columns(df: DataFrame, *names: str) -> DataFrame:
    """df, or an error that names what is missing."""
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; there are {df.columns}")
    return df


def check_posts(df: DataFrame) -> DataFrame:
    return check_columns(df, "user_id", "gx", "gy", "kws")


def check_places(df: DataFrame) -> DataFrame:
    return check_columns(df, "place_id", "x", "y")


@dataclass(frozen=True)
class PlaceSetQuery:
    """Keywords, largest set, radius, and the threshold: sigma in users or in basis points of the users, or k.

    The same rule holds everywhere: a set qualifies at a support of sigma or more.
    """

    keywords: tuple[str, ...]
    m: int = 3
    eps: int = 100
    sigma: int | None = None
    sigma_bp: int | None = None
    k: int = 10
    eligibility: str = "anywhere"
    metric: str = "euclidean"

    def __post_init__(self):
        object.__setattr__(self, "keywords", tuple(dict.fromkeys(self.keywords)))
        if not 1 <= len(self.keywords) <= 62:
            raise ValueError("a query has 1 to 62 distinct keywords")
        if self.m < 1:
            raise ValueError("m must be 1 or more")
        if self.eps < 0:
            raise ValueError("eps must not be negative")
        if self.sigma is not None and self.sigma < 1 or self.sigma_bp is not None and self.sigma_bp < 1:
            raise ValueError("sigma must be 1 or more: at 0 every set would qualify")
        if self.k < 1:
            raise ValueError("k must be 1 or more")
        if self.eligibility not in ("anywhere", "near_place"):
            raise ValueError(f"unknown eligibility {self.eligibility!r}")

    @property
    def full(self) -> int:
        """The mask of all keywords."""
        return (1 << len(self.keywords)) - 1

    def threshold(self, users: int) -> int:
        """Sigma in users; a share of them is rounded up, in whole numbers only."""
        if self.sigma is not None:
            return self.sigma
        if self.sigma_bp is None:
            raise ValueError("the query has no sigma")
        return max(1, (self.sigma_bp * users + 9999) // 10000)


@dataclass
class MiningStats:
    """Work counters of a run, level by level."""

    method: str = ""
    places_evaluated: int = 0
    nodes_opened: int = 0
    nodes_pruned: int = 0
    sets_counted: list[int] = field(default_factory=list)
    survivors: list[int] = field(default_factory=list)
    rows_grown: list[int] = field(default_factory=list)


@dataclass
class MiningResult:
    """Qualifying sets (set_key, size, support, cover, eligible_cover, place_set), the survivors of the filter, and counters.

    Where places share spots: the survivors as sets of spots, which the counters count, and the spots.
    """

    df: DataFrame
    survivors: DataFrame
    stats: MiningStats
    spots: DataFrame | None = None
    at: object | None = None
