"""Entry points for users and the SQL surface."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.udf import PlaceSubsets
from .operators import evidence as ev
from .operators import locality, miners, postings, pyramid, topk
from .schema import MiningResult, PlaceSetQuery


def mine_frequent(posts: DataFrame, places: DataFrame, query: PlaceSetQuery, method: str = "postings", **options) -> MiningResult:
    """Place sets whose support reaches sigma."""
    return miners.mine(posts, places, query, method, **options)


def mine_topk(posts: DataFrame, places: DataFrame, query: PlaceSetQuery, method: str = "postings", **options) -> DataFrame:
    """The k strongest place sets."""
    return topk.mine(posts, places, query, method, **options)[0].df


def register(spark: SparkSession, posts: DataFrame, places: DataFrame, query: PlaceSetQuery) -> None:
    """Views posts, places, evidence, postings, pyramid, eligible and place_sets, and the function place_subsets."""
    posts.createOrReplaceTempView("posts")
    places.createOrReplaceTempView("places")
    ev.build(posts, places, query.keywords, query.eps, query.metric).createOrReplaceTempView("evidence")
    ev.eligible_users(posts, query.keywords).createOrReplaceTempView("eligible")
    index = postings.build(posts, places, query.eps, query.metric)
    index.lists.createOrReplaceTempView("postings")
    pyramid.build(posts, places).counts.createOrReplaceTempView("pyramid")
    locality.local_pairs(posts, places, query.eps, query.metric).createOrReplaceTempView("local")
    if query.sigma is not None or query.sigma_bp is not None:
        mine_frequent(posts, places, query).df.select("set_key", "size", "support", "eligible_cover").createOrReplaceTempView("place_sets")
    spark.udtf.register("place_subsets", PlaceSubsets)


def place_sets_for(spark: SparkSession, keywords: str, m: int, sigma: int, eps: int = 100) -> DataFrame:
    """Mine the registered views for comma-separated keywords, up to m places, at sigma users."""
    q = PlaceSetQuery(tuple(w.strip() for w in keywords.split(",")), m=m, eps=eps, sigma=sigma)
    found = mine_frequent(spark.table("posts"), spark.table("places"), q).df
    return found.select("set_key", "size", "support", "eligible_cover").orderBy(F.desc("support"), "size", "set_key")
