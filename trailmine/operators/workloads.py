"""The experiments, re-expressed on the given tables."""

from __future__ import annotations

import time
from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import keywords as kw
from ..plans import cut
from ..schema import PlaceSetQuery
from . import baselines, batch, grid, locality, miners, postings, pyramid, topk
from . import evidence as ev


def indicative_points(posts: DataFrame, places: DataFrame, q: PlaceSetQuery) -> DataFrame:
    """Local posts with a query keyword of the users who have all keywords: what a map would show."""
    own = posts.where(kw.any_of(F.col("kws"), q.keywords)).join(ev.eligible_users(posts, q.keywords), "user_id", "left_semi")
    return locality.local_pairs(own, places, q.eps, q.metric).select("user_id", "place_id", "gx", "gy")


def overlap(posts: DataFrame, places: DataFrame, pool: Sequence[str], per_size: int = 20, k: int = 10, m: int = 2, eps: int = 100, corpus_name: str = "") -> DataFrame:
    """(corpus, keywords, queries, vs_popularity, vs_proximity): mean Jaccard of the top k over the most used keyword sets, by number of keywords."""
    posts = miners.slim(posts, PlaceSetQuery(tuple(pool)))
    sets = batch.keyword_sets(posts, pool, per_size=per_size)
    local = cut(baselines.counted(posts, places, pool, eps))
    ours = cut(batch.top_k(batch.mine(posts, places, sets, m, 1, eps, top=k), k))
    pop = batch.overlap(ours, batch.popularity(local, sets, k), sets).withColumnRenamed("jaccard", "vs_popularity")
    prox = batch.overlap(ours, batch.proximity(local, places, sets, k), sets).select("keywords", F.col("jaccard").alias("vs_proximity"))
    return pop.join(prox, "keywords").select(F.lit(corpus_name).alias("corpus"), "keywords", "queries", "vs_popularity", "vs_proximity")


def side_by_side(posts: DataFrame, places: DataFrame, q: PlaceSetQuery) -> DataFrame:
    """(approach, set_key): the best set of each approach."""
    posts = miners.slim(posts, q)
    local = cut(baselines.counted(posts, places, q.keywords, q.eps))
    tops = {"association": topk.mine(posts, places, q)[0].df, "popularity": baselines.popularity_topn(local, q, 1), "proximity": baselines.proximity_topn(local, places, q, 1)}
    df = None
    for name, top in tops.items():
        one = top.select(F.lit(name).alias("approach"), "set_key")
        df = one if df is None else df.unionByName(one)
    return df


def timed(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, sigmas: Iterable[int], methods: Iterable[str] = ("postings", "probe", "pyramid"), side: int = 100, levels: int = 7) -> list[dict]:
    """Seconds and counters of each method at each sigma, with indexes built beforehand."""
    posts = cut(posts)
    index = postings.build(posts, places, q.eps)
    built = {"postings": postings.Postings(cut(index.lists), index.eps, index.metric, index.users), "probe": (cells := grid.Grid(cut(grid.build(posts, side).rows), side)), "scan": None}
    tree = pyramid.build(posts, places, levels)
    built["pyramid"] = (pyramid.Pyramid(cut(tree.counts), cut(tree.places), tree.x0, tree.y0, tree.side, tree.levels), cells)
    out = []
    for sigma in sigmas:
        for method in methods:
            start = time.time()
            found = miners.mine(posts, places, q, method, index=built[method], sigma=sigma)
            n = found.df.count()
            out.append({"method": method, "sigma": sigma, "keywords": len(q.keywords), "seconds": round(time.time() - start, 2), "results": n, "places": found.stats.places_evaluated, "pruned": found.stats.nodes_pruned, "survivors": found.stats.survivors})
    return out


def timed_topk(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, ks: Iterable[int] = (5, 10, 20, 50), methods: Iterable[str] = ("postings", "pyramid")) -> list[dict]:
    """Seconds of each method for each k."""
    posts = cut(posts)
    out = []
    for k in ks:
        for method in methods:
            start = time.time()
            found, sigma = topk.mine(posts, places, PlaceSetQuery(q.keywords, m=q.m, eps=q.eps, k=k), method)
            n = found.df.count()
            out.append({"method": method, "k": k, "seconds": round(time.time() - start, 2), "results": n, "seed": sigma})
    return out


def ablate_pyramid(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, sigma: int) -> dict:
    """Places evaluated at level 1 with and without the quadtree."""
    rows = {r["method"]: r for r in timed(posts, places, q, [sigma], ("probe", "pyramid"))}
    return {m: rows[m]["places"] for m in rows}
