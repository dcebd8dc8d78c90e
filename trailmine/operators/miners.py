"""Frequent place sets by four methods that give the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import keywords as kw
from ..plans import cut, small, store
from ..schema import MiningResult, MiningStats, PlaceSetQuery, check_places, check_posts
from . import evidence as ev
from . import grid, lattice, locality, postings, pyramid, spots, supports

METHODS = ("scan", "postings", "probe", "pyramid")


def user_count(posts: DataFrame) -> int:
    return posts.agg(F.count_distinct("user_id").alias("n")).first()["n"]


def _eligible(posts: DataFrame, evidence: DataFrame | None, q: PlaceSetQuery) -> DataFrame:
    if q.eligibility == "near_place":
        return ev.eligible_near_places(evidence, q.keywords)
    return ev.eligible_users(posts, q.keywords)


def gather(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, method: str, index=None, stats: MiningStats | None = None, sigma: int = 1, traversal: str = "auto", made: DataFrame | None = None) -> DataFrame:
    """The method's evidence (user_id, place_id, mask, elig), written once and read at every level; made, from by_user(), is written as it is."""
    stats = stats if stats is not None else MiningStats()
    if made is not None:
        if method == "probe":
            stats.places_evaluated = places.count()
        return store(made)
    if method == "postings":
        given = index is not None
        index = index if given else postings.build(posts.where(kw.any_of(F.col("kws"), q.keywords)).withColumn("kws", kw.only(F.col("kws"), q.keywords)), places, q.eps, q.metric)
        index.check(q.eps)
        e = index.evidence(q.keywords)
        if given:  # an index may hold places that are not asked for
            e = e.join(places.select("place_id").distinct(), "place_id", "left_semi")
    else:
        near = places
        if method == "pyramid":
            tree, index = index if isinstance(index, tuple) else (index or pyramid.build(posts, places), None)
            near = cut(pyramid.candidate_places(tree, q.keywords, q.eps, sigma, stats, traversal).join(places.select("place_id").distinct(), "place_id", "left_semi"))
        index = index if index is not None else grid.build(posts, once=False)
        stats.places_evaluated = near.count()
        e = grid.evidence(index, near, q.eps, q.keywords, q.metric)
    e = store(e)
    if q.eligibility == "near_place" and method == "pyramid":  # eligibility counts all places, also those left out
        return supports.with_eligibility(e, ev.eligible_near_places(ev.build(posts, places, q.keywords, q.eps, q.metric), q.keywords))
    return store(supports.with_eligibility(e, _eligible(posts, e, q)))


def by_user(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, method: str, index=None) -> DataFrame | None:
    """gather's evidence of a query without a stored index, the rows of a user after each other and not written; None where that can't be had."""
    if index is not None or method not in ("postings", "probe") or q.eligibility != "anywhere":
        return None
    made = ev.by_user(posts, places, q.keywords, q.eps, q.metric)
    return None if made is None else made.select("user_id", "place_id", "mask", (F.col("has") == q.full).alias("elig"))


def _scan(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, sigma: int, filter_by: str, stats: MiningStats) -> DataFrame:
    """The slow reference: candidates of each level are counted from the posts, with locality derived anew, user by user."""
    near = ev.build(posts, places, q.keywords, q.eps, q.metric) if q.eligibility == "near_place" else None
    eligible = cut(_eligible(posts, near, q))
    own = posts if filter_by == "cover" else posts.join(eligible, "user_id", "left_semi")
    candidates = places.select(F.col("place_id").alias("p1")).where("p1 is not null").distinct()
    found = None
    for i in range(1, q.m + 1):
        needed = candidates.select(F.explode(F.array(*lattice.members(i))).alias("place_id")).distinct()
        e = store(supports.with_eligibility(ev.build(own, places.join(needed, "place_id", "left_semi"), q.keywords, q.eps, q.metric), eligible))
        grown = e.withColumn("p1", F.col("place_id")).select("user_id", "p1", "mask", "elig")
        for k in range(2, i + 1):  # the candidates are looked up in each user's evidence, beginning by beginning
            more = e.select("user_id", F.col("place_id").alias(f"p{k}"), F.col("mask").alias("_m"))
            grown = grown.join(more, "user_id").where(F.col(f"p{k - 1}") < F.col(f"p{k}"))
            grown = grown.select("user_id", *lattice.members(k), F.col("mask").bitwiseOR(F.col("_m")).alias("mask"), "elig")
            if k < i:
                begun = candidates.select(*lattice.members(k)).distinct()
                grown = grown.join(small(begun, begun.count()), lattice.members(k), "left_semi")
        counts = cut(lattice.result(lattice.counts(grown, i, q.full).join(candidates, lattice.members(i), "left_semi"), i))
        keep = counts.where(F.col(filter_by) >= sigma)
        stats.sets_counted.append(counts.count())
        stats.survivors.append(keep.count())
        level = keep.select("set_key", "size", "support", "cover", "eligible_cover", "place_set")
        found = level if found is None else found.unionByName(level)
        if i == q.m or stats.survivors[-1] < 2:
            break
        candidates = lattice.extend(keep.select(*[F.col("place_set")[k].alias(f"p{k + 1}") for k in range(i)]), i)
    return found


def mine(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, method: str = "postings", index=None, filter_by: str = "eligible_cover", refine: str = "inline", counting: str = "horizontal", traversal: str = "auto", sigma: int | None = None, raise_to: int | None = None, evidence: DataFrame | None = None, max_rows_per_level: int | None = None, made: DataFrame | None = None, supported: bool = False, top: int | None = None) -> MiningResult:
    """Sets of up to m places whose support reaches sigma.

    filter_by: cover or eligible_cover prunes. refine: supports are counted with the filter (inline) or
    for the survivors at the end. counting: horizontal counts grown rows, vertical (postings only)
    counts intersections of user bitmaps. Places at one spot are mined as one, and told apart in the sets
    that come out, unless the evidence is given (with made, if it came from by_user). supported and top are
    lattice.run's: they keep survivors without support, which many callers do not ask for, from being told.
    """
    if method not in METHODS:
        raise ValueError(f"unknown method {method!r}; there are {METHODS}")
    if refine not in ("inline", "end"):
        raise ValueError(f"unknown refine {refine!r}")
    check_posts(posts)
    check_places(places)
    if evidence is None:
        at = spots.of(places)
        posts, places = slim(posts, q) if method in ("postings", "probe") else posts, at.places
    sigma = sigma if sigma is not None else q.threshold(user_count(posts) if q.sigma is None else 0)
    stats = MiningStats(method=method)
    if method == "scan":
        found = _scan(posts, places, q, sigma, filter_by, stats)
    else:
        if counting == "vertical":
            if method != "postings":
                raise ValueError("vertical counting needs the postings")
            found = _vertical(posts, places, q, sigma, index, stats)
            return _told_apart(found, sigma, stats, at, q.m)
        if evidence is None:
            made = by_user(posts, places, q, method, index)
        e = evidence if evidence is not None else gather(posts, places, q, method, index, stats, sigma, traversal, made)
        found, sigma = lattice.run(e, q.m, sigma, q.full, filter_by, stats, raise_to, max_rows_per_level, made, places, supported and refine == "inline", top)
        if refine == "end":
            again = supports.measure_sets(e.drop("elig"), e.where("elig").select("user_id").distinct(), found.select("place_set"), q.full)
            found = again.select("set_key", "size", "support", "cover", "eligible_cover", "place_set")
    return _told_apart(found, sigma, stats, at if evidence is None else None, q.m)


def _told_apart(found: DataFrame, sigma: int, stats: MiningStats, at: spots.Spots | None, m: int) -> MiningResult:
    best = found.where(F.col("support") >= sigma)
    if at is None or not at.shared:
        return MiningResult(best, found, stats)
    return MiningResult(at.expand(best, m), at.expand(found, m), stats, found, at)


def by_size(result: MiningResult, m: int) -> DataFrame:
    """(size, max_support) of the survivors, from their spots."""
    sets = result.survivors if result.at is None else result.at.sizes(result.spots, m)
    return sets.groupBy("size").agg(F.max("support").alias("max_support"))


def slim(posts: DataFrame, q: PlaceSetQuery) -> DataFrame:
    """What a query needs of the posts, computed and written once: users, the query's keywords, and positions of posts that have any."""
    own = kw.only(F.col("kws"), q.keywords)
    at = [F.when(F.size("kws") > 0, F.col(c)).alias(c) for c in ("gx", "gy")]
    return store(posts.where("user_id is not null").select("user_id", "gx", "gy", own.alias("kws")).select("user_id", *at, "kws"))


def _vertical(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, sigma: int, index, stats: MiningStats) -> DataFrame:
    index = index if index is not None else postings.build(posts, places, q.eps, q.metric)
    index.check(q.eps)
    index = postings.Postings(cut(index.of(q.keywords).join(places.select("place_id").distinct(), "place_id", "left_semi")), index.eps, index.metric, index.users)
    eligible = cut(_eligible(posts, index.evidence(q.keywords) if q.eligibility == "near_place" else None, q))
    candidates = index.lists.select(F.col("place_id").alias("p1")).distinct()
    found = None
    for i in range(1, q.m + 1):
        sets = candidates.select(F.array(*lattice.members(i)).alias("place_set"))
        counts = cut(postings.vertical_supports(index, q.keywords, eligible, sets, sigma).join(sets.withColumn("set_key", supports.set_key(F.col("place_set"))), "set_key"))
        stats.survivors.append(counts.count())
        level = counts.select("set_key", F.lit(i).cast("int").alias("size"), "support", F.lit(None).cast("long").alias("cover"), "eligible_cover", "place_set")
        found = level if found is None else found.unionByName(level)
        if i == q.m or stats.survivors[-1] < 2:
            break
        candidates = lattice.extend(counts.select(*[F.col("place_set")[k].alias(f"p{k + 1}") for k in range(i)]), i)
    return found


def exhaustive(evidence: DataFrame, eligible: DataFrame, places: DataFrame, q: PlaceSetQuery) -> DataFrame:
    """Every set of up to m places measured by the definitions; for few places only."""
    ids = places.select("place_id").distinct()
    level = ids.select(F.array("place_id").alias("place_set"))
    every = level
    for _ in range(q.m - 1):
        level = level.join(ids, F.element_at("place_set", -1) < F.col("place_id")).select(F.array_append("place_set", F.col("place_id")).alias("place_set"))
        every = every.unionByName(level)
    return supports.measure_sets(evidence, eligible, every, q.full)


def local_posts(posts: DataFrame, places: DataFrame, q: PlaceSetQuery) -> DataFrame:
    return locality.local_pairs(posts, places, q.eps, q.metric)
