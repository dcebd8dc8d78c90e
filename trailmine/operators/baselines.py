"""What the methods are compared with: popular places, places close together, and places visited together."""

from __future__ import annotations

import math
from collections.abc import Sequence
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import keywords as kw
from ..plans import cut, small, store
from ..schema import PlaceSetQuery
from . import lattice, spots
from .locality import local_pairs
from .supports import set_key

#: What each line of work uses, and what it optimises.
CATALOG = (
    {"approach": "copresence", "spatial": True, "textual": False, "social": True, "objective": "frequency"},
    {"approach": "proximity", "spatial": True, "textual": True, "social": False, "objective": "proximity"},
    {"approach": "popularity", "spatial": True, "textual": True, "social": True, "objective": "popularity"},
    {"approach": "association", "spatial": True, "textual": True, "social": True, "objective": "frequency"},
)


def popularity(local: DataFrame, q: PlaceSetQuery, count: str = "posts") -> DataFrame:
    """(kw, place_id, n): posts, or users, per query keyword and place; local may have them already, from counted()."""
    if "n" in local.columns:
        return local.where(F.col("kw").isin(list(q.keywords)))
    hits = local.select("user_id", "place_id", F.explode(F.array_distinct("kws")).alias("kw")).where(F.col("kw").isin(list(q.keywords)))
    n = F.count("*") if count == "posts" else F.count_distinct("user_id")
    return hits.groupBy("kw", "place_id").agg(n.alias("n"))


def counted(posts: DataFrame, places: DataFrame, words: Sequence[str], eps: float) -> DataFrame:
    """(kw, place_id, n): posts per keyword and place, without the pairs of posts and places; places at one spot are counted once."""
    at = spots.of(places)
    own = posts.where(kw.any_of(F.col("kws"), words)).select("user_id", "gx", "gy", kw.only(F.col("kws"), words).alias("kws"))
    n = local_pairs(own, at.places, eps).select("place_id", F.explode("kws").alias("kw")).groupBy("kw", "place_id").agg(F.count("*").alias("n"))
    return at.of(store(n))


def popularity_ranked(local: DataFrame, q: PlaceSetQuery, top: int, count: str = "posts") -> DataFrame:
    r = F.row_number().over(W.partitionBy("kw").orderBy(F.desc("n"), "place_id"))
    return popularity(local, q, count).withColumn("rank", r).where(F.col("rank") <= top)


def popularity_topn(local: DataFrame, q: PlaceSetQuery, n: int, score: str = "sum", count: str = "posts") -> DataFrame:
    """(set_key, size, score): the n best sets of one place per keyword, by total or least count.

    Lists are cut at n + |Q| places: a set with a deeper member is beaten by n other ones.
    """
    lists = cut(popularity_ranked(local, q, n + len(q.keywords), count))
    combos = None
    for i, w in enumerate(q.keywords):
        one = lists.where(F.col("kw") == w).select(F.col("place_id").alias(f"a{i}"), F.col("n").alias(f"n{i}"))
        combos = one if combos is None else combos.crossJoin(F.broadcast(one))  # n + |Q| rows each
    k = range(len(q.keywords))
    total = sum((F.col(f"n{i}") for i in k), F.lit(0)) if score == "sum" else F.least(*[F.col(f"n{i}") for i in k], F.lit((1 << 62)))
    sets = combos.select(F.array_sort(F.array_distinct(F.array(*[f"a{i}" for i in k]))).alias("place_set"), total.alias("score"))
    sets = sets.groupBy("place_set").agg(F.max("score").cast("long").alias("score"))
    return sets.orderBy(F.desc("score"), F.size("place_set"), "place_set").limit(n).select(set_key(F.col("place_set")).alias("set_key"), F.size("place_set").alias("size"), "score")


def offers(local: DataFrame, q: PlaceSetQuery, min_posts: int = 1) -> DataFrame:
    """(place_id, mask): the keywords that min_posts local posts or more carry."""
    p = popularity(local, q).where(F.col("n") >= min_posts)
    bit = F.lit(0).cast("long")
    for i, w in enumerate(q.keywords):
        bit = F.when(F.col("kw") == w, F.lit(1 << i).cast("long")).otherwise(bit)
    return p.groupBy("place_id").agg(F.bit_or(bit).alias("mask"))


COSTS = ("diameter", "sum_to_point", "max_to_point_plus_diameter")


def proximity_topn(local: DataFrame, places: DataFrame, q: PlaceSetQuery, n: int, cost: str = "diameter", point: tuple[int, int] | None = None, min_posts: int = 1) -> DataFrame:
    """(set_key, size, cost2): the n minimal covering sets of least cost; cost2 is its square for diameters, else rounded.

    Sets are formed within a radius that doubles until n sets have a cost within it: the radius bounds
    the diameter, or the distance to the point.
    """
    if cost not in COSTS:
        raise ValueError(f"unknown cost {cost!r}; there are {COSTS}")
    if cost != "diameter" and point is None:
        raise ValueError(f"{cost} needs a point")
    spots = cut(offers(local, q, min_posts).join(places.select("place_id", "x", "y"), "place_id"))
    box = spots.agg(F.min("x").alias("a"), F.max("x").alias("b"), F.min("y").alias("c"), F.max("y").alias("d")).first()
    if box["a"] is None:
        return _proximity_sets(spots, q, 0, cost, point).limit(0).select("set_key", "size", "cost2")
    px, py = point or (box["a"], box["c"])
    reach = math.hypot(max(box["b"], px) - min(box["a"], px), max(box["d"], py) - min(box["c"], py)) + 1
    r = 64.0
    while True:
        sets = cut(_proximity_sets(spots, q, r, cost, point))
        limit = r * r if cost == "diameter" else r
        if r > reach or sets.where(F.col("cost2") <= limit).limit(n).count() == n:
            break
        r *= 2
    done = sets if r > reach else sets.where(F.col("cost2") <= limit)
    return done.orderBy("cost2", "size", "place_set").limit(n).select("set_key", "size", "cost2")


def _proximity_sets(spots: DataFrame, q: PlaceSetQuery, r: float, cost: str, point: tuple[int, int] | None) -> DataFrame:
    """Minimal covering sets within the radius: each member adds a keyword that no other one offers."""
    side = max(1, int(r))
    if cost != "diameter":
        spots = spots.where(F.hypot(F.col("x") - point[0], F.col("y") - point[1]) <= r)
    near = spots.withColumn("cx", F.floor(F.col("x") / side)).withColumn("cy", F.floor(F.col("y") / side))
    sets = spots.select(F.array(F.struct("place_id", "x", "y", "mask")).alias("s"), F.col("mask").alias("all"))
    found = sets.where(F.col("all") == q.full)
    for _ in range(min(q.m, len(q.keywords)) - 1):
        open_ = sets.where(F.col("all") != q.full).withColumn("last", F.element_at("s", 1))
        other = near.select(F.struct("place_id", "x", "y", "mask").alias("o"), "cx", "cy")
        if cost == "diameter":  # members lie within r of the first one, so in the cells around it
            step = F.explode(F.array(*[F.lit(d) for d in (-1, 0, 1)]))
            open_ = open_.withColumn("dx", step).withColumn("dy", step)
            open_ = open_.withColumn("cx", F.floor(F.col("last.x") / side) + F.col("dx")).withColumn("cy", F.floor(F.col("last.y") / side) + F.col("dy"))
            joined = open_.join(other, ["cx", "cy"])
            joined = joined.where(F.forall("s", lambda m: F.pow(m["x"] - F.col("o.x"), 2) + F.pow(m["y"] - F.col("o.y"), 2) <= r * r))
        else:  # the point's radius bounds the places, which are few then
            joined = open_.join(other)
        joined = joined.where(F.forall("s", lambda m: m["place_id"] != F.col("o.place_id")))
        sets = joined.select(F.array_append("s", F.col("o")).alias("s"), F.col("all").bitwiseOR(F.col("o.mask")).alias("all"))
        own = F.forall("s", lambda m: F.aggregate(F.filter("s", lambda t: t["place_id"] != m["place_id"]), F.lit(0).cast("long"), lambda a, t: a.bitwiseOR(t["mask"])).bitwiseAND(m["mask"]) != m["mask"])
        sets = sets.where(own)
        found = found.unionByName(sets.where(F.col("all") == q.full))
    pairs = F.flatten(F.transform("s", lambda a: F.transform("s", lambda b: (a["x"] - b["x"]) * (a["x"] - b["x"]) + (a["y"] - b["y"]) * (a["y"] - b["y"]))))
    d2 = F.array_max(pairs)
    if cost == "diameter":
        value = d2.cast("double")
    else:
        away = F.transform("s", lambda a: F.hypot((a["x"] - point[0]).cast("double"), (a["y"] - point[1]).cast("double")))
        value = F.round(F.aggregate(away, F.lit(0.0), lambda a, b: a + b) if cost == "sum_to_point" else F.array_max(away) + F.sqrt(d2.cast("double")), 6)
    out = found.select(F.array_sort(F.transform("s", lambda a: a["place_id"])).alias("place_set"), value.alias("cost2")).distinct()
    return out.select(set_key(F.col("place_set")).alias("set_key"), F.size("place_set").alias("size"), "cost2", "place_set")


def copresence_sets(local: DataFrame, sigma: int, m: int) -> DataFrame:
    """(set_key, size, users): place sets with so many users who were at all of them, keywords ignored."""
    e = local.select("user_id", "place_id").distinct().withColumns({"mask": F.lit(1).cast("long"), "elig": F.lit(True)})
    found, _ = lattice.run(cut(e), m, sigma, 1)
    return found.select("set_key", "size", F.col("cover").alias("users"), "place_set")


def coarser(local: DataFrame, region_of: DataFrame) -> DataFrame:
    """local with places replaced by regions; region_of: (place_id, region)."""
    return local.join(region_of, "place_id").drop("place_id").withColumnRenamed("region", "place_id")


def copresence_fpgrowth(local: DataFrame, sigma: int, m: int) -> DataFrame:
    """The same sets by frequent pattern growth: conditional baskets, of patterns of up to m items only.

    A growth of patterns of any length would form them all first, which near the users' usual places are
    exponentially many.
    """
    visits = local.select("user_id", "place_id").distinct()
    users = visits.groupBy("place_id").agg(F.count("*").alias("users")).where(F.col("users") >= sigma)
    items = cut(users.select("place_id", "users", F.row_number().over(W.orderBy(F.desc("users"), "place_id")).alias("item")))
    n = items.count()
    baskets = visits.join(small(items, n), "place_id").groupBy("user_id").agg(F.sort_array(F.collect_list("item")).alias("before"))
    baskets = store(baskets.groupBy("before").agg(F.count("*").alias("n")))  # equal baskets once
    found, conditional, last = items.select(F.array("place_id").alias("place_set"), "users"), baskets, []
    for i in range(2, m + 1):
        # The baskets of each pattern: what comes before its last item.
        step = conditional.select(*last, "n", "before", F.posexplode("before").alias("at", f"i{i - 1}"))
        last = [f"i{k}" for k in range(1, i)]
        if i > 2:
            step = step.join(small(alive.select(*last), alive.count()), last, "left_semi")
        conditional = step.where("at > 0").select(*last, "n", F.slice("before", 1, F.col("at")).alias("before"))
        counts = conditional.select(*last, "n", F.explode("before").alias(f"i{i}")).groupBy(*last, f"i{i}").agg(F.sum("n").alias("users"))
        alive = cut(counts.where(F.col("users") >= sigma))
        sets = alive
        for k in range(1, i + 1):
            sets = sets.join(small(items.select(F.col("item").alias(f"i{k}"), F.col("place_id").alias(f"a{k}")), n), f"i{k}")
        found = found.unionByName(sets.select(F.array(*[f"a{k}" for k in range(1, i + 1)]).alias("place_set"), "users"))
    return found.select(set_key(F.col("place_set")).alias("set_key"), F.size("place_set").alias("size"), "users")


def copresence_sequences(local: DataFrame, sigma: int, longest: int = 3) -> DataFrame:
    """(sequence, users): ordered visits that so many users made, in the order of their posts."""
    from pyspark.ml.fpm import PrefixSpan

    order = F.array_sort(F.collect_set(F.struct("ts", "post_id", "place_id")))
    trails = local.where("ts is not null").groupBy("user_id").agg(order.alias("v"))
    trails = trails.select(F.transform("v", lambda x: F.array(x["place_id"])).alias("sequence"))
    n = trails.count()
    found = PrefixSpan(minSupport=max(sigma - 0.5, 0.5) / max(n, 1), maxPatternLength=longest, maxLocalProjDBSize=32_000_000).findFrequentSequentialPatterns(trails)
    return found.select(F.array_join(F.transform(F.flatten("sequence"), lambda p: p.cast("string")), ">").alias("sequence"), F.col("freq").alias("users"))


def next_place(local: DataFrame) -> DataFrame:
    """(place_id, next_place, moves): the most frequent successor of each place along the trails."""
    visits = local.where("ts is not null").groupBy("user_id", "ts", "post_id").agg(F.min("place_id").alias("place_id"))
    following = F.lead("place_id").over(W.partitionBy("user_id").orderBy("ts", "post_id"))
    moves = visits.withColumn("next_place", following).where("next_place is not null and next_place <> place_id").groupBy("place_id", "next_place").agg(F.count("*").alias("moves"))
    r = F.row_number().over(W.partitionBy("place_id").orderBy(F.desc("moves"), "next_place"))
    return moves.withColumn("r", r).where("r = 1").drop("r")


def label_after(sets: DataFrame, local: DataFrame, per_set: int = 3) -> DataFrame:
    """(set_key, labels): the keywords with most users at a set's places, attached after mining."""
    members = sets.select("set_key", F.explode("place_set").alias("place_id"))
    words = members.join(local.select("user_id", "place_id", F.explode("kws").alias("kw")).distinct(), "place_id").groupBy("set_key", "kw").agg(F.count_distinct("user_id").alias("users"))
    r = F.row_number().over(W.partitionBy("set_key").orderBy(F.desc("users"), "kw"))
    top = words.withColumn("r", r).where(F.col("r") <= per_set)
    return top.groupBy("set_key").agg(F.array_sort(F.collect_list(F.struct("r", "kw"))).alias("l")).select("set_key", F.array_join(F.transform("l", lambda x: x["kw"]), ",").alias("labels"))


def pairs_of(words: list[str], size: int) -> list[tuple[str, ...]]:
    return list(combinations(sorted(words), size))
