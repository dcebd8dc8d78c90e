"""Many keyword sets over one corpus at once: posts are read, joined and folded once for the whole pool.

A user's evidence at a place is a mask over the pool, and each keyword set takes its bits of it, so the
60 sets of a workload cost one distance join instead of 60, and are counted side by side.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import keywords as kw
from ..plans import cut, small, store
from ..schema import PlaceSetQuery
from . import baselines, pairs, spots
from . import evidence as ev
from .supports import set_key


def keyword_sets(posts: DataFrame, pool: Sequence[str], sizes: Iterable[int] = (2, 3, 4), per_size: int = 20) -> list[tuple[str, ...]]:
    """The keyword sets of each size that most users have."""
    return [tuple(r["kw_set"].split("|")) for n in sizes for r in kw.sets_by_users(posts, list(pool), n, per_size).collect()]  # per_size rows a size


def _words(sets: Iterable[Sequence[str]]) -> list[str]:
    return sorted({w for s in sets for w in s})


def evidence(posts: DataFrame, places: DataFrame, words: list[str], eps: int = 100) -> DataFrame:
    """(user_id, place_id, mask, has): the pool's keywords that the user has near the place, and anywhere."""
    own = posts.where("user_id is not null").where(kw.any_of(F.col("kws"), words))
    has = own.select("user_id", kw.mask(F.col("kws"), words).alias("mask")).groupBy("user_id").agg(F.bit_or("mask").alias("has"))
    return store(ev.build(posts, places, words, eps).join(has, "user_id"))


def _judged(rows: DataFrame, asked: DataFrame, here: Column, seen: Column, key: list[str]) -> DataFrame:
    """(q, key, support, cover, eligible_cover) of rows that stand for n users each, for every keyword set that is here; seen are their keywords."""
    bits = F.col("bits")
    each = rows.crossJoin(F.broadcast(asked.select("q", "bits"))).where(here)  # as many rows as keyword sets
    count = lambda c: F.sum(F.when(c.bitwiseAND(bits) == bits, F.col("n")).otherwise(0))
    return each.groupBy("q", *key).agg(count(seen).alias("support"), F.sum("n").alias("cover"), count(F.col("has")).alias("eligible_cover"))


def mine(posts: DataFrame, places: DataFrame, sets: list[tuple[str, ...]], m: int, sigma: int, eps: int = 100, filter_by: str = "eligible_cover", top: int | None = None) -> DataFrame:
    """(kw_set, keywords, set_key, size, support, cover, eligible_cover, place_set) of what passes the filter at sigma, for every keyword set.

    With top, what is among the top strongest of its keyword set, and some more; then only supports are counted.
    Sets have one or two places. A pair that too few users have for the whole pool has too few for any keyword
    set, so the keyword sets are told apart for the other pairs only.
    """
    if m not in (1, 2):
        raise ValueError("many keyword sets are mined for sets of one or two places")
    spark, words = posts.sparkSession, _words(sets)
    bits = [sum(1 << words.index(w) for w in s) for s in sets]
    asked = spark.createDataFrame([(q, b, "|".join(s), len(s)) for q, (s, b) in enumerate(zip(sets, bits, strict=True))], "q int, bits long, kw_set string, keywords int")
    at = spots.of(places)
    e = evidence(posts, at.places, words, eps)
    by = "support" if top else filter_by
    one = _judged(e.groupBy("place_id", "mask", "has").agg(F.count("*").alias("n")), asked, F.col("mask").bitwiseAND(F.col("bits")) != 0, F.col("mask"), ["place_id"])
    found = store(one.where(F.col(by) >= sigma)).select("q", F.array("place_id").alias("place_set"), "support", "cover", "eligible_cover")
    if m == 2:
        numbered = cut(e.select("place_id").distinct().select("place_id", (F.row_number().over(W.orderBy("place_id")) - 1).alias("i")))
        n, rows = numbered.count(), e.count()
        dealt = pairs.dealt(e.join(small(numbered, n), "place_id").select("user_id", "i", "mask", "has"), rows)
        two = _pairs(e, dealt, numbered, n, asked, bits, (1 << len(words)) - 1, by, sigma, top) if n > 1 else None
        found = found if two is None else found.unionByName(two)
    if top:
        r = F.row_number().over(W.partitionBy("q").orderBy(F.desc("support")))
        least = F.max(F.when(F.col("r") == top, F.col("support"))).over(W.partitionBy("q"))
        found = found.withColumn("r", r).withColumn("least", least).where(F.coalesce(F.col("support") >= F.col("least"), F.lit(True))).drop("r", "least")
    named = found.join(F.broadcast(asked.drop("bits")), "q").drop("q")  # as many rows as keyword sets
    named = named.select("kw_set", "keywords", set_key(F.col("place_set")).alias("set_key"), F.size("place_set").cast("int").alias("size"), "support", "cover", "eligible_cover", "place_set")
    return at.expand(named, m, ("kw_set",))


#: Rows of users and pairs that are formed for the keyword sets; more are counted in blocks, unless there are too many places for bits on the driver.
FORMED, PLACES = 4_000_000, 8_000


def _pairs(e: DataFrame, dealt: DataFrame, numbered: DataFrame, n: int, asked: DataFrame, bits: list[int], pool: int, by: str, sigma: int, top: int | None) -> DataFrame:
    """(q, place_set, support, cover, eligible_cover) of the pairs that pass for some keyword set."""
    a, b = (numbered.select(F.col("i").alias(x), F.col("place_id").alias(y)) for x, y in (("i", "p1"), ("j", "p2")))
    named = lambda df: df.where("i >= 0").join(small(a, n), "i").join(small(b, n), "j")
    if not top:
        chosen = store(named(pairs.count(dealt, n, [pool], sigma, "cover")).select("i", "j", "p1", "p2", "cover"))
        size = chosen.agg(F.count("*").alias("n"), F.coalesce(F.sum("cover"), F.lit(0)).alias("rows")).first()
        if size["rows"] <= FORMED or n > PLACES:
            rows = pairs.formed(e.withColumnRenamed("place_id", "p1"), small(chosen, size["n"]), ("has",)).groupBy("p1", "p2", "m1", "m2", "has").agg(F.count("*").alias("n"))
            here = (F.col("m1").bitwiseAND(F.col("bits")) != 0) & (F.col("m2").bitwiseAND(F.col("bits")) != 0)
            got = _judged(rows, asked, here, F.col("m1").bitwiseOR(F.col("m2")), ["p1", "p2"]).where(F.col(by) >= sigma)
            return store(got).select("q", F.array("p1", "p2").alias("place_set"), "support", "cover", "eligible_cover")
    got = store(pairs.count(dealt, n, bits, sigma, by, top, None if top else pairs.bitmap(chosen, n)))
    return named(got).select("q", F.array("p1", "p2").alias("place_set"), "support", "cover", "eligible_cover")


def counts(mined: DataFrame, sets: list[tuple[str, ...]], sigma: int) -> DataFrame:
    """(kw_set, keywords, results, max_support) of each keyword set, also of those without a result."""
    every = mined.sparkSession.createDataFrame([("|".join(s), len(s)) for s in sets], "kw_set string, keywords int")
    got = mined.where(F.col("support") >= sigma).groupBy("kw_set").agg(F.count("*").alias("results"), F.max("support").alias("max_support"))
    return every.join(got, "kw_set", "left").select("kw_set", "keywords", F.coalesce("results", F.lit(0)).cast("long").alias("results"), F.coalesce("max_support", F.lit(0)).cast("long").alias("max_support"))


def survivors(mined: DataFrame, sigma: int) -> DataFrame:
    """(keywords, frequent, survivors): sets whose support reaches sigma, of those whose filter does, by number of keywords."""
    return mined.groupBy("keywords").agg(F.count_if(F.col("support") >= sigma).alias("frequent"), F.count("*").alias("survivors"))


def top_k(mined: DataFrame, k: int) -> DataFrame:
    """(kw_set, keywords, set_key): the k strongest sets of each keyword set."""
    r = F.row_number().over(W.partitionBy("kw_set").orderBy(F.desc("support"), "size", "place_set"))
    return mined.where("support > 0").withColumn("r", r).where(F.col("r") <= k).select("kw_set", "keywords", "set_key")


def popularity(local: DataFrame, sets: list[tuple[str, ...]], n: int) -> DataFrame:
    """(kw_set, keywords, set_key): of each keyword set, the n best sets of one popular place per keyword, by total posts; local as in baselines.popularity."""
    spark = local.sparkSession
    posts = cut(baselines.popularity(local, PlaceSetQuery(tuple(_words(sets)))))
    ranked = posts.withColumn("r", F.row_number().over(W.partitionBy("kw").orderBy(F.desc("n"), "place_id")))
    out = None
    for size in sorted({len(s) for s in sets}):
        combos = spark.createDataFrame([("|".join(s), *s) for s in sets if len(s) == size], ["kw_set", *[f"w{i}" for i in range(size)]])
        for i in range(size):  # lists of n + size places: a set with a deeper member is beaten by n others
            one = ranked.where(F.col("r") <= n + size).select(F.col("kw").alias(f"w{i}"), F.col("place_id").alias(f"a{i}"), F.col("n").alias(f"n{i}"))
            combos = combos.join(one, f"w{i}")
        total = sum((F.col(f"n{i}") for i in range(size)), F.lit(0))
        best = combos.select("kw_set", F.array_sort(F.array_distinct(F.array(*[f"a{i}" for i in range(size)]))).alias("s"), total.alias("score")).groupBy("kw_set", "s").agg(F.max("score").alias("score"))
        r = F.row_number().over(W.partitionBy("kw_set").orderBy(F.desc("score"), F.size("s"), "s"))
        top = best.withColumn("r", r).where(F.col("r") <= n).select("kw_set", F.lit(size).alias("keywords"), set_key(F.col("s")).alias("set_key"))
        out = top if out is None else out.unionByName(top)
    return out


def proximity(local: DataFrame, places: DataFrame, sets: list[tuple[str, ...]], n: int) -> DataFrame:
    """(kw_set, keywords, set_key): of each keyword set, the n covering sets of least diameter."""
    out = None
    for s in sets:
        top = baselines.proximity_topn(local, places, PlaceSetQuery(s, m=len(s)), n).select(F.lit("|".join(s)).alias("kw_set"), F.lit(len(s)).alias("keywords"), "set_key")
        out = top if out is None else out.unionByName(top)
    return out


def overlap(ours: DataFrame, other: DataFrame, sets: list[tuple[str, ...]]) -> DataFrame:
    """(keywords, queries, jaccard): the mean overlap of two top lists over the keyword sets of a size; an element is a whole place set."""
    every = ours.sparkSession.createDataFrame([("|".join(s), len(s)) for s in sets], "kw_set string, keywords int")
    a, b = (d.select("kw_set", "set_key", F.lit(1).alias(c)) for d, c in ((ours, "a"), (other, "b")))
    both = a.join(b, ["kw_set", "set_key"], "full_outer").groupBy("kw_set").agg(F.count("*").alias("any"), F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("both"))
    each = every.join(both, "kw_set", "left").select("keywords", F.coalesce(F.col("both") / F.col("any"), F.lit(0.0)).alias("j"))
    return each.groupBy("keywords").agg(F.count("*").alias("queries"), F.round(F.avg("j"), 6).alias("jaccard"))
