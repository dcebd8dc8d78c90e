"""The k strongest sets: a seed threshold from likely sets, then a frequent miner at that threshold."""

from __future__ import annotations

from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans import cut
from ..schema import MiningResult, MiningStats, PlaceSetQuery
from . import evidence as ev
from . import grid, miners, pyramid, spots, supports


def place_lists(evidence: DataFrame, q: PlaceSetQuery, t: int) -> list[list]:
    """For each keyword, the t places of highest cover that some user ties to it."""
    cover = evidence.groupBy("place_id").agg(F.count("*").alias("cover"), F.bit_or("mask").alias("mask"))
    each = cover.select("place_id", "cover", F.explode(F.array(*[F.when(F.col("mask").bitwiseAND(1 << i) != 0, F.lit(i)) for i in range(len(q.keywords))])).alias("kw")).where("kw is not null")
    best = F.row_number().over(W.partitionBy("kw").orderBy(F.desc("cover"), "place_id"))
    rows = each.withColumn("r", best).where(F.col("r") <= t).orderBy("kw", "r").collect()  # t rows a keyword
    return [[r["place_id"] for r in rows if r["kw"] == i] for i in range(len(q.keywords))]


def combine(lists: list[list], m: int, k: int) -> list[tuple]:
    """Distinct sets of one place per keyword, of m places at most; those of early places first."""
    ranked = sorted(product(*[range(len(x)) for x in lists]), key=lambda c: (sum(c), c))
    out: dict[tuple, None] = {}
    for c in ranked:
        s = tuple(sorted({lists[i][j] for i, j in enumerate(c)}))
        if len(s) <= m:
            out.setdefault(s)
    return list(out)[: max(k, 1) * 4]


def _threshold(evidence: DataFrame, sets: list[tuple], q: PlaceSetQuery) -> int:
    """The k-th support of the seed sets, 1 at least."""
    if len(sets) < q.k:
        return 1
    spark = evidence.sparkSession
    evidence = evidence.where(F.col("place_id").isin(sorted({p for s in sets for p in s})))  # 4 k sets at most; the rest would be shuffled for nothing
    kind = evidence.schema["place_id"].dataType.simpleString()
    df = spark.createDataFrame([(list(s),) for s in sets], f"place_set array<{kind}>")
    eligible = evidence.where("elig").select("user_id").distinct() if "elig" in evidence.columns else evidence.select("user_id").distinct()
    values = sorted((r["support"] for r in supports.measure_sets(evidence.select("user_id", "place_id", "mask"), eligible, df, q.full).select("support").collect()), reverse=True)
    return max(1, values[q.k - 1])


def _deepen(lists_of, q: PlaceSetQuery) -> list[tuple]:
    """Deeper lists until they give k distinct sets or end."""
    t, before = 2, None
    while True:
        lists = lists_of(t)
        sets = combine(lists, q.m, q.k)
        size = [len(x) for x in lists]
        if len(sets) >= q.k or size == before or not all(size):
            return sets
        t, before = 2 * t, size


def seed_postings(evidence: DataFrame, q: PlaceSetQuery) -> int:
    """From the covers of all places, which level 1 needs anyway."""
    return _threshold(evidence, _deepen(lambda t: place_lists(evidence.where("elig"), q, t), q), q)


def _sampled(evidence: DataFrame, q: PlaceSetQuery) -> list[tuple]:
    """Sets from the trails of some users, by a hash of the user; twice as many until there are enough."""
    share = 1
    while True:
        some = evidence.where("elig").where(F.pmod(F.xxhash64("user_id"), F.lit(64)) < share)
        sets = combine(place_lists(some, q, 2 * q.k), q.m, q.k)
        if len(sets) >= q.k or share >= 64:
            return sets
        share *= 2


def seed_scan(posts: DataFrame, places: DataFrame, q: PlaceSetQuery) -> int:
    """From the posts of some eligible users, counted by a scan of the posts near the seeds' places."""
    eligible = ev.eligible_users(posts, q.keywords)
    e = cut(supports.with_eligibility(ev.build(posts, places, q.keywords, q.eps, q.metric), eligible))
    return _threshold(e, _sampled(e, q), q)


def seed_probe(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, index=None, evidence: DataFrame | None = None) -> int:
    """As seed_scan, with range queries."""
    e = evidence if evidence is not None else miners.gather(posts, places, q, "probe", index)
    return _threshold(e, _sampled(e, q), q)


def seed_pyramid(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, tree: pyramid.Pyramid, index: grid.Grid) -> int:
    """From places of the leaves with the highest scores, taken in steps; no threshold or bound is needed."""
    leaves = pyramid.scores(tree, q.keywords).where(F.col("level") == tree.levels)

    def lists_of(t: int) -> list[list]:
        top = leaves.orderBy(F.desc("a"), "cell").limit(t).select("cell", "a")
        spots = tree.places.join(F.broadcast(top), "cell")  # t leaves
        words = tree.counts.where((F.col("level") == tree.levels) & F.col("kw").isin(list(q.keywords))).select("cell", "kw")
        rows = spots.join(words, "cell").orderBy(F.desc("a"), "place_id").select("place_id", "kw").limit(64 * t * len(q.keywords)).collect()
        return [[r["place_id"] for r in rows if r["kw"] == w][: 2 * t] for w in q.keywords]

    sets = _deepen(lists_of, q)
    if len(sets) < q.k:
        return 1
    members = sorted({p for s in sets for p in s})
    few = places.where(F.col("place_id").isin(members))
    e = supports.with_eligibility(grid.evidence(index, few, q.eps, q.keywords, q.metric), ev.eligible_users(posts, q.keywords))
    return _threshold(e, sets, q)


def best(df: DataFrame, k: int) -> DataFrame:
    """The k strongest; equal supports by size, then by the places in order."""
    return df.orderBy(F.desc("support"), "size", "place_set").limit(k)


def mine(posts: DataFrame, places: DataFrame, q: PlaceSetQuery, method: str = "postings", index=None, raise_sigma: bool = False) -> tuple[MiningResult, int]:
    """The k strongest sets and the seed threshold; fewer than k if fewer have any support."""
    at = spots.of(places)
    posts, places = miners.slim(posts, q) if method in ("postings", "probe") else posts, at.places
    if method == "scan":
        sigma = seed_scan(posts, places, q)
        e, found = None, miners.mine(posts, places, q, "scan", sigma=sigma)
    elif method == "pyramid":
        tree, cells = index if index is not None else (pyramid.build(posts, places), grid.build(posts))
        sigma = seed_pyramid(posts, places, q, tree, cells)
        found = miners.mine(posts, places, q, "pyramid", index=(tree, cells), sigma=sigma, raise_to=q.k if raise_sigma else None)
    else:
        stats = MiningStats(method=method)
        made = miners.by_user(posts, places, q, method, index)
        e = miners.gather(posts, places, q, method, index, stats, made=made)
        sigma = seed_postings(e, q) if method == "postings" else seed_probe(posts, places, q, evidence=e)
        found = miners.mine(posts, places, q, method, evidence=e, sigma=sigma, raise_to=q.k if raise_sigma or q.m == 2 else None, made=made, supported=q.m == 2, top=q.k)
    if not at.shared:
        return MiningResult(best(found.df, q.k), found.survivors, found.stats), sigma
    # Each set of spots has a set of places at least, so those below the k-th support of spots have none among the k strongest.
    kth = found.df.orderBy(F.desc("support")).select("support").limit(q.k).collect()  # k rows
    strong = found.df.where(F.col("support") >= kth[-1]["support"]) if len(kth) == q.k else found.df
    return MiningResult(best(at.expand(strong, q.m), q.k), at.expand(found.survivors, q.m), found.stats, found.survivors, at), sigma
