"""The level loop: sets of places grow one by one, and only by filters that never rise."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..plans import BROADCAST_ROWS, cut, small, store
from ..schema import MiningStats
from . import pairs
from .supports import set_key

FILTERS = ("eligible_cover", "cover")
#: Places whose pairs are counted at once; of more, pairs of tiles are counted first, of so many tiles at most.
TILES = 8_000


def members(i: int) -> list[str]:
    return [f"p{k}" for k in range(1, i + 1)]


def counts(grown: DataFrame, i: int, full: int) -> DataFrame:
    return grown.groupBy(*members(i)).agg(F.count_if(F.col("mask") == full).alias("support"), F.count("*").alias("cover"), F.count_if("elig").alias("eligible_cover"))


def extend(survivors: DataFrame, i: int) -> DataFrame:
    """Sets of i + 1 places of which every subset of i places survived."""
    left, right = survivors.select(*members(i)), survivors.select(*members(i - 1), F.col(f"p{i}").alias(f"p{i + 1}"))
    df = left.join(right, members(i - 1)) if i > 1 else left.crossJoin(right)
    return _all_subsets(df.where(F.col(f"p{i}") < F.col(f"p{i + 1}")), survivors, i).select(*members(i + 1))


def _all_subsets(df: DataFrame, survivors: DataFrame, i: int, rows: int | None = None) -> DataFrame:
    """df, whose rows hold sets of i + 1 places, without those of which a subset of i places did not survive.

    The subset of the first i places did, as df grew from it.
    """
    for gone in range(1, i + 1):
        rest = [f"p{k}" for k in range(1, i + 2) if k != gone]
        other = survivors.select(*[F.col(m).alias(r) for m, r in zip(members(i), rest, strict=True)])
        df = df.join(small(other, rows) if rows is not None else other, rest, "left_semi")
    return df


def result(df: DataFrame, i: int) -> DataFrame:
    """The common result columns of sets in columns p1..pi."""
    places = F.array(*members(i))
    return df.select(set_key(places).alias("set_key"), F.lit(i).cast("int").alias("size"), "support", "cover", "eligible_cover", places.alias("place_set"))


def _pairs(base: DataFrame, survivors: DataFrame, n: int, sigma: int, full: int, filter_by: str, stats: MiningStats, max_rows: int | None) -> DataFrame:
    """(p1, p2, support, cover, eligible_cover) of the pairs that pass the filter; base: (user_id, p1, mask, elig) of the survivors."""
    numbered = cut(survivors.select("p1", (F.row_number().over(W.orderBy("p1")) - 1).alias("i")))
    user = F.col("user_id") if not isinstance(base.schema["user_id"].dataType, StructType) else F.to_json("user_id").alias("user_id")
    e = base.join(small(numbered, n), "p1").select(user, "i", "mask", F.when(F.col("elig"), F.lit(full).cast("long")).otherwise(F.lit(0).cast("long")).alias("has"))
    per = base.groupBy("user_id").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("all"), F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("pairs")).first()
    stats.rows_grown.append(per["pairs"])
    if max_rows is not None and per["pairs"] > max_rows:
        raise RuntimeError(f"level 2 has {per['pairs']} rows, more than the {max_rows} allowed")
    counted = store(pairs.count(pairs.dealt(e, per["all"]), n, [full], sigma, filter_by))
    stats.sets_counted.append(counted.where("i < 0").agg(F.coalesce(F.sum("cover"), F.lit(0)).alias("n")).first()["n"])
    a, b = (numbered.select(F.col("i").alias(x), F.col("p1").alias(y)) for x, y in (("i", "p1"), ("j", "p2")))
    return counted.join(small(a, n), "i").join(small(b, n), "j").select("p1", "p2", "support", "cover", "eligible_cover")


def _supported(base: DataFrame, by_user: DataFrame | None, survivors: DataFrame, n: int, sigma: int, full: int, top: int | None, at: DataFrame | None, stats: MiningStats) -> DataFrame:
    """(p1, p2, support, cover, eligible_cover) of the pairs of survivors whose support reaches sigma; with top, of the top strongest ones and some more."""
    numbered = cut(survivors.select("p1", (F.row_number().over(W.orderBy("p1")) - 1).alias("i")))
    rows = by_user if by_user is not None else base
    kind = rows.schema["user_id"].dataType
    user = F.to_json("user_id").alias("user_id") if isinstance(kind, StructType) else F.col("user_id")
    e = rows.join(small(numbered, n), "p1").select(user, "i", "mask")
    e = e if by_user is not None else pairs.dealt(e, base.count())
    tiles = None
    if at is not None and sigma > 1 and TILES < n <= BROADCAST_ROWS:
        spot = numbered.join(small(at.groupBy(F.col("place_id").alias("p1")).agg(F.count("*").alias("c"), F.min("x").cast("long").alias("x"), F.min("y").cast("long").alias("y")), n), "p1").orderBy("i").toPandas()
        if len(spot) == n and (spot["c"] == 1).all():  # a place at several positions has no tile
            tiles = pairs.tiled(spot["x"].to_numpy(), spot["y"].to_numpy(), 100, TILES)
    counted = store(pairs.together(e, n, [full], sigma, top, by_user is not None, tiles))
    stats.sets_counted.append(counted.where("i < 0").agg(F.coalesce(F.sum("cover"), F.lit(0)).alias("n")).first()["n"])
    a, b = (numbered.select(F.col("i").alias(x), F.col("p1").alias(y)) for x, y in (("i", "p1"), ("j", "p2")))
    strong = counted.where("i >= 0").join(small(a, n), "i").join(small(b, n), "j").select("p1", "p2", "support")
    if top:
        least = strong.orderBy(F.desc("support")).select("support").limit(top).collect()  # top rows
        strong = strong.where(F.col("support") >= least[-1]["support"]) if len(least) == top else strong
    strong = store(strong)
    rows = pairs.formed(base, small(strong, strong.count()), ("elig",))  # only of these pairs
    covers = rows.groupBy("p1", "p2").agg(F.count("*").alias("cover"), F.count_if("elig").alias("eligible_cover"))
    return store(strong.join(covers, ["p1", "p2"]).select("p1", "p2", "support", "cover", "eligible_cover"))


def run(evidence: DataFrame, m: int, sigma: int, full: int, filter_by: str = "eligible_cover", stats: MiningStats | None = None, raise_to: int | None = None, max_rows_per_level: int | None = None, by_user: DataFrame | None = None, at: DataFrame | None = None, supported: bool = False, top: int | None = None) -> tuple[DataFrame | None, int]:
    """All sets of up to m places that pass the filter at sigma, with their supports; and the last sigma.

    With supported, for m = 2, what is asked for are the sets whose support reaches sigma: pairs that pass the
    filter with less support are not told, and with top, of the others only the top strongest (and equal ones).
    If no pair has support, all that pass the filter are told. by_user: (user_id, place_id, mask, elig) as evidence,
    not stored, with the rows of a user after each other in one task; at: (place_id, x, y) of the places.

    evidence: (user_id, place_id, mask, elig). Pairs are counted without rows of their own. From there on
    each user's evidence grows by places of a higher id, so only sets that some user covers are ever
    formed, and a set's row in a user carries the keywords seen. A level is pruned before the next one
    is grown. With raise_to, sigma rises to the raise_to-th support found so far.
    """
    if filter_by not in FILTERS:
        raise ValueError(f"unknown filter {filter_by!r}; there are {FILTERS}")
    if sigma < 1:
        raise ValueError("sigma must be 1 or more")
    stats = stats if stats is not None else MiningStats()
    base = evidence if filter_by == "cover" else evidence.where("elig")
    base = base.select("user_id", F.col("place_id").alias("p1"), "mask", "elig")
    grown, survivors, n = base, None, 0
    found: DataFrame | None = None
    for i in range(1, m + 1):
        if i == 2:
            keep = None
            if supported and m == 2 and max_rows_per_level is None:
                rows = by_user if by_user is None or filter_by == "cover" else by_user.where("elig")
                rows = None if rows is None or n > BROADCAST_ROWS else rows.withColumnRenamed("place_id", "p1")
                keep = _supported(base, rows, survivors, n, sigma, full, top, at, stats)
            if keep is None or sigma == 1 and keep.isEmpty():
                base = store(base.join(small(survivors, n), "p1", "left_semi"))
                keep = _pairs(base, survivors, n, sigma, full, filter_by, stats, max_rows_per_level)
        else:
            counted = store(counts(grown, i, full))
            keep = counted.where(F.col(filter_by) >= sigma)
            stats.sets_counted.append(counted.count())
        n = keep.count()
        stats.survivors.append(n)
        level = result(keep, i)
        found = level if found is None else found.unionByName(level)
        if raise_to:
            kth = found.where("support > 0").orderBy(F.desc("support")).select("support").limit(raise_to).collect()  # raise_to rows
            if len(kth) == raise_to:
                sigma = max(sigma, kth[-1]["support"])
        if i == m or n < 2:
            break
        survivors = keep.select(*members(i))
        if i == 1:
            continue
        if i == 2:
            grown = pairs.formed(base, small(survivors, n), ("elig",)).select("user_id", "p1", "p2", F.col("m1").bitwiseOR(F.col("m2")).alias("mask"), "elig")
        else:
            grown = grown.join(small(survivors, n), members(i), "left_semi")
        more = base.select("user_id", F.col("p1").alias(f"p{i + 1}"), F.col("mask").alias("_m"))
        grown = grown.join(more, "user_id").where(F.col(f"p{i}") < F.col(f"p{i + 1}"))
        grown = grown.select("user_id", *members(i + 1), F.col("mask").bitwiseOR(F.col("_m")).alias("mask"), "elig")
        grown = _all_subsets(grown, survivors, i, n)
        if i + 1 == m and max_rows_per_level is None:
            continue  # the last level is only counted: its rows go straight into the aggregate
        grown = store(grown)
        rows = grown.count()
        stats.rows_grown.append(rows)
        if max_rows_per_level is not None and rows > max_rows_per_level:
            raise RuntimeError(f"level {i + 1} has {rows} rows, more than the {max_rows_per_level} allowed")
        if not rows:
            break
    return found, sigma
