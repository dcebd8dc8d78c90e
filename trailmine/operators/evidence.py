"""Evidence: per user and place, the query keywords of the user's posts near the place, as a mask."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import keywords as kw
from ..plans import BROADCAST_ROWS
from .locality import local_pairs

#: Posts of a task that makes evidence user by user, and posts that it looks at at once.
POSTS, AT_ONCE = 600_000, 20_000


def from_local(local: DataFrame, query: Sequence[str], kws: Column | None = None) -> DataFrame:
    """(user_id, place_id, mask) from local posts; pairs without a query keyword are no evidence."""
    kws = F.col("kws") if kws is None else kws
    df = local.select("user_id", "place_id", kw.mask(kws, query).alias("mask")).where("mask <> 0")
    return df.groupBy("user_id", "place_id").agg(F.bit_or("mask").alias("mask"))


def build(posts: DataFrame, places: DataFrame, query: Sequence[str], eps: float, metric: str = "euclidean", strategy: str = "grid", text: str = "posts") -> DataFrame:
    """Evidence by the posts' keywords, the places' own descriptions (column kws of places), or both."""
    if text == "posts":
        return from_local(local_pairs(posts.where(kw.any_of(F.col("kws"), query)), places, eps, metric, strategy), query)
    if text not in ("external", "both"):
        raise ValueError(f"unknown text {text!r}")
    local = local_pairs(posts, places, eps, metric, strategy).join(places.select("place_id", F.col("kws").alias("_told")), "place_id")
    told = F.coalesce("_told", F.array().cast("array<string>"))
    return from_local(local, query, told if text == "external" else F.array_union(F.coalesce("kws", F.array().cast("array<string>")), told))


def eligible_users(posts: DataFrame, query: Sequence[str]) -> DataFrame:
    """Users whose posts, anywhere, hold every keyword."""
    full = (1 << len(query)) - 1
    df = posts.where("user_id is not null").where(kw.any_of(F.col("kws"), query)).select("user_id", kw.mask(F.col("kws"), query).alias("mask"))
    return df.groupBy("user_id").agg(F.bit_or("mask").alias("mask")).where(F.col("mask") == full).select("user_id")


def eligible_near_places(evidence: DataFrame, query: Sequence[str]) -> DataFrame:
    """Users whose posts near any place hold every keyword; also what inverted lists of all places give."""
    full = (1 << len(query)) - 1
    return evidence.groupBy("user_id").agg(F.bit_or("mask").alias("mask")).where(F.col("mask") == full).select("user_id")


def by_user(posts: DataFrame, places: DataFrame, query: Sequence[str], eps: float, metric: str = "euclidean") -> DataFrame | None:
    """(user_id, place_id, mask, has) as build makes it, and the user's keywords anywhere; the rows of a user follow each other in one task.

    Only the posts move, not the pairs of posts and places: a task holds all places and all posts of its users. None
    where that can't be done: for more places than may be broadcast, other metrics, or numbers that are not whole.
    """
    kinds = [posts.schema[c].dataType.simpleString() for c in ("user_id", "gx", "gy")] + [places.schema[c].dataType.simpleString() for c in ("place_id", "x", "y")]
    if metric != "euclidean" or set(kinds) - {"bigint", "int"}:
        return None
    at = places.select(*[F.col(c).cast("long").alias(c) for c in ("place_id", "x", "y")]).where("place_id is not null and x is not null and y is not null").distinct().limit(BROADCAST_ROWS + 1).toPandas()
    side, low = max(int(eps), 1), 1 << 40
    if not 0 < len(at) <= BROADCAST_ROWS or max(np.abs(at["x"]).max(), np.abs(at["y"]).max(), side) >= low:
        return None
    px, py = at["x"].to_numpy(), at["y"].to_numpy()
    cx, cy = px // side, py // side
    x0, y0, span = int(cx.min()), int(cy.min()), int(cy.max() - cy.min()) + 3
    if (int(cx.max()) - x0 + 3) * span >= 1 << 62:
        return None
    cell = (cx - x0 + 1) * span + cy - y0 + 1
    order = np.argsort(cell, kind="stable")
    ids, at_id = np.unique(at["place_id"].to_numpy(), return_inverse=True)
    cell, px, py, at_id, x1, y1, reach = cell[order], px[order], py[order], at_id[order], int(cx.max()), int(cy.max()), int(eps) ** 2
    kind = kinds[0]

    def near(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [b for b in batches if len(b)]
        if not parts:
            return
        d = pd.concat(parts, ignore_index=True).sort_values("user_id", kind="stable")
        user, gx, gy, mask, known = (d[c].to_numpy() for c in ("user_id", "gx", "gy", "mask", "known"))
        del d, parts
        first = np.flatnonzero(np.r_[True, user[1:] != user[:-1]])
        has, ends = np.bitwise_or.reduceat(mask, first), np.r_[first[1:], len(user)]
        u = 0
        while u < len(first):
            v = max(u + 1, int(np.searchsorted(ends, first[u] + AT_ONCE, "right")))
            rows = np.arange(first[u], ends[v - 1])
            hx, hy = gx[rows] // side, gy[rows] // side
            ok = known[rows] & (hx >= x0 - 1) & (hx <= x1 + 1) & (hy >= y0 - 1) & (hy <= y1 + 1)
            rows, hx, hy = rows[ok], hx[ok], hy[ok]
            left, right = [], []
            for dx in (-1, 0, 1):  # the three cells of a column follow each other
                c = (hx - x0 + 1 + dx) * span + hy - y0 + 1
                lo, hi = np.searchsorted(cell, np.maximum(c - 1, (hx - x0 + 1 + dx) * span), "left"), np.searchsorted(cell, np.minimum(c + 1, (hx - x0 + 2 + dx) * span - 1), "right")
                n = np.maximum(hi - lo, 0)
                a = np.repeat(rows, n)
                b = np.repeat(lo - np.cumsum(n) + n, n) + np.arange(len(a))
                ex, ey = gx[a] - px[b], gy[a] - py[b]
                inside = ex * ex + ey * ey <= reach
                left.append(a[inside])
                right.append(b[inside])
            a, b = np.concatenate(left), np.concatenate(right)
            if len(a):
                who = np.searchsorted(first, a, "right") - 1
                key = who * len(ids) + at_id[b]
                by = np.argsort(key, kind="stable")
                key = key[by]
                start = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
                who, where = key[start] // len(ids), key[start] % len(ids)
                yield pd.DataFrame({"user_id": user[first[who]], "place_id": ids[where], "mask": np.bitwise_or.reduceat(mask[a[by]], start), "has": has[who]})
            u = v

    own = posts.where("user_id is not null").where(kw.any_of(F.col("kws"), query))
    known = F.col("gx").isNotNull() & F.col("gy").isNotNull()
    own = own.select("user_id", *[F.coalesce(F.col(c).cast("long"), F.lit(0)).alias(c) for c in ("gx", "gy")], kw.mask(F.col("kws"), query).alias("mask"), known.alias("known"))
    return own.repartition(max(1, -(-own.count() // POSTS)), "user_id").mapInPandas(near, f"user_id {kind}, place_id long, mask long, has long")
