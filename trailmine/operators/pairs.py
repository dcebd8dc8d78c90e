"""Counts of all pairs of places over users, in dense blocks of small numbers instead of a row for each user and pair.

A task holds the evidence of some users, forms their pairs block of first places by block, and adds them up
in an array. What leaves it is one packed array a block and keyword set, so the data that moves depends on
the number of pairs and tasks, not on the number of users.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Counters that a task holds at once, rows of evidence of a task, and pairs formed at once.
CELLS, ROWS, CHUNK = 12_000_000, 1_500_000, 1_000_000


def _pairs_of(start: np.ndarray, more: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(left, right): each row of start with the more rows after it, in portions."""
    at = np.cumsum(more)
    lo = 0
    while lo < len(start):
        done = at[lo - 1] if lo else 0
        hi = max(lo + 1, int(np.searchsorted(at, done + CHUNK, "right")))
        n = more[lo:hi]
        left = np.repeat(start[lo:hi], n)
        right = left + 1 + np.arange(len(left)) - np.repeat(np.cumsum(n) - n, n)
        yield left, right
        lo = hi


def _packed(counts: np.ndarray) -> bytes:
    """The cells of a (counters, cells) array that are not zero: gaps and counts."""
    cells = np.flatnonzero(counts.any(0))
    gaps = np.diff(cells, prepend=0).astype("<u4")
    return zlib.compress(np.concatenate([gaps[None], counts[:, cells].astype("<u4")]).tobytes(), 1)


def _add_packed(total: np.ndarray, data: bytes) -> None:
    told = np.frombuffer(zlib.decompress(data), "<u4").reshape(len(total) + 1, -1)
    total[:, np.cumsum(told[0], dtype=np.int64)] += told[1:]


def count(evidence: DataFrame, n: int, queries: Sequence[int], sigma: int = 1, by: str = "eligible_cover", top: int | None = None, allowed: np.ndarray | None = None) -> DataFrame:
    """(q, i, j, support, cover, eligible_cover) of the pairs i < j of which the column by reaches sigma.

    evidence: (user_id, i, mask, has), one row for each user and place; places are numbered from 0 to n - 1,
    mask holds the user's keywords there and has those anywhere. queries are the bits asked for. With by =
    support, only supports are counted, the others are null; with top, only pairs whose support is at least
    the top-th of their block of places are given, which leaves out none of the top strongest of all.
    allowed, from bitmap(), leaves out all other pairs. A row with i = -1 for each block has in cover the number of pairs that were counted.
    """
    only, kinds = by == "support", 1 if by == "support" else 3
    size = max(1, min(n, CELLS // (kinds * len(queries) * n)))
    bits = np.array(queries, np.int64)
    word = np.int64 if int(bits.max()) >= 1 << 15 else np.int16

    def tally(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = [b for b in batches if len(b)]
        if not parts:
            return
        d = pd.concat(parts, ignore_index=True)
        user, i = pd.factorize(d["user_id"])[0], d["i"].to_numpy(np.int64)
        order = np.lexsort((i, user))
        user, i = user[order], i[order]
        mask, has = (d[c].to_numpy(np.int64)[order].astype(word) for c in ("mask", "has"))
        end = np.searchsorted(user, user, "right")
        del d, parts
        for a in range(0, n, size):
            b = min(n, a + size)
            start = np.flatnonzero((i >= a) & (i < b))
            start = start[end[start] - start > 1]
            if not len(start):
                continue
            counts = np.zeros((len(queries), kinds, (b - a) * n), np.uint32)
            for left, right in _pairs_of(start, end[start] - start - 1):
                if allowed is not None:
                    k = i[left] * n + i[right]
                    k = np.flatnonzero(allowed[k >> 3] & (128 >> (k & 7)))
                    left, right = left[k], right[k]
                code = (i[left] - a) * n + i[right]
                one, other = mask[left], mask[right]
                both = one | other
                for q, w in enumerate(bits.astype(word)):
                    if only:  # few pairs hold all keywords
                        k = np.flatnonzero((both & w) == w)
                        k = k[((one[k] & w) != 0) & ((other[k] & w) != 0)]
                        np.add.at(counts[q, 0], code[k], np.uint32(1))
                        continue
                    k = np.flatnonzero(((one & w) != 0) & ((other & w) != 0))
                    at = code[k]
                    np.add.at(counts[q, 1], at, np.uint32(1))
                    np.add.at(counts[q, 0], at[(both[k] & w) == w], np.uint32(1))
                    np.add.at(counts[q, 2], at[(has[left[k]] & w) == w], np.uint32(1))
            yield pd.DataFrame([(q, a, _packed(counts[q])) for q in range(len(queries)) if counts[q].any()], columns=["q", "a", "data"])

    def merge(key: tuple, parts: pd.DataFrame) -> pd.DataFrame:
        q, a = key
        b = min(n, a + size)
        total = np.zeros((kinds, (b - a) * n), np.int64)
        for data in parts["data"]:
            _add_packed(total, data)
        judged = total[{"support": 0, "cover": 1, "eligible_cover": 2}[by]]
        formed = int(np.count_nonzero(total[-1 if only else 1]))
        least = sigma
        if top is not None and formed > top:
            least = max(sigma, int(np.partition(judged, -top)[-top]))
        cells = np.flatnonzero(judged >= least)
        out = pd.DataFrame({"q": q, "i": cells // n + a, "j": cells % n, "support": total[0, cells]})
        out["cover"], out["eligible_cover"] = (None, None) if only else (total[1, cells], total[2, cells])
        return pd.concat([out, pd.DataFrame({"q": [q], "i": [-1], "j": [-1], "support": [0], "cover": [formed], "eligible_cover": [0]})], ignore_index=True)

    parts = evidence.mapInPandas(tally, "q int, a int, data binary")
    return parts.groupBy("q", "a").applyInPandas(merge, "q int, i int, j int, support long, cover long, eligible_cover long")


def _together(user: np.ndarray, i: np.ndarray, mask: np.ndarray, w: int, n: int, allowed: tuple[np.ndarray, np.ndarray] | None) -> Iterator[np.ndarray]:
    """i * n + j of the pairs i < j of a user's places whose masks together hold w, in portions; rows are in the order of their users.

    Only masks that complete each other meet, so no other pair is formed. allowed: the tile of each place, and the pairs of tiles that count.
    """
    m = mask & w
    values = [int(a) for a in np.unique(m) if a]
    rows = {a: np.flatnonzero(m == a) for a in values}
    for a in values:
        for b in values:
            if b < a or a | b != w:
                continue
            start, other = rows[a], rows[b]
            if a == b:
                lo, hi = np.arange(1, len(start) + 1), np.searchsorted(user[start], user[start], "right")
            else:
                lo, hi = (np.searchsorted(user[other], user[start], s) for s in ("left", "right"))
            more = hi - lo
            at, done = np.cumsum(more), 0
            while done < len(start):
                end = max(done + 1, int(np.searchsorted(at, (at[done - 1] if done else 0) + CHUNK, "right")))
                k = more[done:end]
                x = np.repeat(i[start[done:end]], k)
                y = i[other[np.repeat(lo[done:end] - np.cumsum(k) + k, k) + np.arange(len(x))]]
                if allowed is not None:
                    tile, ok = allowed
                    k = tile[x] * (int(tile.max()) + 1) + tile[y]
                    good = np.flatnonzero(ok[k >> 3] & (128 >> (k & 7)))
                    x, y = x[good], y[good]
                if len(x):
                    yield np.minimum(x, y) * n + np.maximum(x, y)
                done = end


def _summed(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Each key once, with the sum of its counts."""
    key, n = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(key)
    key, n = key[order], n[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    return key[first], np.add.reduceat(n, first)


def together(evidence: DataFrame, n: int, queries: Sequence[int], sigma: int = 1, top: int | None = None, ordered: bool = False, tiles: np.ndarray | None = None) -> DataFrame:
    """(q, i, j, support, cover, eligible_cover) as count gives them by support, from the pairs that hold all keywords alone.

    With ordered, the rows of a user follow each other in evidence, and a task takes them in portions. tiles, the
    tile of each place: tiles are counted first, as places that have the keywords of all their places, and
    pairs of places are only counted in pairs of tiles that reach sigma: no pair has more support than its tiles.
    """
    alive = None
    if tiles is not None:
        t = int(tiles.max()) + 1
        alive = np.eye(t, dtype=np.bool_)
        for r in _together_counted(evidence, t, queries, sigma, None, ordered, tiles, None).toLocalIterator():  # a bit for each pair of tiles and query
            bits = np.unpackbits(np.frombuffer(r["bits"], np.uint8))
            rows = alive[r["a"] : r["a"] + max(1, min(t, CELLS // t))]
            rows |= bits[: rows.size].reshape(rows.shape).astype(np.bool_)
        alive = np.packbits(alive | alive.T)
    return _together_counted(evidence, n, queries, sigma, top, ordered, None, None if alive is None else (tiles, alive))


def _together_counted(evidence: DataFrame, n: int, queries: Sequence[int], sigma: int, top: int | None, ordered: bool, tiles: np.ndarray | None, allowed: tuple[np.ndarray, np.ndarray] | None) -> DataFrame:
    size = max(1, min(n, CELLS // n))

    def whole_users(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, rows, most = [], 0, CHUNK
        for d in batches:
            if not len(d):
                continue
            held.append(d)
            rows += len(d)
            if ordered and rows >= most:
                d = pd.concat(held, ignore_index=True)
                last = int(np.flatnonzero((d["user_id"] == d["user_id"].iloc[-1]).to_numpy())[0])
                if last:
                    yield d.iloc[:last]
                held = [d.iloc[last:]]
                rows = len(held[0])
                most = max(CHUNK, 2 * rows)
        if held:
            yield pd.concat(held, ignore_index=True)

    def tally(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        keys, counts, raw = ([[] for _ in queries] for _ in range(3))

        def settle(q: int) -> None:
            if raw[q]:
                k, c = np.unique(np.concatenate(raw[q]), return_counts=True)
                keys[q].append(k)
                counts[q].append(c.astype(np.int64))
                raw[q] = []
            if len(keys[q]) > 1:
                k, c = _summed(keys[q], counts[q])
                keys[q], counts[q] = [k], [c]

        for d in whole_users(batches):
            user, i, mask = pd.factorize(d["user_id"])[0], d["i"].to_numpy(np.int64), d["mask"].to_numpy(np.int64)
            if tiles is not None:  # a tile has the keywords of all its places
                key = user * n + tiles[i]
                by = np.argsort(key, kind="stable")
                key = key[by]
                first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
                user, i, mask = key[first] // n, key[first] % n, np.bitwise_or.reduceat(mask[by], first)
            elif not ordered:
                by = np.argsort(user, kind="stable")
                user, i, mask = user[by], i[by], mask[by]
            for q, w in enumerate(queries):
                for k in _together(user, i, mask, int(w), n, allowed):
                    raw[q].append(k)
                    if sum(map(len, raw[q])) >= 6 * CHUNK:
                        settle(q)
        for q in range(len(queries)):
            settle(q)
            if keys[q]:
                k, c = keys[q][0], counts[q][0]
                cut = np.searchsorted(k, np.arange(0, n, size) * n)
                for a, lo, hi in zip(range(0, n, size), cut, [*cut[1:], len(k)], strict=True):
                    if lo < hi:
                        gaps = np.diff(k[lo:hi] - a * n, prepend=0)
                        yield pd.DataFrame({"q": [q], "a": [a], "data": [zlib.compress(np.stack([gaps, c[lo:hi]]).astype("<u4").tobytes(), 1)]})

    def merge(key: tuple, parts: pd.DataFrame) -> pd.DataFrame:
        q, a = key
        total = np.zeros((1, (min(n, a + size) - a) * n), np.int64)
        for data in parts["data"]:
            _add_packed(total, data)
        if tiles is not None:
            return pd.DataFrame({"q": [q], "a": [a], "bits": [np.packbits(total[0] >= sigma).tobytes()]})
        formed, least = int(np.count_nonzero(total)), sigma
        if top is not None and formed > top:
            least = max(sigma, int(np.partition(total[0], -top)[-top]))
        cells = np.flatnonzero(total[0] >= least)
        out = pd.DataFrame({"q": q, "i": cells // n + a, "j": cells % n, "support": total[0, cells], "cover": None, "eligible_cover": None})
        return pd.concat([out, pd.DataFrame({"q": [q], "i": [-1], "j": [-1], "support": [0], "cover": [formed], "eligible_cover": [0]})], ignore_index=True)

    parts = evidence.select("user_id", "i", "mask").mapInPandas(tally, "q int, a int, data binary")
    return parts.groupBy("q", "a").applyInPandas(merge, "q int, a int, bits binary" if tiles is not None else "q int, i int, j int, support long, cover long, eligible_cover long")


def tiled(x: np.ndarray, y: np.ndarray, side: int, most: int) -> np.ndarray | None:
    """The number of the square tile of each place; tiles grow until there are few enough. None for so few places that each is its own tile."""
    if len(x) <= most:
        return None
    while True:
        cell = np.stack([x // side, y // side])
        tile = np.unique(cell, axis=1, return_inverse=True)[1].reshape(-1)
        if tile.max() < most:
            return tile
        side *= 2


def bitmap(chosen: DataFrame, n: int) -> np.ndarray:
    """The pairs (i, j) as bits, n * n of them."""
    at = chosen.select((F.col("i").cast("long") * n + F.col("j")).alias("at")).toPandas()["at"].to_numpy()  # eight bytes a pair, of n places
    bits = np.zeros(n * n, np.bool_)
    bits[at] = True
    return np.packbits(bits)


def dealt(evidence: DataFrame, rows: int) -> DataFrame:
    """evidence with the rows of a user together, in as few partitions as their number allows."""
    least = evidence.sparkSession.sparkContext.defaultParallelism
    return evidence.repartition(max(1, min(least, rows // 20_000), -(-rows // ROWS)), "user_id")


def formed(base: DataFrame, chosen: DataFrame, carried: Sequence[str] = ()) -> DataFrame:
    """(user_id, p1, p2, m1, m2, carried): the users' rows of the chosen pairs (p1, p2), and no other pairs.

    base: (user_id, p1, mask, carried).
    """
    left = base.select("user_id", "p1", F.col("mask").alias("m1"), *carried).join(chosen.select("p1", "p2"), "p1")
    right = base.select("user_id", F.col("p1").alias("p2"), F.col("mask").alias("m2")).join(chosen.select("p2").distinct(), "p2", "left_semi")
    return left.join(right, ["user_id", "p2"])
