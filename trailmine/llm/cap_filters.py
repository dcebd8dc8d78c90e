"""Embedding near-duplicates through spherical-cap filters.

Each of ``codes`` independent structured codes rotates the space, cuts it into ``parts`` parts and
has a small book of unit directions for each; a filter is one direction of every part, so that
``book ** parts`` filters come from ``parts * book`` inner products. List-decoding walks the parts'
directions best first and finds exactly the filters whose inner product exceeds the cap's height.
Close vectors share a filter with high probability, other ones hardly ever; the more codes, the
fewer close pairs without a common filter.

Keys first: vectors join on (label, filter) through 16-byte rows; filters that only one vector
exceeds go, and only what remains meets its vectors. A bucket above ``block_rows`` is cut
into blocks that meet pairwise. Within a task, blocks are verified by matrix products in double
precision; a pair counts in its first common filter only. What leaves a task is one row
per vector and bucket (number of links, smallest linked vector), never pairs. Vectors with equal
components and label are one representative with a weight.

Defined cases: null, zero or non-finite vectors, null labels and null ids link with nothing; rows
that share an id are one node, repeated rows (same id, label and vector) count once; an empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .metric_search import usable
from .shared import Scratch, by_key, components, group_bounds, whole_groups

#: With these, a vector of 64 components exceeds some 80 filters (1 in 100: under 22), and of
#: 3,000 simulated pairs at a cosine of 0.98 none was without a common one. For labels of far more
#: than a million vectors, a larger book keeps the buckets small.
CODES = 6
PARTS = 2
BOOK = 512
#: Height of the caps in standard deviations of a random direction's inner product.
HEIGHT = 3.7
BLOCK_ROWS = 2048
#: Buckets of up to so many rows are looked through together first.
SMALL = 8


class ProductCode:
    """One structured random product code for a dimension: filters above the height, by list-decoding."""

    def __init__(self, dims: int, code: int, parts: int = PARTS, book: int = BOOK, height: float = HEIGHT):
        rng = np.random.default_rng((20_001, dims, code))
        self.turn = np.linalg.qr(rng.standard_normal((dims, dims)))[0]
        self.parts, self.book = max(1, min(parts, dims)), book
        self.cuts = [dims * i // self.parts for i in range(self.parts + 1)]
        self.books = []
        for a, b in zip(self.cuts, self.cuts[1:], strict=False):
            w = rng.standard_normal((b - a, book))
            self.books.append(w / np.linalg.norm(w, axis=0) / np.sqrt(self.parts))
        self.height = min(height / np.sqrt(dims), 0.9)

    def filters(self, unit: np.ndarray) -> list[np.ndarray]:
        """For each unit vector, the filters that it exceeds the height of."""
        turned = unit @ self.turn
        scores = [turned[:, a:b] @ w for (a, b), w in zip(zip(self.cuts, self.cuts[1:], strict=False), self.books, strict=True)]
        order = [np.argsort(-s, axis=1) for s in scores]
        ranked = [np.take_along_axis(s, o, axis=1) for s, o in zip(scores, order, strict=True)]
        most = np.cumsum([r[:, 0] for r in ranked][::-1], axis=0)[::-1]  # the best that the parts from i on can add
        out = []
        for v in range(len(unit)):
            sums, names = np.zeros(1), np.zeros(1, np.int64)
            for i in range(self.parts):
                rest = most[i + 1][v] if i + 1 < self.parts else 0.0
                total = sums[:, None] + ranked[i][v]
                keep = total + rest >= self.height
                wide = int(keep.sum(axis=1).max(initial=0))  # directions are in falling order: a prefix remains
                keep = keep[:, :wide]
                names = (names[:, None] * self.book + order[i][v][:wide])[keep]
                sums = total[:, :wide][keep]
            out.append(names)
        return out


def _unit(vectors: pd.Series) -> np.ndarray:
    """Rows of length one, in double precision."""
    x = np.stack(vectors.to_numpy()).astype(np.float64)
    x /= np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _partials(rid: np.ndarray, unit: np.ndarray, weight: np.ndarray, filters: list, key: int, side: np.ndarray, threshold: float) -> pd.DataFrame:
    """Links of one bucket or of one pair of its blocks: (rid, links, low)."""
    names = np.array(sorted({f for fs in filters for f in fs if f < key}), dtype=np.int64)
    earlier = np.zeros((len(rid), len(names)), np.float32)
    for i, fs in enumerate(filters):
        fs = np.asarray(fs, dtype=np.int64)
        earlier[i, np.searchsorted(names, fs[fs < key])] = 1
    two = side.any() and not side.all()
    a, b = (np.flatnonzero(~side), np.flatnonzero(side)) if two else (np.arange(len(rid)),) * 2
    close = unit[a] @ unit[b].T >= threshold
    if not two:
        np.fill_diagonal(close, False)
    low = rid.copy()
    first = close & (earlier[a] @ earlier[b].T == 0)
    links = np.zeros(len(rid), np.int64)
    np.add.at(links, a, first @ weight[b])
    if two:
        np.add.at(links, b, first.T @ weight[a])
    # Smallest vector that each one links with directly; the components are put together afterwards.
    big = np.iinfo(np.int64).max
    for mine, other, m in ((a, b, close), (b, a, close.T)) if two else ((a, b, close),):
        best = np.where(m, rid[other], big).min(axis=1, initial=big)
        low[mine] = np.minimum(low[mine], best)
    told = (links > 0) | (low != rid)
    return pd.DataFrame({"rid": rid[told], "links": links[told], "low": low[told]})


def near_duplicates(spark: SparkSession, df: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vec_col: str = "embedding", label_col: str = "label", codes: int = CODES, book: int = BOOK, height: float = HEIGHT, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(id_col, n_links, component_id, kept) for each row."""
    scratch = Scratch(spark, "caps")
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v"), F.col(label_col).cast("string").alias("label"))
    fit = F.coalesce(usable(F.col("v")) & F.exists("v", lambda x: x != 0), F.lit(False)) & F.col("label").isNotNull() & F.col("id").isNotNull()
    same = rows.where(fit).groupBy("label", "v").agg(F.min("id").alias("rid"), F.count_distinct("id").alias("weight"))
    same = scratch.keep(same, "same")

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        made: dict[int, list[ProductCode]] = {}
        for b in batches:
            for d, part in b.groupby(b["v"].map(len)):
                if d not in made:
                    made[d] = [ProductCode(d, c, book=book, height=height) for c in range(codes)]
                x = _unit(part["v"])
                per = book ** made[d][0].parts
                lists = [np.concatenate([f + c * per for c, f in enumerate(fs)]) for fs in zip(*(code.filters(x) for code in made[d]), strict=True)]
                counts = [len(f) for f in lists]
                yield pd.DataFrame({"rid": np.repeat(part["rid"].to_numpy(), counts), "label": np.repeat(part["label"].to_numpy(), counts), "dims": d, "f": np.concatenate(lists)})

    keys = same.select("rid", "label", "v").mapInPandas(decode, "rid long, label string, dims int, f long")
    keys = keys.select("rid", "label", "f", F.xxhash64("label", "dims", "f").alias("bucket"))
    keys = scratch.keep(keys, "keys")
    sizes = keys.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1")
    met = keys.join(sizes, "bucket").withColumn("blocks", F.ceil(F.col("n") / block_rows).cast("int"))
    met = scratch.keep(met.withColumn("mine", F.pmod(F.xxhash64("rid"), F.col("blocks")).cast("int")), "met")
    lists = met.groupBy("rid", "label").agg(F.sort_array(F.collect_set("f")).alias("filters"))  # as many as a vector exceeds
    vectors = same.join(lists, ["rid", "label"]).select("rid", "label", "v", "weight", "filters")
    dealt = met.select("rid", "label", "f", "bucket", "mine", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    dealt = dealt.select("rid", "label", "f", F.xxhash64("bucket", F.least("mine", "other"), F.greatest("mine", "other")).alias("key"), (F.col("mine") > F.col("other")).alias("upper"), (F.col("mine") == F.col("other")).alias("own"))
    # A vector of the first block enters the pair (mine, other) as lower, one of the second as upper.
    dealt = dealt.join(vectors, ["rid", "label"]).select("key", "f", "rid", "upper", "own", "v", "weight", "filters")

    def verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for group in whole_groups(batches, "key"):
            for _, b in group.groupby(group["v"].map(len), sort=False):
                yield from looked_through(b)

    def looked_through(b: pd.DataFrame) -> Iterator[pd.DataFrame]:
        key, x, out = b["key"].to_numpy(), _unit(b["v"]), []
        cuts = group_bounds(key)
        size = np.diff(cuts)
        busy = size > SMALL
        for step in range(1, SMALL):  # small groups: all of the batch's pairs so many rows apart at a time
            i = np.flatnonzero(key[step:] == key[:-step])
            i = i[np.einsum("ij,ij->i", x[i], x[i + step]) >= threshold - 1e-9]
            busy[np.searchsorted(cuts, i, side="right") - 1] = True
        for at, to in zip(cuts[:-1][busy], cuts[1:][busy], strict=True):
            g = b.iloc[at:to]
            side = g["upper"].to_numpy(dtype=bool)
            if not g["own"].iat[0] and (side.all() or not side.any()):
                continue  # the other block is empty
            out.append(_partials(g["rid"].to_numpy(), x[at:to], g["weight"].to_numpy(dtype=np.int64), g["filters"].tolist(), int(g["f"].iat[0]), side, threshold))
        if out:
            yield pd.concat(out, ignore_index=True)

    found = scratch.keep(by_key(dealt, "key").mapInPandas(verify, "rid long, links long, low long"), "found")
    links = found.groupBy("rid").agg(F.sum("links").alias("links"))
    roots = components(scratch, found.select("rid", "low"), "rid", "low")
    reps = same.join(links, "rid", "left").join(roots, F.col("rid") == F.col("node"), "left")
    reps = reps.select("label", "v", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("links"), F.coalesce("root", "rid").alias("root"))
    out = rows.join(reps, ["label", "v"], "left")
    component = F.coalesce("root", "id")
    return out.select(F.col("id").alias(id_col), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(False)).alias("kept"))
