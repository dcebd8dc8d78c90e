"""Exact top-k by inner product with M-trees.

The score is turned into a metric: with one more coordinate sqrt(M - |x|^2), M the largest
squared norm, the Euclidean distance to a query (with 0 there) falls as the inner product grows.
Rows go to the nearest of at most ``PIVOTS`` pivots (taken from a bounded sample; every row is
indexed), a pivot's cell is dealt by id hash into trees of about ``TREE_ROWS`` rows, and each tree
is an M-tree of pages: routing entries with a covering radius and a distance to the parent, leaf
entries with a distance to the parent. A query searches best-first: nodes in the order of their
least possible distance, skipping entries that the stored distances exclude by the triangle
inequality, until nothing nearer than the k-th result is left. First each query searches the tree
that it lies in; that bounds which other cells can matter, and blocks of queries meet the trees of
those cells by a join on the cell. Trees and blocks travel as rows of bounded size.

Defined cases: a null vector, or one with null or non-finite components, takes no part, nor does a
row with a null id; vectors of different length are not compared; ties go to the smaller id; rows
that share an id are one candidate each, and a query meets every row but those of its own id;
an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .shared import Scratch, by_key, group_bounds, whole_groups

PIVOTS = 256
TREE_ROWS = 4096
PAGE = 128
FAN_OUT = 16
QUERY_BLOCK = 256


class MTree:
    """Bulk-loaded M-tree over augmented vectors, kept as flat arrays of pages.

    Node i: pivot row, covering radius, distance to its parent's pivot; children or a leaf page.
    """

    def __init__(self, ids: np.ndarray, x: np.ndarray, extra: np.ndarray):
        self.ids, self.x, self.extra = ids, x, extra
        self.full = np.column_stack((x, extra))
        self.pivot: list[int] = []
        self.radius: list[float] = []
        self.to_parent: list[float] = []
        self.kids: list[np.ndarray | None] = []
        self.page: list[tuple[np.ndarray, np.ndarray] | None] = []
        self._load(np.arange(len(ids)))

    def _node(self, rows: np.ndarray, pivot: int, parent: int | None) -> int:
        d = np.sqrt(((self.full[rows] - self.full[pivot]) ** 2).sum(axis=1))
        self.pivot.append(pivot)
        self.radius.append(float(d.max()))
        self.to_parent.append(0.0 if parent is None else float(np.sqrt(((self.full[pivot] - self.full[parent]) ** 2).sum())))
        self.kids.append(None)
        self.page.append((rows, d))
        return len(self.pivot) - 1

    def _load(self, rows: np.ndarray) -> None:
        todo = [self._node(rows, int(rows[0]), None)]
        while todo:
            at = todo.pop()
            rows, _ = self.page[at]
            if len(rows) <= PAGE:
                continue
            heads = rows[np.linspace(0, len(rows) - 1, FAN_OUT).astype(int)]
            f = self.full
            d2 = (f[rows] ** 2).sum(axis=1)[:, None] - 2 * f[rows] @ f[heads].T + (f[heads] ** 2).sum(axis=1)
            home = d2.argmin(axis=1)
            parts = [rows[home == k] for k in range(len(heads))]
            if max(map(len, parts)) == len(rows):  # all alike: pages by position
                parts = np.array_split(rows, FAN_OUT)
            kids = [self._node(p, int(p[0]) if heads[k] not in p else int(heads[k]), self.pivot[at]) for k, p in enumerate(parts) if len(p)]
            self.kids[at], self.page[at] = np.array(kids), None
            todo += kids

    def seal(self) -> None:
        self.pivots = np.array(self.pivot)
        self.radii, self.parents = np.array(self.radius), np.array(self.to_parent)

    def nearest(self, qid: int, q: np.ndarray, k: int, span: float, start: float) -> list[tuple[float, int]]:
        """Up to k (score, id), best first, of what scores start or more; span: |q|^2 + M, which turns a score into a distance."""
        best: list[tuple[float, int]] = []  # heap of (score, -id): the worst first
        least, slack = start, 1e-7 * (1 + span)
        reach = np.sqrt(max(0.0, span - 2 * least) + slack) if np.isfinite(least) else np.inf
        root = np.sqrt(max(0.0, span - 2 * float(self.x[self.pivot[0]] @ q)))
        heap = [(root - self.radius[0], 0, root)]
        while heap:
            low, at, d = heapq.heappop(heap)
            if low > reach + slack:
                break
            kids = self.kids[at]
            if kids is not None:
                kids = kids[np.abs(d - self.parents[kids]) - self.radii[kids] <= reach + slack]
                if len(kids):
                    dk = np.sqrt(np.maximum(0.0, span - 2 * (self.x[self.pivots[kids]] @ q)))
                    lows = dk - self.radii[kids]
                    for i in np.flatnonzero(lows <= reach + slack).tolist():
                        heapq.heappush(heap, (float(lows[i]), int(kids[i]), float(dk[i])))
                continue
            rows, dp = self.page[at]
            rows = rows[np.abs(d - dp) <= reach + slack]
            if not len(rows):
                continue
            score = self.x[rows] @ q
            fit = score >= least
            for s, i in zip(score[fit].tolist(), self.ids[rows[fit]].tolist(), strict=True):
                if i == qid:
                    continue
                if len(best) < k:
                    heapq.heappush(best, (s, -i))
                elif (s, -i) > best[0]:
                    heapq.heapreplace(best, (s, -i))
            if len(best) == k and best[0][0] > least:
                least = best[0][0]
                reach = np.sqrt(max(0.0, span - 2 * least) + slack)
        return sorted(((s, -i) for s, i in best), key=lambda r: (-r[0], r[1]))


def _pack(a: np.ndarray) -> bytes:
    """float32 where that is exact, else float64."""
    small = a.astype("<f4")
    return (small if (small == a).all() else a.astype("<f8")).tobytes()


def _unpack(raw: bytes, rows: int, dims: int) -> np.ndarray:
    return np.frombuffer(raw, "<f4" if len(raw) == 4 * rows * dims else "<f8").reshape(rows, dims).astype(np.float64)


def usable(vec: Column) -> Column:
    """Not null, not empty, every component finite."""
    return vec.isNotNull() & (F.size(vec) > 0) & F.forall(vec, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))


def top_k(spark: SparkSession, df: DataFrame, is_query: Column, k: int, id_col: str = "vec_id", vec_col: str = "embedding", pivots: int = PIVOTS, tree_rows: int = TREE_ROWS) -> DataFrame:
    """(query_id, rank, id_col, score) of each query row's k highest inner products with the other rows."""
    scratch = Scratch(spark, "mtree")
    base = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("v"), is_query.alias("asks"))
    base = base.where(F.col("id").isNotNull() & F.coalesce(usable(F.col("v")), F.lit(False))).withColumn("dims", F.size("v"))
    norm = F.aggregate("v", F.lit(0.0), lambda a, x: a + x * x)
    tops = {r["dims"]: r["m"] for r in base.groupBy("dims").agg(F.max(norm).alias("m")).collect()}  # one row a vector length
    sample = base.select("dims", "v", F.xxhash64("id").alias("h")).orderBy("h", "v").limit(pivots).collect()  # bounded by pivots
    heads: dict[int, np.ndarray] = {}
    for d, m in tops.items():
        x = np.array([r["v"] for r in sample if r["dims"] == d] or [[0.0] * d])
        heads[d] = np.column_stack((x, np.sqrt(np.maximum(0.0, m - (x**2).sum(axis=1)))))

    def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for d, part in b.groupby("dims"):
                x = np.stack(part["v"].to_numpy())
                e = np.sqrt(np.maximum(0.0, tops[d] - (x**2).sum(axis=1)))
                f, p = np.column_stack((x, e)), heads[d]
                d2 = (f**2).sum(axis=1)[:, None] - 2 * f @ p.T + (p**2).sum(axis=1)
                cell = d2.argmin(axis=1)
                yield pd.DataFrame({"id": part["id"], "v": list(x), "asks": part["asks"].fillna(False).astype(bool), "dims": d, "cell": cell, "far": np.sqrt(((f - p[cell]) ** 2).sum(axis=1))})

    rows = scratch.keep(base.mapInPandas(assign, "id long, v array<double>, asks boolean, dims int, cell int, far double"), "rows")
    cells = {(r["dims"], r["cell"]): (r["n"], r["far"]) for r in rows.groupBy("dims", "cell").agg(F.count("*").alias("n"), F.max("far").alias("far")).collect()}  # at most pivots rows a length
    plan = spark.createDataFrame([(*key, -(-n // tree_rows)) for key, (n, _) in cells.items()], "dims int, cell int, trees int")
    rows = rows.join(F.broadcast(plan), ["dims", "cell"]).withColumn("tree", F.pmod(F.xxhash64("id"), F.col("trees")).cast("int"))
    rows = rows.withColumn("key", F.xxhash64("dims", "cell", "tree"))

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in whole_groups(batches, "key"):
            cuts, out = group_bounds(b["key"].to_numpy()), []
            for at, to in zip(cuts, cuts[1:], strict=False):
                g = b.iloc[at:to]
                out.append((g["dims"].iat[0], g["cell"].iat[0], g["tree"].iat[0], len(g), g["id"].to_numpy("<i8").tobytes(), _pack(np.stack(g["v"].to_numpy()))))
            yield pd.DataFrame(out, columns=["dims", "cell", "tree", "n", "ids", "x"])

    trees = by_key(rows.select("key", "dims", "cell", "tree", "id", "v"), "key").mapInPandas(build, "dims int, cell int, tree int, n int, ids binary, x binary")
    trees = scratch.keep(trees, "trees")
    asked = rows.where("asks").select("dims", "cell", "tree", "id", "v")

    def blocks(q: DataFrame, *keys: str) -> DataFrame:
        """Queries of a key as rows of at most QUERY_BLOCK of them."""
        place = F.floor((F.row_number().over(W.partitionBy(*keys, "salt").orderBy("id")) - 1) / QUERY_BLOCK)
        q = q.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(64))).withColumn("place", place)
        return q.groupBy(*keys, "salt", "place").agg(F.collect_list(F.struct("id", "v", "floor", "skip")).alias("asks"))

    def search(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: tuple[tuple, MTree] | None = None
        for b in batches:
            for r in b.itertuples(index=False):
                key, top = (r.dims, r.cell, r.tree), tops[r.dims]
                if held is None or held[0] != key:
                    x = _unpack(r.x, r.n, r.dims)
                    tree = MTree(np.frombuffer(r.ids, "<i8"), x, np.sqrt(np.maximum(0.0, top - (x**2).sum(axis=1))))
                    tree.seal()
                    held = (key, tree)
                out = []
                for a in r.asks:
                    if (r.cell, r.tree) == (a["skip"] // (1 << 32), a["skip"] % (1 << 32)):
                        continue
                    q = np.asarray(a["v"], dtype=np.float64)
                    for score, i in held[1].nearest(a["id"], q, k, float(q @ q) + top, a["floor"]):
                        out.append((a["id"], i, int(score), a["skip"]))
                if out:
                    yield pd.DataFrame(out, columns=["query_id", "id", "score", "home"])

    found_kind = "query_id long, id long, score long, home long"
    here = asked.withColumns({"floor": F.lit(float("-inf")), "skip": F.lit(-1).cast("long")})
    near = blocks(here, "dims", "cell", "tree").join(trees, ["dims", "cell", "tree"]).mapInPandas(search, found_kind)
    near = scratch.keep(near.drop("home"), "near")
    # The k-th score so far, where there are k; it bounds the cells that can hold better ones.
    floors = near.groupBy("query_id").agg(F.count("*").alias("n"), F.min("score").alias("low"))
    floors = floors.select(F.col("query_id").alias("id"), F.when(F.col("n") >= k, F.col("low").cast("double")).otherwise(F.lit(float("-inf"))).alias("floor"))
    reach = {d: [(c, f) for (dd, c), (_, f) in cells.items() if dd == d] for d in tops}

    def route(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for d, part in b.groupby("dims"):
                q, p = np.stack(part["v"].to_numpy()), heads[d]
                c = np.array([x[0] for x in reach[d]])
                far = np.array([x[1] for x in reach[d]])
                span = (q**2).sum(axis=1) + tops[d]
                dist = np.sqrt(np.maximum(0.0, (q**2).sum(axis=1)[:, None] - 2 * q @ p[c, :-1].T + (p[c] ** 2).sum(axis=1)))
                bound = np.sqrt(np.maximum(0.0, span - 2 * part["floor"].to_numpy()))
                i, j = np.nonzero(dist - far <= bound[:, None] + 1e-6 * (1 + np.sqrt(span))[:, None])
                if len(i):
                    t = part.iloc[i]
                    yield pd.DataFrame({"dims": d, "cell": c[j], "id": t["id"].to_numpy(), "v": t["v"].to_numpy(), "floor": t["floor"].to_numpy(), "skip": t["skip"].to_numpy()})

    wide = asked.join(floors, "id", "left").select("dims", "id", "v", F.coalesce("floor", F.lit(float("-inf"))).alias("floor"), (F.col("cell").cast("long") * F.lit(1 << 32) + F.col("tree")).alias("skip"))
    wide = wide.mapInPandas(route, "dims int, cell int, id long, v array<double>, floor double, skip long")
    rest = blocks(wide, "dims", "cell").join(trees, ["dims", "cell"]).mapInPandas(search, found_kind).drop("home")
    both = near.unionByName(rest)
    best = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "id"))
    return both.withColumn("rank", best).where(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(id_col), "score")
