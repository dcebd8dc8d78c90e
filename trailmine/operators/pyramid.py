"""A quadtree with users per keyword and node, and the walk that leaves out places without enough cover."""

from __future__ import annotations

import heapq
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import geo
from ..plans import cut
from ..schema import MiningStats

#: Nodes that a walk on the driver may hold.
DRIVER_NODES = 50_000


@dataclass
class Pyramid:
    """counts (level, cell, kw, users) for all levels, places (place_id, x, y, cell) by leaf cell, and the root square."""

    counts: DataFrame
    places: DataFrame
    x0: int
    y0: int
    side: int
    levels: int


def build(posts: DataFrame, places: DataFrame, levels: int = 5) -> Pyramid:
    """Counts of distinct users; the root square holds all posts and all places, so every place is in a node."""
    ok = posts.where("user_id is not null and gx is not null and gy is not null")
    points = ok.select(F.col("gx").alias("x"), F.col("gy").alias("y")).unionByName(places.select("x", "y"))
    box = points.agg(F.min("x").alias("a"), F.min("y").alias("b"), F.max("x").alias("c"), F.max("y").alias("d")).first()
    x0, y0 = box["a"] or 0, box["b"] or 0
    need = max((box["c"] or 0) - x0, (box["d"] or 0) - y0) + 1
    unit = 1 << levels
    side = -(-need // unit) * unit  # a whole number of leaf cells
    leaf = lambda x, y: geo.morton(geo.cell(x - F.lit(x0), side // unit), geo.cell(y - F.lit(y0), side // unit), levels)
    tagged = ok.select("user_id", leaf(F.col("gx"), F.col("gy")).alias("leaf"), F.explode("kws").alias("kw")).distinct()
    each = tagged.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(levels))))
    each = each.select("level", F.expr(f"shiftright(leaf, cast(2 * ({levels} - level) as int))").alias("cell"), "kw", "user_id").distinct()
    counts = each.groupBy("level", "cell", "kw").agg(F.count("*").alias("users"))
    kept = places.where("place_id is not null and x is not null and y is not null").select("place_id", "x", "y", leaf(F.col("x"), F.col("y")).alias("cell"))
    return Pyramid(counts, kept, x0, y0, side, levels)


def scores(p: Pyramid, query: Sequence[str], posts: DataFrame | None = None, score: str = "sum") -> DataFrame:
    """(level, cell, a): a node's score for the keywords, over all levels; cells with places only have 0.

    sum adds the keywords' users; distinct counts users with any of them, a tighter bound that needs the posts.
    """
    if score == "sum":
        a = p.counts.where(F.col("kw").isin(list(query))).groupBy("level", "cell").agg(F.sum("users").alias("a"))
    else:
        ok = posts.where("user_id is not null and gx is not null and gy is not null").where(F.arrays_overlap("kws", F.array(*[F.lit(q) for q in query])))
        unit = p.side // (1 << p.levels)
        leaf = geo.morton(geo.cell(F.col("gx") - F.lit(p.x0), unit), geo.cell(F.col("gy") - F.lit(p.y0), unit), p.levels)
        each = ok.select("user_id", leaf.alias("leaf")).distinct().withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(p.levels))))
        a = each.groupBy("level", F.expr(f"shiftright(leaf, cast(2 * ({p.levels} - level) as int))").alias("cell")).agg(F.count_distinct("user_id").alias("a"))
    cells = p.places.select("cell").distinct().withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(p.levels))))
    cells = cells.select("level", F.expr(f"shiftright(cell, cast(2 * ({p.levels} - level) as int))").alias("cell")).distinct()
    return cells.join(a, ["level", "cell"], "full_outer").select("level", "cell", F.coalesce("a", F.lit(0)).cast("long").alias("a"))


def _rectangle(level: Column | int, cell: Column, p: Pyramid) -> tuple[Column, Column, Column, Column]:
    """Inclusive bounds (x1, y1, x2, y2) of a node's whole-number points."""
    ix, iy = geo.unmorton(cell, p.levels)
    level = level if isinstance(level, Column) else F.lit(level)
    side = F.expr(f"{p.side}") / F.pow(F.lit(2), level)
    side = side.cast("long")
    return F.lit(p.x0) + ix * side, F.lit(p.y0) + iy * side, F.lit(p.x0) + (ix + 1) * side - 1, F.lit(p.y0) + (iy + 1) * side - 1


def bounds(undecided: DataFrame, cover: DataFrame, eps: int, p: Pyramid, level: int) -> DataFrame:
    """(cell, b): for each undecided cell of a level, the scores of the cover's nodes within eps of it, itself included.

    The cover's nodes are of this level or above and do not overlap. An undecided cell looks up, at
    each level, the cells that its rectangle widened by eps meets: an equi-join on (level, cell).
    """
    x1, y1, x2, y2 = _rectangle(level, F.col("cell"), p)
    d = undecided.select("cell", x1.alias("x1"), y1.alias("y1"), x2.alias("x2"), y2.alias("y2"))
    d = d.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(level)))).withColumn("side", F.expr(f"shiftright({p.side}L, k)")).withColumn("top", F.expr("shiftleft(1L, k) - 1"))

    def span(low: str, high: str, origin: int) -> Column:
        first = F.greatest(F.lit(0).cast("long"), F.floor((F.col(low) - F.lit(eps + origin)) / F.col("side")).cast("long"))
        return F.explode(F.sequence(first, F.least(F.col("top"), F.floor((F.col(high) + F.lit(eps - origin)) / F.col("side")).cast("long"))))

    d = d.withColumn("ix", span("x1", "x2", p.x0)).withColumn("iy", span("y1", "y2", p.y0))
    look = d.select("cell", "x1", "y1", "x2", "y2", "k", geo.morton(F.col("ix"), F.col("iy"), p.levels).alias("other"))
    c = cover.select(F.col("level").alias("k"), F.col("cell").alias("other"), "a")
    met = look.join(c, ["k", "other"])
    ox1, oy1, ox2, oy2 = _rectangle(F.col("k"), F.col("other"), p)
    dx = F.greatest(F.lit(0), ox1 - F.col("x2"), F.col("x1") - ox2)
    dy = F.greatest(F.lit(0), oy1 - F.col("y2"), F.col("y1") - oy2)
    return met.where(dx * dx + dy * dy <= eps * eps).groupBy("cell").agg(F.sum("a").alias("b"))


def candidate_places(p: Pyramid, query: Sequence[str], eps: int, sigma: int, stats: MiningStats | None = None, traversal: str = "auto", posts: DataFrame | None = None, score: str = "sum") -> DataFrame:
    """(place_id, x, y): every place that can have a cover of sigma or more.

    All posts near a place of a node lie in cover nodes within eps of the node, and each user who is
    counted there adds one or more to a score, so a node whose scores within eps stay below sigma has
    no such place. The cover is all nodes that were not opened: open, pruned and finished ones.

    level walks all nodes of a level at once; best_first keeps a priority queue on the driver; auto takes
    the queue for up to DRIVER_NODES nodes, by their counted number, and else walks by level.
    """
    stats = stats if stats is not None else MiningStats()
    nodes = cut(scores(p, query, posts, score))
    if traversal == "best_first" or traversal == "auto" and nodes.count() <= DRIVER_NODES:
        return _best_first(p, nodes, eps, sigma, stats)
    front = nodes.where("level = 0").select("level", "cell", "a")
    closed = nodes.where("level < 0").select("level", "cell", "a")  # pruned nodes, which stay in the cover
    for level in range(p.levels + 1):
        cover = front.unionByName(closed)
        low = front.where(F.col("a") < sigma).select("cell")
        if low.limit(1).count():
            b = bounds(low, cover, eps, p, level)
        else:
            b = low.withColumn("b", F.lit(0).cast("long"))
        judged = cut(front.join(b, "cell", "left").withColumn("live", (F.col("a") >= sigma) | (F.coalesce("b", F.lit(0)) >= sigma)).select("level", "cell", "a", "live"))
        live, n = judged.where("live").select("level", "cell", "a"), judged.count()
        opened = live.count()
        stats.nodes_opened += opened
        stats.nodes_pruned += n - opened
        if level == p.levels or not opened:
            front = live
            break
        closed = closed.unionByName(judged.where("not live").select("level", "cell", "a"))
        kids = nodes.where(F.col("level") == level + 1)
        front = kids.join(live.select(F.col("cell").alias("up")), F.expr("shiftright(cell, 2)") == F.col("up"), "left_semi").select("level", "cell", "a")
    return p.places.join(front.select("cell"), "cell", "left_semi").select("place_id", "x", "y")


def _best_first(p: Pyramid, nodes: DataFrame, eps: int, sigma: int, stats: MiningStats) -> DataFrame:
    """The same with a priority queue over the collected node table; for small pyramids."""
    table = {(r["level"], r["cell"]): r["a"] for r in nodes.collect()}

    def rect(level, cell):
        ix = sum((cell >> 2 * i & 1) << i for i in range(p.levels))
        iy = sum((cell >> 2 * i + 1 & 1) << i for i in range(p.levels))
        s = p.side >> level
        return p.x0 + ix * s, p.y0 + iy * s, p.x0 + (ix + 1) * s - 1, p.y0 + (iy + 1) * s - 1

    def around(x1, y1, x2, y2):
        """Sum of the cover's scores within eps: at each level, the cells that the widened rectangle meets are looked up."""
        total = 0
        for k in range(p.levels + 1):
            if not held[k]:
                continue
            s, top = p.side >> k, (1 << k) - 1
            for ix in range(max(0, (x1 - eps - p.x0) // s), min(top, (x2 + eps - p.x0) // s) + 1):
                for iy in range(max(0, (y1 - eps - p.y0) // s), min(top, (y2 + eps - p.y0) // s) + 1):
                    a = held[k].get((ix, iy))
                    if a is not None:
                        u, v = p.x0 + ix * s, p.y0 + iy * s
                        dx, dy = max(0, u - x2, x1 - u - s + 1), max(0, v - y2, y1 - v - s + 1)
                        total += a if dx * dx + dy * dy <= eps * eps else 0
        return total

    def place(level, cell):
        x, y, _, _ = rect(level, cell)
        return (x - p.x0) // (p.side >> level), (y - p.y0) // (p.side >> level)

    queue = [(-table.get((0, 0), 0), 0, 0)]
    held = [{} for _ in range(p.levels + 1)]  # nodes in the queue, pruned, or finished, by level and place
    held[0][0, 0] = table.get((0, 0), 0)
    kept = []
    while queue:
        a, level, cell = heapq.heappop(queue)
        live = -a >= sigma or around(*rect(level, cell)) >= sigma
        if not live:
            stats.nodes_pruned += 1
            continue
        stats.nodes_opened += 1
        if level == p.levels:
            kept.append(cell)
            continue
        held[level].pop(place(level, cell), None)
        for kid in range(4 * cell, 4 * cell + 4):
            if (level + 1, kid) in table:
                held[level + 1][place(level + 1, kid)] = table[level + 1, kid]
                heapq.heappush(queue, (-table[level + 1, kid], level + 1, kid))
    return p.places.where(F.col("cell").isin(kept) if kept else F.lit(False)).select("place_id", "x", "y")
