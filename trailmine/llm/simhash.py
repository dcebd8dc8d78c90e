"""SimHash near-duplicates through BK-trees.

Fingerprints: 64 bits over the XXH64 (seed 42) of word shingles. Equal fingerprints collapse to
one row first, so groups of copies cost one row. Two fingerprints that differ in at most
``radius`` bits agree in at least ``extra`` of ``radius + extra`` bit blocks: each distinct
fingerprint goes to one shard per choice of ``extra`` blocks, keyed by those blocks' bits, and
each shard gets its BK-tree (children keyed by their integer Hamming distance to the parent),
searched along the edges within the radius only. Shard trees travel by key and not by
broadcast, because together they grow with the data. A shard returns one row per fingerprint and
local component at most, never all pairs.

Defined cases: a null text counts as empty; no words gives fingerprint zero, which links like
any other; rows with a null id get a fingerprint and a component (null if all ids of it are
null); repeated rows each get their row.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, by_key, components, group_bounds, text_or_empty, whole_groups

SHINGLE_WORDS = 3
RADIUS = 2
EXTRA = 1
#: A shard of more fingerprints than this is linked by common neighbours instead of a tree.
SHARD_ROWS = 20_000
_BLOCK = 1 << 14
#: Bands of least values, and values a band: of the pairs at a Jaccard similarity of 0.8, one in 20 million shares no band.
BANDS, BAND_ROWS = 32, 4
_FACTORS = np.random.default_rng(42).integers(0, 1 << 63, BANDS * BAND_ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_TERMS = np.random.default_rng(43).integers(0, 1 << 63, BANDS * BAND_ROWS, dtype=np.uint64)
#: Bits of a sketch, and the standard deviations that its distance may lie above the one expected: at most one in 20 million pairs of the similarity asked for does.
SKETCH_BITS, SKETCH_MARGIN = 2048, 5.4
_SKETCH_FACTORS = np.random.default_rng(44).integers(0, 1 << 63, SKETCH_BITS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SKETCH_TERMS = np.random.default_rng(45).integers(0, 1 << 63, SKETCH_BITS, dtype=np.uint64)
_MIX = np.uint64(0xFF51AFD7ED558CCD)


def shingles(text: str, words: int = SHINGLE_WORDS) -> np.ndarray:
    """The hashes of a text's shingles in their order; a text of fewer words is one shingle, one of none has none."""
    tokens = text.encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    ends = np.cumsum([len(t) + 1 for t in tokens])
    joined = b" ".join(tokens)
    digest = xxhash.xxh64_intdigest
    if len(tokens) <= words:
        return np.array([digest(joined, 42)], dtype=np.uint64)
    starts = [0, *ends[: len(tokens) - words].tolist()]
    stops = (ends[words - 1 :] - 1).tolist()
    return np.fromiter((digest(joined[a:b], 42) for a, b in zip(starts, stops, strict=True)), np.uint64, len(starts))


def _print(hashes: np.ndarray) -> int:
    ones, n = np.zeros(64, np.int64), len(hashes)
    for at in range(0, n, _BLOCK):
        h = hashes[at : at + _BLOCK].astype("<u8")
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def fingerprint(text: str, words: int = SHINGLE_WORDS) -> int:
    """The 64-bit fingerprint of a text: a bit is one if it is set in over half of the shingles' hashes."""
    return _print(shingles(text, words))


def _least(hashes: np.ndarray, factors: np.ndarray, terms: np.ndarray) -> np.ndarray:
    """The least value of a set under each of the random orders."""
    least, step = np.full(len(factors), (1 << 64) - 1, np.uint64), (1 << 16) // len(factors)
    for at in range(0, len(hashes), step):
        np.minimum(least, (factors[:, None] * hashes[None, at : at + step] + terms[:, None]).min(axis=1), out=least)
    return least


def band_keys(hashes: np.ndarray) -> list[int]:
    """A key for each band of least values under random orders; sets that share a key may resemble each other."""
    if not len(hashes):
        return []
    least = _least(hashes, _FACTORS, _TERMS)
    return [xxhash.xxh64_intdigest(row.tobytes(), k) - (1 << 63) for k, row in enumerate(least.reshape(BANDS, -1))]


def sketch(hashes: np.ndarray) -> np.ndarray:
    """One bit of the least value under each of many orders, as 32 longs: two sets of Jaccard similarity j differ in (1 - j) / 2 of the bits on average."""
    least = _least(np.unique(hashes), _SKETCH_FACTORS, _SKETCH_TERMS)
    least = (least ^ (least >> np.uint64(33))) * _MIX
    least = (least ^ (least >> np.uint64(33))) * _MIX
    return np.packbits((least >> np.uint64(63)).astype(np.uint8), bitorder="little").view(np.int64)


class BKTree:
    """Distinct 64-bit values; ``pairs`` lists all within a radius. All queries walk together, node depth by node depth."""

    def __init__(self, values: np.ndarray):
        self.values = values

    def pairs(self, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (i, j) of positions, i the later, within the radius: each value is looked up among the tree's nodes."""
        v = self.values
        # A node holds its subtree's members and the queries that edges within the radius lead to it.
        stack = [(np.arange(len(v)), np.arange(len(v)))]
        while stack:
            members, queries = stack.pop()
            node = members[0]
            dq = np.bitwise_count(v[queries] ^ v[node])
            near = queries[(dq <= radius) & (queries > node)]
            if len(near):
                yield near, np.full(len(near), node)
            rest = members[1:]
            if not len(rest):
                continue
            dm = np.bitwise_count(v[rest] ^ v[node])
            order = np.argsort(dm, kind="stable")
            cuts = np.flatnonzero(np.diff(dm[order])) + 1
            for child in np.split(rest[order], cuts):
                d = int(np.bitwise_count(v[child[0]] ^ v[node]))
                follow = queries[np.abs(dq.astype(np.int16) - d) <= radius]
                follow = follow[follow > child[0]]
                if len(follow):
                    stack.append((child, follow))


def _roots(n: int, pairs: Iterator[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Smallest position of each position's component."""
    parent = list(range(n))

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for a, b in pairs:
        for i, j in zip(a.tolist(), b.tolist(), strict=True):
            x, y = find(i), find(j)
            if x != y:
                parent[max(x, y)] = min(x, y)
    return np.array([find(i) for i in range(n)], dtype=np.int64)


def _blocks(count: int) -> list[tuple[int, int]]:
    """(lowest bit, width) of count blocks of the 64 bits."""
    cuts = [64 * i // count for i in range(count + 1)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


def _bits(block: tuple[int, int]) -> F.Column:
    at, width = block
    return F.shiftrightunsigned("fp", at).bitwiseAND(F.lit((1 << width) - 1))


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE_WORDS, bands: bool = False) -> DataFrame:
    """(id, tkey, fp): fp as a signed long, tkey a hash of the text; one row per input row. With bands, their keys and the number of different shingles as well."""
    rows = df.select(F.col(id_col).cast("long").alias("id"), text_or_empty(F.col(text_col)).alias("text")).withColumn("tkey", F.xxhash64("text"))

    def stage(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            fp, keys, sizes = np.zeros(len(b), np.uint64), [], []
            for i, t in enumerate(b["text"]):
                h = shingles(t, words)
                fp[i] = _print(h)
                if bands:
                    keys.append(band_keys(h))
                    sizes.append(len(np.unique(h)))
            out = pd.DataFrame({"id": b["id"].astype("Int64"), "tkey": b["tkey"], "fp": fp.view(np.int64)})
            yield out.assign(keys=keys, n=np.array(sizes, np.int64)) if bands else out

    return rows.mapInPandas(stage, "id long, tkey long, fp long" + (", keys array<long>, n long" if bands else ""))


def link_shards(distinct: DataFrame, radius: int = RADIUS, extra: int = EXTRA, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """Edges (a, b) that connect what lies within the radius: in each shard, each fingerprint with its local root.

    A shard of over shard_rows fingerprints is not searched by one task. At an even radius, its
    fingerprints meet at their common neighbours instead: two values differ in the radius at most if
    and only if some value differs from each in half of it at most, so each emits its neighbours
    within half the radius as keys, and the least value of a key links all that share it. That is
    one aggregate, linear in the shard, with nothing left out.
    """
    blocks = _blocks(radius + extra)
    keys = [F.xxhash64(F.lit(k), *[_bits(blocks[i]) for i in c]) for k, c in enumerate(combinations(range(radius + extra), extra))]
    keyed = distinct.select("fp", F.explode(F.array(*keys)).alias("shard"))
    small, edges = keyed, None
    if radius % 2 == 0:
        large = keyed.groupBy("shard").agg(F.count("*").alias("n")).where(F.col("n") > shard_rows).select("shard")
        small = keyed.join(large, "shard", "left_anti")
        crowd = keyed.join(large, "shard", "left_semi").select("fp").distinct()
        flips = [sum(1 << i for i in c) for t in range(radius // 2 + 1) for c in combinations(range(64), t)]
        flips = [m - (1 << 64) if m >> 63 else m for m in flips]
        masks = F.split(F.lit(",".join(map(str, flips))), ",").cast("array<long>")
        met = crowd.select("fp", F.explode(masks).alias("m")).select("fp", F.col("fp").bitwiseXOR(F.col("m")).alias("z"))
        least = met.groupBy("z").agg(F.min("fp").alias("b"), F.count("*").alias("n")).where("n > 1")
        edges = met.join(least, "z").select(F.col("fp").alias("a"), "b").where("a != b").distinct()

    def trees(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in whole_groups(batches, "shard"):
            fp, out = b["fp"].to_numpy(dtype=np.int64), []
            cuts = group_bounds(b["shard"].to_numpy())
            for at, to in zip(cuts, cuts[1:], strict=False):
                if to - at > 1:
                    v = fp[at:to]
                    root = _roots(len(v), BKTree(v.view(np.uint64)).pairs(radius))
                    linked = root != np.arange(len(v))
                    out.append(np.stack((v[linked], v[root[linked]]), axis=1))
            if out:
                yield pd.DataFrame(np.concatenate(out), columns=["a", "b"])

    found = by_key(small, "shard").mapInPandas(trees, "a long, b long")
    return found.unionByName(edges) if edges is not None else found


def packed_texts(df: DataFrame, text_col: str = "text") -> DataFrame:
    """(tkey, text): the key and the compressed bytes of each row's text, as whole texts travel and are stored several times."""

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        squeeze = zstandard.ZstdCompressor(level=3).compress
        for b in batches:
            yield pd.DataFrame({"tkey": b["tkey"], "text": [squeeze(t.encode("utf-8", "surrogatepass")) for t in b["text"]]})

    return df.select(text_or_empty(F.col(text_col)).alias("text")).select(F.xxhash64("text").alias("tkey"), "text").mapInPandas(pack, "tkey long, text binary")


def _sizes_allow(m: F.Column, n: F.Column, jaccard: float) -> F.Column:
    """Whether sets of m and n shingles can have that similarity at all."""
    return F.least(m, n) >= F.greatest(m, n) * jaccard - 1e-9


def sketches(texts: DataFrame, words: int) -> DataFrame:
    """(tkey, keys, sketch) of compressed texts; keys are those of their bands."""

    def stage(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        unpack = zstandard.ZstdDecompressor().decompress
        for b in batches:
            sets = [shingles(unpack(t).decode("utf-8", "surrogatepass"), words) for t in b["text"]]
            yield pd.DataFrame({"tkey": b["tkey"], "keys": [band_keys(h) for h in sets], "sketch": [sketch(h) for h in sets]})

    return texts.select("tkey", "text").mapInPandas(stage, "tkey long, keys array<long>, sketch array<long>")


def _sketches_allow(x: F.Column, y: F.Column, jaccard: float) -> F.Column:
    """Whether sketches are as near as those of sets of that Jaccard similarity, by the margin."""
    p = (1 - jaccard) / 2
    most = SKETCH_BITS * p + SKETCH_MARGIN * (SKETCH_BITS * p * (1 - p)) ** 0.5
    return sum((F.bit_count(x[i].bitwiseXOR(y[i])) for i in range(SKETCH_BITS // 64)), F.lit(0)) <= int(most)


def _verified(scratch: Scratch, pairs: DataFrame, texts: DataFrame, words: int, jaccard: float) -> DataFrame:
    """(a, b) of the pairs (ta, a, tb, b) of texts whose sets of shingles have that Jaccard similarity or more."""
    wanted = pairs.select(F.explode(F.array("ta", "tb")).alias("tkey")).distinct()
    texts = scratch.keep(texts.join(wanted, "tkey", "left_semi").dropDuplicates(["tkey"]), "texts")
    both = pairs.join(texts.select(F.col("tkey").alias("ta"), F.col("text").alias("x")), "ta").join(texts.select(F.col("tkey").alias("tb"), F.col("text").alias("y")), "tb")

    def compare(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        unpack = zstandard.ZstdDecompressor().decompress

        def sets(packed: bytes) -> np.ndarray:
            return np.unique(shingles(unpack(packed).decode("utf-8", "surrogatepass"), words))

        for p in batches:
            keep = np.zeros(len(p), bool)
            for i, (x, y) in enumerate(zip(p["x"], p["y"], strict=True)):
                x, y = sets(x), sets(y)
                common = len(np.intersect1d(x, y, assume_unique=True))
                keep[i] = common >= jaccard * (len(x) + len(y) - common) - 1e-9
            yield p.loc[keep, ["a", "b"]]

    return both.select("a", "b", "x", "y").mapInPandas(compare, "a long, b long")


def resembling(scratch: Scratch, prints: DataFrame, texts: DataFrame, edges: DataFrame, words: int, jaccard: float) -> DataFrame:
    """The edges (a, b), and more of them, so that all texts of that Jaccard similarity are connected.

    Texts that share a band are candidates. First each meets the least one of its band, which
    connects large groups by few pairs; then all candidates that are not connected yet meet, if their
    sketches are near enough, and once however many bands they share: in a group of texts that resemble
    each other by less, few pairs leave the join.
    """
    keyed = prints.dropDuplicates(["tkey"]).select("tkey", "fp", "n", F.explode("keys").alias("key"))
    often = keyed.groupBy("key").agg(F.min("tkey").alias("first"), F.max("tkey").alias("last")).where("first < last").select("key", "first")
    keyed = scratch.keep(keyed.join(often, "key"), "keyed")
    firsts = keyed.where("tkey = first").select("key", F.col("fp").alias("a"), F.col("n").alias("m"))
    others = keyed.where("tkey > first").select("key", F.col("first").alias("ta"), F.col("tkey").alias("tb"), F.col("fp").alias("b"), "n")
    stars = others.join(firsts, "key").where((F.col("a") != F.col("b")) & _sizes_allow(F.col("n"), F.col("m"), jaccard)).select("ta", "a", "tb", "b").distinct()
    edges = scratch.keep(edges.unionByName(_verified(scratch, scratch.keep(stars, "stars"), texts, words, jaccard)), "star_links")
    scratch.drop("stars", "texts", "bit_links")
    roots = scratch.keep(components(scratch, edges, "a", "b"), "roots")
    member = keyed.join(roots, keyed.fp == roots.node, "left").select("key", "tkey", "fp", "n", F.coalesce("root", "fp").alias("root"))
    mixed = member.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("key")
    mixed = scratch.keep(member.join(mixed, "key", "left_semi"), "mixed")
    scratch.drop("keyed", "roots")
    texts = scratch.keep(texts.join(mixed.select("tkey").distinct(), "tkey", "left_semi").dropDuplicates(["tkey"]), "texts")
    mixed = mixed.join(scratch.keep(sketches(texts, words), "sketches"), "tkey")
    other = mixed.select("key", F.col("tkey").alias("tb"), F.col("fp").alias("b"), F.col("n").alias("m"), F.col("root").alias("other"), F.col("sketch").alias("near"), F.col("keys").alias("also"))
    far = (F.col("tkey") < F.col("tb")) & (F.col("root") != F.col("other")) & _sizes_allow(F.col("n"), F.col("m"), jaccard)
    once = F.col("key") == F.array_min(F.array_intersect("keys", "also"))
    rest = mixed.join(other, "key").where(far & _sketches_allow(F.col("sketch"), F.col("near"), jaccard) & once).select(F.col("tkey").alias("ta"), F.col("fp").alias("a"), "tb", "b").distinct()
    rest = scratch.keep(rest, "rest")
    scratch.drop("mixed", "sketches")
    links = scratch.keep(edges.unionByName(_verified(scratch, rest, texts, words, jaccard)), "links")
    scratch.drop("rest", "texts", "star_links")
    return links


def _classes(spark: SparkSession, scratch: Scratch, prints: DataFrame, radius: int, extra: int, shard_rows: int, more=None) -> DataFrame:
    """(fp, low, root): of each distinct fingerprint, its smallest id and its component's name; more adds edges."""
    distinct = prints.groupBy("fp").agg(F.min("id").alias("low"))
    edges = link_shards(distinct.select("fp"), radius, extra, shard_rows)
    roots = components(scratch, more(edges) if more else edges, "a", "b")
    return distinct.join(roots, distinct.fp == roots.node, "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))


def near_duplicates(spark: SparkSession, df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE_WORDS, radius: int = RADIUS, extra: int = EXTRA, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(id_col, fingerprint, component_id): 16 lowercase hex digits, and the smallest id reachable by links."""
    scratch = Scratch(spark, "simhash")
    prints = scratch.keep(fingerprints(df, id_col, text_col, words), "prints")
    classes = _classes(spark, scratch, prints.select("id", "fp"), radius, extra, shard_rows)
    lows = classes.groupBy("root").agg(F.min("low").alias("component_id"))
    by_print = classes.join(lows, "root").select("fp", "component_id")
    return prints.join(by_print, "fp").select(F.col("id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(spark: SparkSession, df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = SHINGLE_WORDS, radius: int = RADIUS, extra: int = EXTRA, shard_rows: int = SHARD_ROWS, jaccard: float | None = None) -> DataFrame:
    """All columns of one row of each component: the smallest id's, a null id only where there is no other.

    With jaccard, texts of that similarity or more link as well, however far apart their fingerprints are.
    """
    scratch = Scratch(spark, "simhash")
    prints = scratch.keep(fingerprints(df, id_col, text_col, words, jaccard is not None), "prints")
    more = None
    if jaccard is not None:
        texts = packed_texts(df, text_col)
        more = lambda edges: resembling(scratch, prints, texts, scratch.keep(edges, "bit_links"), words, jaccard)
    classes = scratch.keep(_classes(spark, scratch, prints.select("id", "fp"), radius, extra, shard_rows, more).select("fp", "root"), "classes")
    order = F.struct(F.col("id").isNull().alias("none"), "id", "tkey")
    pick = prints.join(classes, "fp").groupBy("root").agg(F.min(order).alias("o"))
    pick = scratch.keep(pick.select(F.col("o.id").alias("_pid"), F.col("o.tkey").alias("_ptkey")), "picked")
    rows = df.withColumn("_tkey", F.xxhash64(text_or_empty(F.col(text_col))))
    out = rows.join(pick, F.col(id_col).cast("long").eqNullSafe(F.col("_pid")) & (F.col("_tkey") == F.col("_ptkey")), "left_semi")
    return out.dropDuplicates([id_col, "_tkey"]).drop("_tkey")
