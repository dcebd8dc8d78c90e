"""Removal of repeated byte strings, over a logarithmic family of suffix arrays.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts anywhere else, in the same
text or another. Every such window of bytes has one anchor: the place of the least fingerprint among
its strings of ``GRAM`` bytes (the first of equals). Equal windows have their anchors at the same
offset with the same fingerprint, so only the suffixes that start at anchors are indexed, about one
in ``(LENGTH - GRAM) / 2`` bytes: a sparse suffix array.

The index is a logarithmic family, kept as tables of a folder with a manifest, so that batches can be added
at any later time. A batch of texts gets its suffix array: its suffixes in the order of their bytes (the first
16 of them, then the fingerprint of the first ``GRAM``). The array is merge-scanned against the existing
levels for beginnings of ``GRAM`` bytes that occur again, becomes a level itself, and levels of equal size merge into one
of twice the size. A manifest is written after its tables; what a lost run left without one is never read.

Anchors whose key occurs again lead to the long matches. The windows of an anchor are looked at in
``CELLS`` of neighbouring offsets: if the union of a cell's windows occurs again at the same offset,
all of them do; if what is common to them does not, none does; what remains is decided window by
window. Each decision is one aggregate over fingerprints (two of 64 bits each), in any number of
occurrences, so a passage that a third of all texts share costs what its occurrences cost.

Defined cases: a null text counts as empty; a text below ``LENGTH`` bytes keeps everything; equal
texts are looked at once and all lose everything; ids may be null or repeated, as texts go by their
content; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import json
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, names_in, remove_table, text_or_empty, while_writing

LENGTH = 400
GRAM = 128
CELLS = 12
BATCHES = 4
BROADCAST_ROWS = 100_000
#: Windows of one piece of work; places within it take 24 bits.
_PIECE = 1 << 22
_U = np.uint64

_rng = np.random.default_rng(4_000_001)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * _U(2) + _U(1)
_BASE = int(_rng.integers(1, 1 << 62)) * 4 + 5


class _Powers:
    """Powers of the base and of its inverse modulo 2**64, as far as they were needed."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) <= n:
            m = max(1 << 16, 1 << n.bit_length())
            a, b = np.full(m, _BASE, np.uint64), np.full(m, pow(_BASE, -1, 1 << 64), np.uint64)
            a[0] = b[0] = 1
            self.up, self.down = np.multiply.accumulate(a), np.multiply.accumulate(b)
        return self.up, self.down


_POWERS = _Powers()


def _mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> _U(33))) * _U(0xFF51AFD7ED558CCD)
    h = (h ^ (h >> _U(33))) * _U(0xC4CEB9FE1A85EC53)
    return h ^ (h >> _U(33))


class Prints:
    """Fingerprints of any strings of a text, from prefix sums."""

    def __init__(self, raw: bytes):
        x = np.frombuffer(raw, np.uint8)
        self.n = len(x)
        self.up, down = _POWERS.upto(self.n + 1)
        self.sums = np.zeros(self.n + 1, np.uint64)
        np.cumsum(_BYTE[x] * down[: self.n], out=self.sums[1:])

    def of(self, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return _mixed((self.sums[stop] - self.sums[start]) * self.up[start])

    def grams(self, length: int) -> np.ndarray:
        return _mixed((self.sums[length:] - self.sums[:-length]) * self.up[: self.n - length + 1])


def _window_minima(values: np.ndarray, width: int) -> np.ndarray:
    """The least of every ``width`` neighbours, from running minima of blocks."""
    n = len(values)
    pad = np.full(-(-n // width) * width, np.iinfo(np.uint64).max, np.uint64)
    pad[:n] = values
    blocks = pad.reshape(-1, width)
    head = np.minimum.accumulate(blocks, axis=1).ravel()
    tail = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(tail[: n - width + 1], head[width - 1 : n])


def anchors(prints: Prints, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(fingerprint, place, first window, last window) of each run of windows with one anchor."""
    out: list[tuple] = []
    g = prints.grams(gram)
    windows, width = prints.n - length + 1, length - gram + 1
    for at in range(0, windows, _PIECE):
        part = g[at : min(at + _PIECE, windows) + width - 1]
        packed = (part & ~_U((1 << 24) - 1)) | np.arange(len(part), dtype=np.uint64)
        place = (_window_minima(packed, width) & _U((1 << 24) - 1)).astype(np.int64)
        first = np.concatenate(([0], np.flatnonzero(np.diff(place)) + 1))
        last = np.concatenate((first[1:] - 1, [len(place) - 1]))
        p = place[first] + at
        out.append((g[p], p, first + at, last + at))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


class SuffixFamily:
    """Levels of suffix arrays and the keys met again, as tables of a folder; opened anew it goes on where it was."""

    KEY = ("a", "b", "k")
    KIND = "a long, b long, k long, region long, h long, g int, p int, s0 int, s1 int"

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")
        #: (size, table) of each level, the largest first; tables of the keys that each batch met again; tables made so far.
        self.levels: list[tuple[int, str]] = []
        self.again: list[str] = []
        self.made = 0
        found = [int(name.rsplit("-", 1)[1]) for name in names_in(spark, f"{self.folder}/manifests")]
        if found:
            told = json.loads(spark.read.text(f"{self.folder}/manifests/manifest-{max(found)}").first()["value"])
            self.levels, self.again, self.made = [tuple(x) for x in told["levels"]], told["again"], told["made"]

    def _read(self, table: str, kind: str = KIND) -> DataFrame:
        return self.spark.read.schema(kind).parquet(f"{self.folder}/{table}")

    def _write(self, df: DataFrame, label: str) -> str:
        self.made += 1
        table = f"{label}-{self.made}-{uuid.uuid4().hex[:8]}"
        with while_writing(self.spark):
            df.write.parquet(f"{self.folder}/{table}")
        return table

    def _array(self, suffixes: DataFrame) -> DataFrame:
        """Suffixes in the order of their bytes, over all files of the table; equal ones need not share a file."""
        order = [*self.KEY, "h", "p"]
        return suffixes.repartitionByRange(*order).sortWithinPartitions(*order)

    def _settle(self, gone: list[str]) -> None:
        """Write the manifest; tables that it no longer names go."""
        self.made += 1
        told = json.dumps({"levels": self.levels, "again": self.again, "made": self.made})
        self.spark.createDataFrame([(told,)], "value string").coalesce(1).write.text(f"{self.folder}/manifests/manifest-{self.made}")
        for table in gone:
            remove_table(self.spark, f"{self.folder}/{table}")

    def _compact(self) -> list[str]:
        """Merge levels of equal size, as often as there are any; the tables that they were."""
        gone = []
        while len(self.levels) > 1 and self.levels[-1][0] == self.levels[-2][0]:
            (size, left), (_, right) = self.levels[-2:]
            merged = self._write(self._array(self._read(left).unionByName(self._read(right))), "level")
            self.levels[-2:] = [(2 * size, merged)]
            gone += [left, right]
        return gone

    def add(self, suffixes: DataFrame) -> DataFrame:
        """Index a batch's suffixes; the keys (a, b, k) that occur twice in it, or in it and in an earlier batch."""
        gone = self._compact()
        array = self._write(self._array(suffixes.select(*[c.split()[0] for c in self.KIND.split(", ")])), "level")
        runs = self._read(array).select(*self.KEY, F.lit(1).alias("new"))
        for _, level in self.levels:
            runs = runs.unionByName(self._read(level).select(*self.KEY, F.lit(0).alias("new")))
        # All runs at once: equal beginnings lie side by side, and are counted before any row moves.
        met = runs.groupBy(*self.KEY).agg(F.count("*").alias("n"), F.max("new").alias("new")).where("n > 1 and new = 1").select(*self.KEY)
        self.again.append(self._write(met, "again"))
        self.levels.append((1, array))
        self._settle(gone)
        return self._read(self.again[-1], "a long, b long, k long")

    def suffixes(self) -> DataFrame:
        """All that was added."""
        out = self._read(self.levels[0][1])
        for _, level in self.levels[1:]:
            out = out.unionByName(self._read(level))
        return out

    def repeated(self) -> DataFrame:
        """The suffixes whose key occurs again, each of a text once."""
        keys = self._read(self.again[0], "a long, b long, k long")
        for table in self.again[1:]:
            keys = keys.unionByName(self._read(table, "a long, b long, k long"))
        return self.suffixes().join(keys.distinct(), list(self.KEY), "left_semi").drop("a", "b").dropDuplicates(["h", "g", "p", "s0"])


def _texts(df: DataFrame, text_col: str, length: int) -> DataFrame:
    """(h, g, text) of texts with a window; h and g name a text by its content."""
    return df.select(text_or_empty(F.col(text_col)).alias("text")).where(F.octet_length("text") >= length).select(F.xxhash64("text").alias("h"), F.hash("text").alias("g"), "text")


def _once(b: pd.DataFrame, seen: set) -> Iterator[tuple]:
    """Rows of a text that this task has not met before."""
    if len(seen) > 1 << 20:
        seen.clear()
    for r in b.itertuples(index=False):
        if (r.h, r.g) not in seen:
            seen.add((r.h, r.g))
            yield r


def _gathered(parts: Iterator[dict], rows: int = 100_000) -> Iterator[pd.DataFrame]:
    """Columns of many texts put together, so that few large batches leave a task instead of many small ones."""
    held: list[dict] = []
    n = 0

    def flush() -> pd.DataFrame:
        columns = {}
        for name in held[0]:
            if isinstance(held[0][name], list):
                columns[name] = [x for part in held for x in part[name]]
            else:
                columns[name] = np.concatenate([part[name] for part in held])
        return pd.DataFrame(columns)

    for part in parts:
        held.append(part)
        n += len(part["h"])
        if n >= rows:
            yield flush()
            held, n = [], 0
    if held:
        yield flush()


def _named(r, n: int) -> dict:
    """The columns that name a text, n times."""
    return {"h": np.full(n, r.h, np.int64), "g": np.full(n, r.g, np.int32)}


def suffixes(df: DataFrame, text_col: str = "text", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """The suffixes of texts that start at anchors.

    a and b are the first 16 bytes (of shorter keys, all bytes), as numbers in the order of the bytes, k the fingerprint of the first gram bytes, p the
    place in the text that h and g name, s0 and s1 the first and last of the anchor's windows, region the fingerprint of
    the windows' union and the anchor's place in it.
    """

    def each(rows: Iterator[pd.DataFrame]) -> Iterator[dict]:
        seen: set = set()
        for b in rows:
            for r in _once(b, seen):
                raw = r.text.encode("utf-8", "surrogatepass")
                t = Prints(raw)
                k, p, s0, s1 = anchors(t, length, gram)
                region = _mixed(t.of(s0, s1 + length) ^ _mixed((p - s0).astype(np.uint64) * _U(1 << 20) + (s1 - s0).astype(np.uint64)))
                start = np.lib.stride_tricks.sliding_window_view(np.frombuffer(raw + bytes(16), np.uint8), 16)[p]
                start[:, gram:] = 0  # a shorter key says nothing of what follows it
                first = start.view(">u8").astype(np.uint64) ^ _U(1 << 63)
                yield {"a": first[:, 0].view(np.int64), "b": first[:, 1].view(np.int64), "k": k.view(np.int64), "region": region.view(np.int64), **_named(r, len(p)), "p": p.astype(np.int32), "s0": s0.astype(np.int32), "s1": s1.astype(np.int32)}

    return _texts(df, text_col, length).mapInPandas(lambda rows: _gathered(each(rows)), SuffixFamily.KIND)


def _with_text(df: DataFrame, named: DataFrame, text_col: str, length: int) -> DataFrame:
    """named with each text; where few texts are named, the others are left out before any row moves."""
    texts = _texts(df, text_col, length)
    keys = named.select("h", "g").distinct()
    if named.count() <= BROADCAST_ROWS:
        texts = texts.join(F.broadcast(keys), ["h", "g"], "left_semi")
    return texts.join(named.hint("shuffle_hash"), ["h", "g"])


def _cell_width(length: int, gram: int, cells: int) -> int:
    return -(-(length - gram + 1) // cells)


def _taken(r, column: str, *names: str) -> tuple[np.ndarray, ...]:
    """Fields of an array of structs as arrays."""
    return tuple(np.array([c[x] for c in getattr(r, column)], np.int64) for x in names)


def _cells(length: int, gram: int, cells: int):
    """Stage: for each cell of an anchor's windows, the fingerprints of what they have in common (core) and of their union (hull)."""
    width, most = _cell_width(length, gram, cells), length - gram

    def each(rows: Iterator[pd.DataFrame]) -> Iterator[dict]:
        seen: set = set()
        for b in rows:
            for r in _once(b, seen):
                t = Prints(r.text.encode("utf-8", "surrogatepass"))
                k, p, s0, s1, done = _taken(r, "places", "k", "p", "s0", "s1", "done")
                lo, hi = (p - s1) // width, (p - s0) // width
                count = hi - lo + 1
                at = np.repeat(np.arange(len(p)), count)
                j = np.arange(len(at)) - np.repeat(np.cumsum(count) - count, count) + lo[at]
                near, far = j * width, np.minimum((j + 1) * width - 1, most)  # offsets from a window's start to its anchor
                name = (j.astype(np.uint64) + _U(1)) * _U(0x9E3779B97F4A7C15)
                core = t.of(p[at] - near, p[at] - far + length) ^ name
                a, z = p[at] - far, p[at] - near + length
                whole = (a >= 0) & (z <= t.n)
                hull = _mixed(t.of(np.maximum(a, 0), np.minimum(z, t.n)) ^ name)
                own = np.array([r.h, r.g], np.int64).view(np.uint64)
                hull[~whole] = _mixed(_mixed(own[0] ^ name[~whole]) + own[1] + p[at][~whole].astype(np.uint64) * _U(3))  # equal to none
                yield {"k": k[at], "core": core.view(np.int64), "hull": hull.view(np.int64), **_named(r, len(at)), "p": p[at].astype(np.int32), "s0": s0[at].astype(np.int32), "s1": s1[at].astype(np.int32), "j": j.astype(np.int32), "done": done[at].astype(bool)}

    return lambda rows: _gathered(each(rows)), "k long, core long, hull long, h long, g int, p int, s0 int, s1 int, j int, done boolean"


def _windows(length: int, gram: int, cells: int):
    """Stage: the fingerprints of an undecided cell's windows."""
    width, most = _cell_width(length, gram, cells), length - gram

    def each(rows: Iterator[pd.DataFrame]) -> Iterator[dict]:
        seen: set = set()
        for b in rows:
            for r in _once(b, seen):
                t = Prints(r.text.encode("utf-8", "surrogatepass"))
                k, p, j, s0, s1 = _taken(r, "cells", "k", "p", "j", "s0", "s1")
                a = np.maximum(s0, p - np.minimum((j + 1) * width - 1, most))
                z = np.minimum(s1, p - j * width)
                count = z - a + 1
                at = np.repeat(np.arange(len(p)), count)
                s = np.arange(len(at)) - np.repeat(np.cumsum(count) - count, count) + a[at]
                yield {"k": k[at], "w": t.of(s, s + length).view(np.int64), **_named(r, len(s)), "s": s.astype(np.int32)}

    return lambda rows: _gathered(each(rows)), "k long, w long, h long, g int, s int"


def index(spark: SparkSession, scratch: Scratch, df: DataFrame, text_col: str = "text", length: int = LENGTH, gram: int = GRAM, batches: int = BATCHES) -> SuffixFamily:
    """A family over a table that is added in so many batches."""
    family = SuffixFamily(spark, f"{scratch.root}/family")
    found = scratch.keep(suffixes(df, text_col, length, gram), "anchors")
    for b in range(batches):
        family.add(found.where(F.pmod("g", F.lit(batches)) == b))
    scratch.drop("anchors")
    return family


def covered(spark: SparkSession, scratch: Scratch, df: DataFrame, text_col: str = "text", length: int = LENGTH, gram: int = GRAM, cells: int = CELLS, batches: int = BATCHES, family: SuffixFamily | None = None) -> DataFrame:
    """(h, g, spans): per text that occurs once, (first, after last) bytes of its repeated stretches, in any order.

    With a family, df holds the texts of all batches that were added to it.
    """
    width, most = _cell_width(length, gram, cells), length - gram
    own = family is None
    if own:
        family = index(spark, scratch, df, text_col, length, gram, batches)
    regions = scratch.keep(family.repeated(), "regions")
    if own:
        remove_table(spark, family.folder)
    # Anchors whose windows all occur again with another anchor; one of each such group stands for it from here on.
    me = F.xxhash64("h", "g", "p", "s0")
    groups = regions.groupBy("k", "region").agg(F.count("*").alias("n"), F.min(me).alias("stands"))
    groups = scratch.keep(groups.where("n > 1"), "groups")
    marked = regions.join(groups, ["k", "region"], "left")
    whole = marked.where("n is not null").select("h", "g", F.col("s0").alias("a"), (F.col("s1") + length).alias("b"))
    rest = marked.where((F.col("n").isNull()) | (me == F.col("stands")))
    rest = rest.groupBy("h", "g").agg(F.collect_list(F.struct("k", "p", "s0", "s1", F.col("n").isNotNull().alias("done"))).alias("places"))
    stage, kind = _cells(length, gram, cells)
    x = scratch.keep(_with_text(df, scratch.keep(rest, "rest"), text_col, length).mapInPandas(stage, kind), "cells")
    mine = F.xxhash64("h", "g", "p", "s0", "j")
    same = x.groupBy("k", "core", "hull").agg(F.count("*").alias("n"), F.min(mine).alias("stands"))
    cores = same.groupBy("k", "core").agg(F.count("*").alias("kinds"), F.sum("n").alias("all")).where("all > 1")
    state = scratch.keep(x.join(cores, ["k", "core"]).join(same, ["k", "core", "hull"]), "states")
    first, last = F.greatest("s0", F.col("p") - F.least((F.col("j") + 1) * width - 1, F.lit(most))), F.least("s1", F.col("p") - F.col("j") * width)
    cells_done = state.where("n > 1 and not done").select("h", "g", first.alias("a"), (last + length).alias("b"))
    open_cells = state.where((F.col("kinds") > 1) & (mine == F.col("stands")))
    named = open_cells.groupBy("h", "g").agg(F.collect_list(F.struct("k", "p", "j", "s0", "s1")).alias("cells"))
    stage, kind = _windows(length, gram, cells)
    single = scratch.keep(_with_text(df, scratch.keep(named, "open"), text_col, length).mapInPandas(stage, kind), "windows")
    again = single.groupBy("k", "w").agg(F.count("*").alias("n")).where("n > 1").select("k", "w")
    again = scratch.keep(again, "again windows")
    windows = single.join(again, ["k", "w"], "left_semi").select("h", "g", F.col("s").alias("a"), (F.col("s") + length).alias("b"))
    every = whole.unionByName(cells_done).unionByName(windows)
    return every.groupBy("h", "g").agg(F.collect_set(F.struct("a", "b")).alias("spans"))


def remove(raw: bytes, spans: list) -> tuple[bytes, list[tuple[int, int]]]:
    """What is left of a text, and the maximal removed runs."""
    runs: list[list[int]] = []
    for a, b in sorted(spans):
        if runs and a <= runs[-1][1]:
            runs[-1][1] = max(b, runs[-1][1])
        else:
            runs.append([a, b])
    kept, at = [], 0
    for a, b in runs:
        kept.append(raw[at:a])
        at = b
    return b"".join([*kept, raw[at:]]), [tuple(x) for x in runs]


def deduplicate(spark: SparkSession, df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, cells: int = CELLS, batches: int = BATCHES, with_bytes: bool = False, family: SuffixFamily | None = None) -> DataFrame:
    """(id_col, n_bytes, n_removed, n_spans, kept_sha256, n_kept[, runs, kept]) of each row.

    With a family, df holds the rows of all batches whose suffixes were added to it.
    """
    scratch = Scratch(spark, "repeats")
    text = text_or_empty(F.col(text_col))
    rows = df.select(F.col(id_col).alias("id"), text.alias("text")).select("id", F.xxhash64("text").alias("h"), F.hash("text").alias("g"), F.octet_length("text").cast("long").alias("n_bytes"), F.sha2(F.col("text").cast("binary"), 256).alias("sha"))
    rows = scratch.keep(rows, "rows")
    copies = scratch.keep(rows.where(F.col("n_bytes") >= length).groupBy("h", "g").agg(F.count("*").alias("n")).where("n > 1").select("h", "g", F.lit(True).alias("copied")), "copies")
    spans = covered(spark, scratch, df, text_col, length, gram, cells, batches, family).join(copies, ["h", "g"], "left_anti")
    spans = scratch.keep(spans, "spans")
    scratch.drop("regions", "groups", "rest", "cells", "states", "open", "windows", "again windows")

    def cut(batches_: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: set = set()
        for b in batches_:
            out = []
            for r in _once(b, seen):
                raw = r.text.encode("utf-8", "surrogatepass")
                kept, runs = remove(raw, [(s["a"], s["b"]) for s in r.spans])
                out.append((r.h, r.g, len(raw) - len(kept), len(runs), hashlib.sha256(kept).hexdigest(), [{"a": a, "b": b} for a, b in runs], kept))
            made = pd.DataFrame(out, columns=["h", "g", "n_removed", "n_spans", "kept_sha256", "runs", "kept"])
            yield made if with_bytes else made.drop(columns=["runs", "kept"])

    done = _with_text(df, spans, text_col, length).mapInPandas(cut, "h long, g int, n_removed long, n_spans long, kept_sha256 string" + ", runs array<struct<a int, b int>>, kept binary" * with_bytes)
    done = scratch.keep(done.dropDuplicates(["h", "g"]), "done")
    out = rows.join(done, ["h", "g"], "left").join(copies, ["h", "g"], "left")
    empty = hashlib.sha256(b"").hexdigest()
    more = []
    if with_bytes:
        runs = F.when(F.col("copied"), F.array(F.struct(F.lit(0).alias("a"), F.col("n_bytes").cast("int").alias("b")))).otherwise(F.coalesce("runs", F.array().cast("array<struct<a int, b int>>")))
        more = [runs.alias("runs"), F.when(F.col("copied"), F.lit(b"")).otherwise(F.col("kept")).alias("kept")]
    n_removed = F.when(F.col("copied"), F.col("n_bytes")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long")
    return out.select(F.col("id").alias(id_col), "n_bytes", n_removed.alias("n_removed"), F.when(F.col("copied"), 1).otherwise(F.coalesce("n_spans", F.lit(0))).cast("long").alias("n_spans"), F.when(F.col("copied"), empty).otherwise(F.coalesce("kept_sha256", "sha")).alias("kept_sha256"), (F.col("n_bytes") - n_removed).alias("n_kept"), *more)
