"""Line deduplication by deletion neighbourhoods, in DataFrame functions only.

A line (its white space collapsed, lower-cased) goes if an earlier line, by (id, line number), is
equal to it or within one edit of it; the earliest stays. All lines that are not blank take part.

Equal lines meet by their hash. For one edit, each line emits its variants with one character
deleted as hashed keys: two lines that differ by a substitution share a variant with the deletion
at the same place, and a line that lacks one character of another equals one of its variants. In
the first case all lines of a key are within one edit of each other, in the second all are within
one edit of the line that they reduce to. So the earliest line of a key is all that the others need,
an aggregate finds it, and no pairs are emitted. The earliest line found is then verified by the edit
distance itself. Only lines that share their first or last half with another line emit variants:
one edit leaves one of the halves as it is, so nothing is lost.

Small intermediate sets (their rows are counted first) are broadcast; beyond ``BROADCAST_ROWS``
the same joins shuffle.

Defined cases: ids are whole numbers; a null text stays null; an empty text has no line; a null id counts as the earliest;
rows with the same id and text are one document, so both lose the same lines; ties cannot
occur otherwise. Other columns pass through, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch

MIN_CHARS = 1
BROADCAST_ROWS = 100_000
#: Pieces of a line of which one may hold the edit.
BLOCKS = 8


def normal(line: Column) -> Column:
    """Lower case, runs of ASCII white space as one space, none at the ends; most lines need no regular expression."""
    odd = F.contains(line, F.lit("  "))
    for white in "\t\r\x0b\x0c":
        odd = odd | F.contains(line, F.lit(white))
    return F.lower(F.trim(F.when(odd, F.regexp_replace(line, r"\s+", " ")).otherwise(line)))


def _maybe_broadcast(df: DataFrame) -> DataFrame:
    """A written table with a broadcast hint if it has few rows, as counted now."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _lines(df: DataFrame, id_col: str, text_col: str, least: int) -> DataFrame:
    """(id, tkey, pos, norm): the lines that take part; tkey tells texts of one id apart."""
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.xxhash64(text_col).alias("tkey"), F.posexplode(F.split(F.col(text_col), "\n")).alias("pos", "line"))
    rows = rows.select("id", "tkey", "pos", normal(F.col("line")).alias("norm"))
    return rows.where(F.length("norm") >= least)


def _place() -> Column:
    """(id, pos) as one number in that order, which hash aggregates can hold; a null id comes first."""
    return F.coalesce(F.col("id").cast("decimal(20,0)"), F.lit(str(-(1 << 63) - 1)).cast("decimal(20,0)")) * F.lit(1 << 31).cast("decimal(11,0)") + F.col("pos")


def _half_keys() -> list[Column]:
    """Four keys of a line: if two lines are within one edit, one of the keys is the same.

    m is the length of the shorter line, so a line takes part with its own length and with one less.
    One edit leaves the first or the last half of m characters as it is; halves are rounded down.
    """
    norm, n = F.col("norm"), F.col("n")

    def half(m: Column) -> Column:
        # Steps of eight for longer lines, so that both lengths mostly have the same halves.
        return F.when(m >= 24, F.floor(m / 16) * 8).otherwise(F.floor(m / 2)).cast("int")

    mine, less = half(n), half(n - 1)
    sides = {"first": lambda k: F.xxhash64(F.substring(norm, F.lit(1), k)), "last": lambda k: F.xxhash64(F.right(norm, k))}
    out = []
    for side, of in sides.items():
        here = of(mine)
        out += [F.xxhash64(F.lit(side), n, here), F.xxhash64(F.lit(side), n - 1, F.when(less == mine, here).otherwise(of(less)))]
    return out


def _shared_blocks(texts: DataFrame) -> DataFrame:
    """(h, g, first, norm, lo, hi): where a line may differ by one edit from another that is equal before and after."""
    norm, n = F.col("norm"), F.length("norm")
    blocks = []
    for less in (0, 1):
        m = n - less
        for j in range(BLOCKS):
            lo, hi = (m * j / BLOCKS).cast("int"), (m * (j + 1) / BLOCKS).cast("int")
            key = F.xxhash64(m, F.lit(j), F.substring(norm, F.lit(1), lo), F.right(norm, m - hi))
            blocks.append(F.struct(key.alias("k"), (lo + 1).alias("lo"), (hi + less).alias("hi")))
    cut = texts.select("h", "g", "first", "norm", F.explode(F.array(*blocks)).alias("x"))
    often = cut.groupBy("x.k").agg(F.count("*").alias("c")).where("c > 1").select("k")
    return cut.where("x.lo <= x.hi").join(often, F.col("x.k") == F.col("k"), "left_semi").select("h", "g", "first", "norm", "x.lo", "x.hi")


def dropped_lines(spark: SparkSession, scratch: Scratch, df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = MIN_CHARS) -> DataFrame:
    """(id, tkey, gone): for each document that loses lines, their numbers from 0."""
    lines = _lines(df, id_col, text_col, least)
    named = lines.withColumn("n", F.length("norm")).select("id", "tkey", "pos", F.xxhash64("norm").alias("h"), F.hash("norm").alias("g"), *[k.alias(f"k{i}") for i, k in enumerate(_half_keys())])
    occ = scratch.keep(named, "occurrences").withColumn("place", _place())
    distinct = occ.groupBy("h", "g").agg(F.count("*").alias("n"), F.min("place").alias("first"), *[F.min(f"k{i}").alias(f"k{i}") for i in range(4)])
    distinct = scratch.keep(distinct, "distinct")
    keys = distinct.select("h", "g", F.explode(F.array(*[f"k{i}" for i in range(4)])).alias("k"))
    shared = scratch.keep(keys.groupBy("k").agg(F.count("*").alias("n")).where("n > 1").select("k"), "shared")
    near = scratch.keep(keys.join(_maybe_broadcast(shared), "k", "left_semi").select("h", "g").distinct(), "near")
    texts = lines.select(F.xxhash64("norm").alias("h"), F.hash("norm").alias("g"), "norm").join(_maybe_broadcast(near), ["h", "g"], "left_semi")
    texts = texts.groupBy("h", "g").agg(F.min("norm").alias("norm")).join(distinct.select("h", "g", "first"), ["h", "g"])
    texts = scratch.keep(texts, "texts")
    # The variants: (key of what remains, place of the deletion).
    norm, at = F.col("norm"), F.col("i")
    rest = F.concat(F.substring(norm, F.lit(1), at - 1), F.substring(norm, at + 1, F.length("norm")))
    variants = scratch.keep(_shared_blocks(texts), "blocks").withColumn("i", F.explode(F.sequence("lo", "hi"))).select("h", "g", "first", "i", F.xxhash64(rest).alias("v"))
    variants = scratch.keep(variants, "variants")
    # Substitutions: the earliest line of a key, for the others of it.
    met = variants.groupBy("v", "i").agg(F.min("first").alias("before"), F.max("first").alias("last")).where("before < last").select("v", "i", "before")
    substituted = variants.join(met, ["v", "i"]).where("before < first").select("h", "g", "before")
    # Insertions and deletions: between a line and the lines that reduce to it.
    own = texts.select(F.col("h").alias("v"), F.col("g").alias("vg"), F.col("first").alias("vfirst"))
    reduced = variants.join(own, "v")
    shorter = reduced.where("vfirst < first").select("h", "g", F.col("vfirst").alias("before"))
    longer = reduced.where("first < vfirst").select(F.col("v").alias("h"), F.col("vg").alias("g"), F.col("first").alias("before"))
    found = substituted.unionByName(shorter).unionByName(longer).groupBy("h", "g").agg(F.min("before").alias("before"))
    mine = texts.select("h", "g", "norm")
    other = texts.select(F.col("first").alias("before"), F.col("norm").alias("bnorm"))
    verified = found.join(mine, ["h", "g"]).join(other, "before").where(F.levenshtein("norm", "bnorm", 1).between(0, 1)).groupBy("h", "g").agg(F.min("before").alias("before"))
    # A line's occurrences after its own first one, or after its earlier neighbour's, go.
    cut = distinct.select("h", "g", "n", "first").join(scratch.keep(verified, "verified"), ["h", "g"], "left").where("n > 1 or before is not null")
    cut = cut.select("h", "g", F.least("first", F.coalesce("before", "first")).alias("cut"))
    gone = occ.select("id", "tkey", "pos", "h", "g", "place").join(cut, ["h", "g"]).where("place > cut")
    return gone.groupBy("id", "tkey").agg(F.collect_set("pos").alias("gone"))


def deduplicate(spark: SparkSession, df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: int = MIN_CHARS) -> DataFrame:
    """All columns of df with the dropped lines taken out of text_col, and n_lines and n_dropped as (_lines, _dropped)."""
    scratch = Scratch(spark, "lines")
    gone = scratch.keep(dropped_lines(spark, scratch, df, id_col, text_col, least), "gone")
    scratch.drop("occurrences", "distinct", "shared", "near", "texts", "blocks", "variants", "verified")
    gone = gone.select(F.col("id").alias("_gid"), F.col("tkey").alias("_gkey"), F.col("gone").alias("_gone"))
    out = df.join(gone, F.col(id_col).cast("long").eqNullSafe(F.col("_gid")) & (F.xxhash64(text_col) == F.col("_gkey")), "left")
    every = F.split(F.col(text_col), "\n")
    kept = F.filter(every, lambda line, i: ~F.array_contains("_gone", i))
    # A document of which only empty lines are left is empty; those lines count as dropped.
    left = F.exists(kept, lambda line: line != "")
    text = F.when(F.col("_gone").isNull(), F.col(text_col)).otherwise(F.when(left, F.array_join(kept, "\n")).otherwise(""))
    dropped = F.when(F.col("_gone").isNull(), 0).when(left, F.size("_gone")).otherwise(F.size(every))
    return out.withColumns({"_lines": F.coalesce(F.size(every), F.lit(0)), "_dropped": dropped, text_col: text}).drop("_gid", "_gkey", "_gone")
