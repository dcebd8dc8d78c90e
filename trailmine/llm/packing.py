"""Best-fit packing of tokenised documents into sequences of a fixed capacity.

Best-fit decreasing sees documents only through their lengths, and there are at most ``capacity``
different ones. So the plan is made from the histogram of lengths, which has the same bounded
size for any corpus: a segment tree over remaining capacities finds the tightest open sequence
in logarithmic time, for a whole run of equal lengths at a time (the sequence just filled is the
tightest for the next equal document, so a run fills it as far as it goes). The plan is a list of
runs (length, ranks, sequences, offset); each piece finds its place from its rank among the
pieces of its length. No document passes through the driver or a single task, and the result is
what best-fit decreasing gives one by one.

Ranks come from windows over (length, salt), with the salts' counts added up, so that one very
common length is not one task.

Defined cases: a null text counts as empty (a document of the closing id alone); a document over
the capacity is cut into pieces of the capacity, its last piece may be shorter; rows with a null
id and repeated rows are packed like any other; an empty table gives an empty result.
"""

from __future__ import annotations

import os
import re
import zlib
from collections import deque
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .shared import Scratch, text_or_empty

CAPACITY = 4096
CLOSING_ID = 1
#: Distinct words that a worker remembers the ids of.
REMEMBERED = 1 << 18
#: Pieces of one length that one window task ranks, about.
RANK_ROWS = 100_000


#: Letters of a plain word, and the marks that may close it: neither changes how the other is split or normalised.
_PLAIN = re.compile(r"([A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+)([!-&(-/:-@\[-`{-~]*)")


class _Known(dict):
    """word -> ids, looked up in what the last generation knew, then asked of the tokenizer."""

    def __init__(self, words: WordIds, before: dict[str, bytes]):
        super().__init__({"": b""})
        self.words, self.before = words, before

    def __missing__(self, word: str) -> bytes:
        ids = self.before.get(word)
        if ids is None:
            m = _PLAIN.fullmatch(word)
            if m is None or "<|" in word:
                ids = self.words.alone(word)
            else:
                letters, marks = m[1].lower(), m[2]
                ids = self.words.letters(letters) if letters == word else self[letters]
                if marks:
                    ids += self[marks]
        self[word] = ids
        return ids


class WordIds:
    """Ids of whole texts, put together from remembered ids of their white-space separated words.

    The tokenizer's pre-tokenizer never crosses white space and drops it, so a text's ids are those
    of its words in order. A plain word's ids are those of its lower-case letters, one pre-token for
    the tokenizer's model, and of its closing marks; any other word passes the whole tokenizer.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model.tokenize
        self.raw = [i.to_bytes(4, "little") for i in range(self.tokenizer.get_vocab_size(with_added_tokens=True))]
        as_bytes = ByteLevel(add_prefix_space=False, use_regex=False)
        self.accents = str.maketrans({c: as_bytes.pre_tokenize_str(c)[0][0] for c in map(chr, range(0xC0, 0x100))})
        self.known = _Known(self, {})

    def alone(self, word: str) -> bytes:
        """Ids of any text by the whole tokenizer."""
        raw = self.raw
        return b"".join([raw[i] for i in self.tokenizer.encode(word, add_special_tokens=False).ids])

    def letters(self, word: str) -> bytes:
        """Ids of one run of lower-case plain letters."""
        raw = self.raw
        return b"".join([raw[t.id] for t in self.model(word if word.isascii() else word.translate(self.accents))])

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text."""
        out = []
        for t in texts:
            if len(self.known) > REMEMBERED // 2:  # two generations: what is in use moves to the new one
                self.known.before = {}
                self.known = _Known(self, self.known)
            for white in "\n\t\r\x0b\x0c":
                if white in t:
                    t = t.replace(white, " ")
            out.append(b"".join(map(self.known.__getitem__, t.split(" "))))
        return out


_WORDS: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    """This process's WordIds of a tokenizer; a worker keeps it from task to task."""
    if path not in _WORDS:
        _WORDS[path] = WordIds(path)
    return _WORDS[path]


def pieces(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """(id, piece, start, length, ids_crc32[, ids]): each document's ids and the closing id, cut where they exceed the capacity."""
    rows = df.select(F.col(id_col).alias("id"), text_or_empty(F.col(text_col)).alias("text"))
    close = np.array([CLOSING_ID], dtype="<u4").tobytes()

    def stage(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = word_ids(tokenizer_path)
        for b in batches:
            for lo in range(0, len(b), 256):
                part, out = b.iloc[lo : lo + 256], []
                for row, raw in enumerate(words.encode(part["text"].tolist())):
                    raw += close
                    for k, at in enumerate(range(0, len(raw), 4 * capacity)):
                        cut = raw[at : at + 4 * capacity]
                        out.append((row, k, at // 4, len(cut) // 4, zlib.crc32(cut), cut))
                made = pd.DataFrame(out, columns=["row", "piece", "start", "length", "ids_crc32", "ids"])
                made.insert(0, "id", part["id"].take(made["row"].to_numpy()).to_numpy())
                made["id"] = made["id"].astype("Int64") if made["id"].dtype.kind in "fiu" or made["id"].isna().all() else made["id"]
                yield made.drop(columns=["row"] if with_ids else ["row", "ids"])

    kind = rows.schema["id"].dataType.simpleString()
    out = rows.mapInPandas(stage, f"id {kind}, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids)
    return out


class Run(NamedTuple):
    """Pieces of one length with ranks lo..hi-1: per of them in each sequence from first on, from the offset."""

    length: int
    lo: int
    hi: int
    per: int
    first: int
    offset: int


class CapacityTree:
    """Segment tree over remaining capacities: which have an open sequence, and the least of those at or above a length."""

    def __init__(self, capacity: int):
        self.size = 1 << (capacity + 1).bit_length()
        self.any = bytearray(2 * self.size)

    def set(self, slot: int, there: bool) -> None:
        i = slot + self.size
        self.any[i] = there
        while i > 1:
            i >>= 1
            self.any[i] = self.any[2 * i] | self.any[2 * i + 1]

    def tightest(self, least: int) -> int:
        """The smallest slot >= least with an open sequence, or -1."""
        i = least + self.size
        if self.any[i]:
            return least
        while i > 1:
            if not i & 1 and self.any[i + 1]:
                i += 1
                while i < self.size:
                    i = 2 * i if self.any[2 * i] else 2 * i + 1
                return i - self.size
            i >>= 1
        return -1


def best_fit_plan(counts: dict[int, int], capacity: int = CAPACITY) -> tuple[list[Run], int]:
    """Runs of best-fit decreasing over so many pieces of each length, and the number of sequences."""
    tree, runs, opened = CapacityTree(capacity), [], 0
    free: list[deque[tuple[int, int]]] = [deque() for _ in range(capacity + 1)]

    def put(room: int, first: int, count: int) -> None:
        if room and count:
            if not free[room]:
                tree.set(room, True)
            free[room].append((first, count))

    for length in sorted(counts, reverse=True):
        left, rank = counts[length], 0
        if not 0 < length <= capacity:
            raise ValueError(f"length {length} is not within 1..{capacity}")
        while left:
            room = tree.tightest(length)
            if room < 0:
                room, (first, count) = capacity, (opened, -(-left // (capacity // length)))
                opened += count
            else:
                first, count = free[room].popleft()
                if not free[room]:
                    tree.set(room, False)
            per = room // length
            used = min(count, left // per)
            if used:
                runs.append(Run(length, rank, rank + used * per, per, first, capacity - room))
                put(room - per * length, first, used)
                left, rank = left - used * per, rank + used * per
            if used < count and left and left < per:
                runs.append(Run(length, rank, rank + left, left, first + used, capacity - room))
                put(room - left * length, first + used, 1)
                used, rank, left = used + 1, rank + left, 0
            if used < count:
                if not free[room]:
                    tree.set(room, True)
                free[room].appendleft((first + used, count - used))
    return runs, opened


def pack(spark: SparkSession, df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row per piece: id_col, piece, start, length, ids_crc32, sequence_id, offset[, ids (little-endian 32-bit)]."""
    scratch = Scratch(spark, "packing")
    cut = scratch.keep(pieces(df, tokenizer_path, id_col, text_col, capacity, with_ids), "pieces")
    counts = {r["length"]: r["n"] for r in cut.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most capacity rows
    runs, _ = best_fit_plan(counts, capacity)
    salts = 16 + max(counts.values(), default=0) // RANK_ROWS
    cut = cut.withColumn("salt", F.pmod(F.xxhash64("id", "piece", "ids_crc32"), F.lit(salts)).cast("int"))
    rank = F.row_number().over(W.partitionBy("length", "salt").orderBy("id", "piece", "ids_crc32")) - 1
    before = cut.groupBy("length", "salt").agg(F.count("*").alias("n"))
    before = before.select("length", "salt", (F.sum("n").over(W.partitionBy("length").orderBy("salt")) - F.col("n")).alias("before"))
    ranked = cut.withColumn("rank", rank).join(before, ["length", "salt"]).withColumn("rank", F.col("rank") + F.col("before"))
    plan = spark.createDataFrame([tuple(r) for r in runs], "run_length long, lo long, hi long, per long, first long, at long")
    # The plan's size is bounded by the capacity and not by the corpus.
    placed = ranked.join(F.broadcast(plan) if len(runs) <= 50 * capacity else plan, (F.col("length") == F.col("run_length")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    sequence = F.col("first") + F.floor((F.col("rank") - F.col("lo")) / F.col("per"))
    offset = F.col("at") + ((F.col("rank") - F.col("lo")) % F.col("per")) * F.col("length")
    return placed.select(F.col("id").alias(id_col), "piece", "start", "length", "ids_crc32", sequence.cast("long").alias("sequence_id"), offset.cast("long").alias("offset"), *["ids"] * with_ids)


def sequences(packed: DataFrame) -> DataFrame:
    """(sequence_id, length, ids): the packed sequences themselves, from pack(..., with_ids=True); a group never exceeds the capacity."""
    parts = packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), F.array_sort(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    joined = F.aggregate("parts", F.lit("").cast("binary"), lambda a, x: F.concat(a, x["ids"]))
    return parts.select("sequence_id", "length", joined.alias("ids"))
