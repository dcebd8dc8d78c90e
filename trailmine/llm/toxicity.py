"""Toxicity by compression distance.

Two zstandard dictionaries, each trained by zstandard on its own class: one on windows of ordinary
text, one on windows of toxic text. What a window's length with the toxic dictionary falls short of
its length with the ordinary one is its compression distance. A window is a word with its spaces,
spelled in several alphabets; runs of letters above ``LONGEST`` are cut into windows that overlap by half,
and punctuation within a word cuts it, so that every character of a text is in a window. Longer windows
do worse, because what a few letters save is lost in the chance matches of the words beside it: with
trained dictionaries the held-out recall at 0.7 on a sample of check_s was 0.95 with one word a window, 0.73 with two and 0.08 with six.

The toxic dictionary is trained on the windows of toxic documents whose word, or beginning of a word, is far
likelier there than in ordinary documents; the rest of a toxic document is ordinary text. Training needs many
windows: where some hundred toxic documents are all there is, dictionaries that simply hold the most frequent ordinary
words and those telling beginnings calibrate better, and are taken then. The thresholds are
calibrated: a logistic curve over the largest
saving and the numbers of windows above three savings, fitted on labelled documents that the
dictionaries were not made from, and set to the classes' true shares.

Fit: at most ``SAMPLE_ROWS`` labelled documents a class, by the order of a hash of the id; of each, windows
from its whole text, up to ``SAMPLE_WINDOWS`` distinct ones at even distances. Everything else covers all rows and whole texts.

Defined cases: a null or empty text scores like one without any saving; a null id keeps its row;
without toxic or ordinary labels to learn from every score is the share of toxic labels; of too few windows to
train on, the windows themselves make the dictionary; repeated rows each get their row.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import zstandard as zstd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import text_or_empty

SAMPLE_ROWS = 5000
#: Distinct windows of a document that the fit looks at.
SAMPLE_WINDOWS = 20_000
#: Letters of a window.
LONGEST = 64
#: Distinct words that a worker remembers the savings of.
REMEMBERED = 1 << 18
#: Longer words are not remembered.
REMEMBERED_CHARS = 256
DICTIONARY_BYTES = 49_152
#: Windows that a dictionary is trained on at most, and the bytes of its segments and of what is counted in them.
TRAINED_WINDOWS = 200_000
#: Words of a list of ordinary ones.
FREQUENT = 4000
SEGMENT, COUNTED = 60, 8
#: Alphabets that a letter is written in, as shifts of its bytes.
SHIFTS = (0, 85, 170)
#: Savings that are counted apart, in bytes.
STEPS = (3, 6, 10)
#: Every place of a dictionary is looked up, for matches of four bytes or more.
SEARCH = {"window_log": 18, "hash_log": 17, "chain_log": 17, "search_log": 6, "min_match": 4, "target_length": 64, "strategy": zstd.STRATEGY_LAZY}
#: A telling word or beginning is in at least this share of the sample's toxic documents, and so many times likelier there.
SHARE, LEAST_DOCUMENTS = 0.02, 3
#: What is tried for that, the first one that calibrates best.
ODDS = (150.0, 60.0)
_CUT = re.compile(r"[\W_]+")


@dataclass
class Model:
    """Dictionaries and curve; the compressors are made anew in each process."""

    ordinary: bytes
    toxic: bytes
    center: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    base: float
    _made: tuple | None = field(default=None, repr=False)
    _seen: dict[str, int] = field(default_factory=dict, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"_made": None, "_seen": {}}

    def _compressors(self) -> tuple:
        if self._made is None:
            made = []
            for content in (self.ordinary, self.toxic):
                # As long as each other, so that matches lie equally far back and cost the same.
                d = zstd.ZstdCompressionDict(content.ljust(DICTIONARY_BYTES, b"\0"), dict_type=zstd.DICT_TYPE_RAWCONTENT)
                p = zstd.ZstdCompressionParameters(**SEARCH, write_content_size=0, write_checksum=0, write_dict_id=0, format=zstd.FORMAT_ZSTD1_MAGICLESS)
                d.precompute_compress(compression_params=p)
                made.append(zstd.ZstdCompressor(dict_data=d, compression_params=p).compress)
            self._made = tuple(made)
        return self._made

    def saving(self, word: str) -> int:
        """Bytes that a word takes less with the toxic dictionary, at its best window."""
        plain, harsh = self._compressors()
        return max((len(plain(w)) - len(harsh(w)) for w in map(spelled, windows(word))), default=0)

    def features(self, text: str) -> tuple[float, ...]:
        """Largest saving, words that save so many bytes or more for each of the steps, number of words."""
        seen = self._seen
        if len(seen) > REMEMBERED:
            seen.clear()
        words = text.lower().split()
        saved = []
        for w in words:
            s = seen.get(w)
            if s is None:
                s = self.saving(w)
                if len(w) <= REMEMBERED_CHARS:
                    seen[w] = s
            if s >= STEPS[0]:
                saved.append(s)
        return (max(saved, default=0), *(sum(x >= step for x in saved) for step in STEPS), len(words))

    def scores(self, rows: np.ndarray) -> np.ndarray:
        if not len(self.weights):
            return np.full(len(rows), self.base)
        x = (curve(rows) - self.center) / self.scale
        return 1 / (1 + np.exp(-np.clip(x @ self.weights[:-1] + self.weights[-1], -30, 30)))


def spelled(text: str) -> bytes:
    """Each byte of a text written in several alphabets, so that a match of a few letters outweighs its own cost."""
    return text.encode("utf-8", "replace").decode("latin-1").translate(_SPELLING).encode("latin-1")


_SPELLING = {b: "".join(chr((b + k) % 256) for k in SHIFTS) for b in range(256)}


def pieces(word: str) -> Iterator[str]:
    """A word's letters and digits between marks; of long ones, overlapping parts that cover all."""
    for w in _CUT.split(word):
        if w:
            yield w[:LONGEST]
            for at in range(LONGEST // 2, len(w) - LONGEST // 2, LONGEST // 2):
                yield w[at : at + LONGEST]


def windows(word: str) -> Iterator[str]:
    return (f" {w} " for w in pieces(word))


def dictionary(samples: list[str]) -> bytes:
    """A dictionary that zstandard trains on the samples; of too few samples, the samples themselves."""
    spelt = [spelled(x) for x in samples]
    try:
        return zstd.train_dictionary(DICTIONARY_BYTES, spelt, k=SEGMENT, d=COUNTED).as_bytes()
    except zstd.ZstdError:
        return b"".join(dict.fromkeys(spelt))[-DICTIONARY_BYTES:]


def beginnings(word: str) -> list[str]:
    """A word with a space on both sides, and its first four to nine letters after a space."""
    return [f" {word} ", *(f" {word[:k]}" for k in range(4, min(10, len(word))))] if len(word) > 3 else []


def curve(rows: np.ndarray) -> np.ndarray:
    r = np.log1p(np.asarray(rows, dtype=np.float64).reshape(-1, len(STEPS) + 2))
    return np.column_stack((r, r[:, 1:-1] - 0.5 * r[:, -1:]))


def train(texts: list[str], toxic: np.ndarray, shares: tuple[float, float]) -> Model:
    """A model from labelled texts; shares: how often labels are ordinary and toxic."""
    total = sum(shares)
    base = shares[1] / total if total else 0.0
    half = np.arange(len(texts)) % 2 == 0
    docs: dict[int, Counter] = {0: Counter(), 1: Counter()}
    seen: dict[int, Counter] = {0: Counter(), 1: Counter()}
    n = {0: 0, 1: 0}
    for t, y in ((t, int(y)) for t, y, h in zip(texts, toxic, half, strict=True) if h):
        words = list(dict.fromkeys(p for w in t.lower().split() for p in pieces(w)))
        words = words[:: -(-len(words) // SAMPLE_WINDOWS) or 1]
        docs[y].update({x for w in words for x in beginnings(w)})
        seen[y].update(words)
        n[y] += 1
    none = np.zeros(0)
    if not n[0] or not n[1] or len(set(toxic[~half].tolist())) < 2:
        return Model(b"", b"", none, none, none, base)
    need = max(LEAST_DOCUMENTS, SHARE * n[1])
    odds = {w: (c + 0.5) / (n[1] + 1) / ((docs[0][w] + 0.5) / (n[0] + 1)) for w, c in docs[1].items() if c >= need}
    y, rest = toxic[~half].astype(float), [t for t, h in zip(texts, half, strict=True) if not h]
    # Each class counts by its true share, whatever its share of the sample.
    weight = np.where(y == 1, shares[1] / total / y.mean(), shares[0] / total / (1 - y.mean()))
    usual = sorted(seen[0].items(), key=lambda x: (x[1], x[0]))[-FREQUENT:]
    trained, listed = dictionary(_samples(seen[0])), spelled(f" {' '.join(w for w, _ in usual)} ")[-DICTIONARY_BYTES:]
    best: tuple[float, Model] | None = None
    for least in ODDS:
        telling = {w: o for w, o in odds.items() if o >= min(least, 0.5 * n[0])}
        harsh = _samples({w: c for w, c in seen[1].items() if not telling.keys().isdisjoint(beginnings(w))})
        for pair in ((trained, dictionary(harsh)), (listed, spelled("".join(_chosen(docs[1], telling)))[-DICTIONARY_BYTES:])):
            model = Model(*pair, none, none, none, base)
            loss = _calibrate(model, np.array([model.features(t) for t in rest]), y, weight)
            if best is None or loss < 0.98 * best[0]:
                best = (loss, model)
    return best[1]


def _chosen(counts: Counter, odds: dict[str, float]) -> list[str]:
    """Words and beginnings for a list, the likeliest last; none within another."""
    kept: list[str] = []
    for w in sorted(odds, key=lambda w: (-odds[w], len(w), w)):
        # The longest going on of a beginning that most of its documents share; then nothing within what is kept.
        longest = max((x for x in counts if x.startswith(w) and counts[x] >= 0.7 * counts[w]), key=lambda x: (len(x), x))
        if not any(longest.startswith(k.rstrip()) or k.startswith(longest) for k in kept):
            kept.append(longest)
    return kept[::-1]


def _samples(counts: dict[str, int]) -> list[str]:
    """Windows as often as their words occur, in a mixed order; in proportion where they are too many."""
    step = -(-sum(counts.values()) // TRAINED_WINDOWS) or 1
    out = [f" {w} " for w, c in sorted(counts.items(), key=lambda x: (-x[1], x[0])) for _ in range(-(-c // step))][:TRAINED_WINDOWS]
    return sorted(out, key=lambda w: zlib.crc32(w.encode("utf-8", "replace")))


def _calibrate(model: Model, rows: np.ndarray, y: np.ndarray, weight: np.ndarray) -> float:
    """Fit the model's curve by Newton steps of the penalised logistic likelihood; the mean loss."""
    x = curve(rows)
    model.center, model.scale = x.mean(axis=0), x.std(axis=0) + 1e-6
    x = np.column_stack(((x - model.center) / model.scale, np.ones(len(x))))
    beta = np.zeros(x.shape[1])
    for _ in range(40):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        h = (x * (weight * p * (1 - p) + 1e-9)[:, None]).T @ x + 0.05 * np.eye(len(beta))
        step = np.linalg.solve(h, x.T @ (weight * (p - y)) + 0.05 * beta)
        beta -= step
        if np.abs(step).max() < 1e-8:
            break
    model.weights = beta
    p = np.clip(1 / (1 + np.exp(-np.clip(x @ beta, -30, 30))), 1e-9, 1 - 1e-9)
    return float(-(weight * (y * np.log(p) + (1 - y) * np.log(1 - p))).mean())


def fit(documents: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", rows: int = SAMPLE_ROWS) -> Model:
    """A model from the labels given; the caller leaves out what it holds out."""
    marks = labels.where(F.col(id_col).isNotNull() & F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("id")).agg(F.max(label_col).cast("int").alias("y"))
    counts = {r["y"]: r["n"] for r in marks.groupBy("y").agg(F.count("*").alias("n")).collect()}
    picked = None
    for y in (0, 1):
        part = marks.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(2 * rows)
        picked = part if picked is None else picked.unionByName(part)
    texts = documents.select(F.col(id_col).alias("id"), text_or_empty(F.col(text_col)).alias("text"))
    # picked has at most 4 * rows rows.
    sample = texts.join(F.broadcast(picked), "id").orderBy(F.xxhash64("id"), "id").toPandas()
    sample = sample.drop_duplicates("id").groupby("y").head(rows).reset_index(drop=True)
    return train(sample["text"].tolist(), sample["y"].to_numpy(dtype=int), (counts.get(0, 0), counts.get(1, 0)))


def score(documents: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.7) -> DataFrame:
    """(id_col, score, predicted) of every row."""
    rows = documents.select(F.col(id_col).cast("long").alias("id"), text_or_empty(F.col(text_col)).alias("text"))

    def stage(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            s = model.scores(np.array([model.features(t) for t in b["text"]])) if len(b) else np.zeros(0)
            yield pd.DataFrame({"id": b["id"].astype("Int64"), "score": s, "predicted": (s >= threshold).astype("int32")})

    return rows.mapInPandas(stage, "id long, score double, predicted int").withColumnRenamed("id", id_col)
