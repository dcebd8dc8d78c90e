"""Quality by ordinal regression on graded ratings.

A cumulative-link (proportional odds) model: one weight per bucket of hashed text, shared by all
grades, and a rising threshold for each step of the scale. P(grade >= k) is the logistic function of
the text's score less the k-th threshold, which gives the expected grade and the tail
probabilities for selection. Features are a text's words, the words' shapes (case, closing
marks, length) and repetitions of the word before, hashed to ``BUCKETS``, as counts over the square root of the number of words.

Fit: at most ``SAMPLE_ROWS`` rated documents, their whole texts, by the order of a hash of the id. The
executors count the features; only those, at most ``BUCKETS`` a document, reach the driver. Scoring covers all rows and whole texts.

Defined cases: a null or empty text has the score zero; a null id keeps its row; with one grade
only, or none, every document gets that grade (the lowest); repeated rows each get their row.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field
from operator import eq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import text_or_empty

BUCKETS = 1 << 16
SAMPLE_ROWS = 8000
ROUNDS = 150
BLOCK_ROWS = 500
RIDGE = 1e-3
REMEMBERED = 1 << 18
#: Longer words are not remembered.
REMEMBERED_CHARS = 256
MARKS = ".,!?*$#&%|:;\"'()[]{}<>"


def buckets(word: str) -> tuple[int, int]:
    """The buckets of a white-space separated word: what it says and how it looks."""
    core = word.strip(MARKS)
    tail = word[len(word.rstrip(MARKS)) :] if core else word
    case = "A" if core.isupper() and len(core) > 1 else "a" if core.islower() else "Aa" if core[:1].isupper() else "0"
    look = f"{case}|{tail}|{min(len(core), 16) // 4}"
    return zlib.crc32(f"w{core.lower()}".encode("utf-8", "replace")) % BUCKETS, zlib.crc32(f"s{look}".encode("utf-8", "replace")) % BUCKETS


#: The bucket of words that repeat the one before.
AGAIN = zlib.crc32(b"again") % BUCKETS


def repeats(words: list[str]) -> int:
    """How many words repeat the one before."""
    return sum(map(eq, words, words[1:]))


@dataclass
class Model:
    """Weights of the buckets and the thresholds; each process remembers words' summed weights."""

    weights: np.ndarray
    thresholds: np.ndarray
    grades: int
    _seen: dict[str, float] = field(default_factory=dict, repr=False)

    def __getstate__(self):
        return self.__dict__ | {"_seen": {}}

    def value(self, text: str) -> float:
        """The score of a whole text."""
        words, seen = text.split(), self._seen
        if not words:
            return 0.0
        again = repeats(words) * self.weights[AGAIN]
        if len(seen) > REMEMBERED:
            seen.clear()
        try:
            return (sum(map(seen.__getitem__, words)) + again) / len(words) ** 0.5
        except KeyError:
            return (sum(map(self._weight, words)) + again) / len(words) ** 0.5

    def _weight(self, word: str) -> float:
        known = self._seen.get(word)
        if known is None:
            a, b = buckets(word)
            known = float(self.weights[a] + self.weights[b])
            if len(word) <= REMEMBERED_CHARS:
                self._seen[word] = known
        return known

    def tails(self, values: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k from 1."""
        return 1 / (1 + np.exp(-np.clip(values[:, None] - self.thresholds, -40, 40)))


def features(text: str) -> tuple[np.ndarray, np.ndarray]:
    """The buckets of a whole text and their values."""
    words = text.split()
    counts = Counter(b for w, c in Counter(words).items() for b in buckets(w) * c)
    counts[AGAIN] += repeats(words)
    values = np.fromiter(counts.values(), float, len(counts)) / max(1, len(words)) ** 0.5
    return np.fromiter(counts, np.int32, len(counts)), values.astype(np.float32)


def train(texts: Iterable[str], grades: np.ndarray, scale: int) -> Model:
    """A model of texts with grades 0..scale-1."""
    return maximise([features(t) for t in texts], grades, scale)


def maximise(rows: list[tuple[np.ndarray, np.ndarray]], grades: np.ndarray, scale: int) -> Model:
    """Maximum of the ridge-penalised likelihood, by full gradients with per-weight steps; uses up the list of features."""
    steps = scale - 1
    if steps < 1 or len(set(grades.tolist())) < 2:
        only = int(grades[0]) if len(grades) else 0
        return Model(np.zeros(BUCKETS), np.where(np.arange(1, steps + 1) <= only, -40.0, 40.0), scale)
    # Blocks of documents: a gradient's intermediate arrays are as long as a block, for the driver's memory is small.
    blocks = []
    for at in range(0, len(rows), BLOCK_ROWS):
        part = rows[at : at + BLOCK_ROWS]
        rows[at : at + BLOCK_ROWS] = [None] * len(part)
        local = np.repeat(np.arange(len(part), dtype=np.int32), [len(c) for c, _ in part])
        blocks.append((at, len(part), local, np.concatenate([c for c, _ in part]), np.concatenate([x for _, x in part])))
    n, y = len(grades), np.asarray(grades)
    w = np.zeros(BUCKETS)
    # Thresholds as a first one and positive gaps, so that they stay in order.
    share = np.array([(y >= k).mean() for k in range(1, scale)]).clip(1e-3, 1 - 1e-3)
    start = np.log((1 - share) / share)
    theta = np.concatenate((start[:1], np.log(np.maximum(np.diff(start), 1e-2))))
    m, v, rate = [np.zeros(BUCKETS), np.zeros(steps)], [np.zeros(BUCKETS), np.zeros(steps)], 0.05
    for it in range(1, ROUNDS + 1):
        gaps = np.exp(theta[1:])
        t = np.concatenate((theta[:1], theta[0] + np.cumsum(gaps)))
        f = np.concatenate([np.bincount(row, weights=val * w[col], minlength=size) for _, size, row, col, val in blocks])
        # tail[k] = P(grade >= k), with 1 and 0 at the ends; P(grade = y) is a difference of two.
        tail = np.column_stack((np.ones(n), 1 / (1 + np.exp(-np.clip(f[:, None] - t, -40, 40))), np.zeros(n)))
        hi, lo = tail[np.arange(n), y], tail[np.arange(n), y + 1]
        dh, dl = hi * (1 - hi), lo * (1 - lo)
        p = np.maximum(hi - lo, 1e-12)
        gf = -(dh - dl) / p / n
        gt = np.zeros(steps)
        for k in range(steps):  # d/dt_k: the upper end's threshold is t[y-1], the lower end's t[y]
            gt[k] = (np.where(y == k + 1, dh / p, 0) - np.where(y == k, dl / p, 0)).sum() / n
        gw = RIDGE * w / n
        for at, _, row, col, val in blocks:
            gw += np.bincount(col, weights=val * gf[at + row], minlength=BUCKETS)
        gtheta = np.concatenate(([gt.sum()], np.cumsum(gt[::-1])[::-1][1:] * gaps))
        for x, g, i in ((w, gw, 0), (theta, gtheta, 1)):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.99 * v[i] + 0.01 * g * g
            x -= rate * (m[i] / (1 - 0.9**it)) / (np.sqrt(v[i] / (1 - 0.99**it)) + 1e-9)
    gaps = np.exp(theta[1:])
    return Model(w, np.concatenate((theta[:1], theta[0] + np.cumsum(gaps))), scale)


def fit(documents: DataFrame, ratings: DataFrame, scale: int, id_col: str = "doc_id", text_col: str = "text", grade_col: str = "grade", rows: int = SAMPLE_ROWS) -> Model:
    """A model from the ratings given, grades 0..scale-1; several ratings of an id count as the lowest."""
    marks = ratings.where(F.col(id_col).isNotNull() & F.col(grade_col).between(0, scale - 1)).groupBy(F.col(id_col).alias("id")).agg(F.min(grade_col).cast("int").alias("grade"))
    picked = marks.orderBy(F.xxhash64("id"), "id").limit(rows)
    texts = documents.select(F.col(id_col).alias("id"), text_or_empty(F.col(text_col)).alias("text"))

    def counted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            found = [features(t) for t in b["text"]]
            yield pd.DataFrame({"id": b["id"], "grade": b["grade"], "cols": [c.tobytes() for c, _ in found], "vals": [x.tobytes() for _, x in found]})

    # picked has at most that many rows; features are counted by the executors, so no text reaches the driver.
    shape = T.StructType([picked.schema["id"], picked.schema["grade"], T.StructField("cols", T.BinaryType()), T.StructField("vals", T.BinaryType())])
    sample = texts.join(F.broadcast(picked), "id").select("id", "grade", "text").mapInPandas(counted, shape).orderBy(F.xxhash64("id"), "id").toPandas()
    sample = sample.drop_duplicates("id").head(rows)
    grades = sample["grade"].to_numpy(dtype=int)
    found = [(np.frombuffer(c, np.int32), np.frombuffer(x, np.float32)) for c, x in zip(sample["cols"], sample["vals"], strict=True)]
    del sample
    return maximise(found, grades, scale)


def score(documents: DataFrame, model: Model, text_col: str = "text", keep_from: int = 1, least: float = 0.5) -> DataFrame:
    """All columns of the documents, and expected_grade, tail (P(grade >= k) for k from 1) and accepted.

    A document is accepted if P(grade >= keep_from) is at least ``least``.
    """

    @F.pandas_udf("struct<expected_grade double, tail array<double>>")
    def judged(texts: pd.Series) -> pd.DataFrame:
        tails = model.tails(np.array([model.value(t) for t in texts], dtype=float)) if len(texts) else np.zeros((0, model.grades - 1))
        return pd.DataFrame({"expected_grade": tails.sum(axis=1), "tail": list(tails)})

    out = documents.withColumn("_judged", judged(text_or_empty(F.col(text_col))))
    fresh = {"expected_grade": F.col("_judged.expected_grade"), "tail": F.col("_judged.tail"), "accepted": F.element_at("_judged.tail", keep_from) >= least}
    return out.withColumns(fresh).drop("_judged")
