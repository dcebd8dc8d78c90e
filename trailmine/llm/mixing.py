"""Mixing sources to target weights with soft membership, in DataFrame functions only.

A naive Bayes classifier over hashed words, counted on labelled documents, gives every document a
posterior of each domain from its text alone. Each document gets a nonnegative rate (how often it
is to be seen) such that the expected tokens of each domain, the sum of rate * tokens * posterior,
come to the targets: least squares over the rates, by projected gradients that start at a rate of
one. A step needs only the domains' residuals, one aggregate over the documents; a document's rate
follows from its posterior and the residuals of all steps, so the model is a small list of numbers
and is applied in a projection, without a join.

Fit of the classifier: at most ``SAMPLE_ROWS`` labelled documents by the order of a hash of the id.
Token totals and residuals cover all documents and whole texts. Tokens are words.

Defined cases: a null or empty text has no tokens and the domains' shares of the labels as posterior;
its rate still follows from that. Null ids and repeated rows are documents like any other; labelled
ids count once; without labels, or for an empty table, every rate is one.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Scratch, text_or_empty

BUCKETS = 4096
SAMPLE_ROWS = 4000
#: Evidence of a text counts as that of so many words at most, which keeps memberships soft.
EVIDENCE = 20.0
ROUNDS = 60
CLOSE = 1e-6
#: Over the least total, so that soft memberships leave no rate under one.
MARGIN = 1.02


def words(text: Column) -> Column:
    return F.filter(F.split(F.lower(text_or_empty(text)), r"[ \n\t\r\x0B\x0C]"), lambda w: w != "")


def _bucket(word: Column) -> Column:
    return F.pmod(F.hash(word), F.lit(BUCKETS))


def _numbers(values: list[float]) -> Column:
    """An array of doubles that the optimizer folds into one literal."""
    return F.split(F.lit(",".join(repr(float(v)) for v in values)), ",").cast("array<double>")


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once a row."""
    return F.element_at(F.transform(F.array(value), lambda x: body(x)), 1)


@dataclass
class Model:
    """Domains, their log shares, the buckets' log odds against the first domain, and the steps' multipliers."""

    domains: list[str]
    prior: list[float]
    odds: list[list[float]]
    steps: list[list[float]]

    def posterior(self, text_words: Column) -> tuple[Column, Column]:
        """(number of words, array of the domains' posteriors)."""
        if not self.domains:
            return F.size(text_words), F.array().cast("array<double>")
        return F.size(text_words), _let(F.transform(text_words, lambda w: _bucket(w) + 1), self._soft)

    def _soft(self, at: Column) -> Column:
        scale = F.least(F.lit(1.0), F.lit(EVIDENCE) / F.greatest(F.size(at), F.lit(1)))

        def evidence(d: int) -> Column:
            table = _numbers(self.odds[d])
            return F.aggregate(at, F.lit(0.0), lambda a, b: a + F.element_at(table, b))

        logs = [F.lit(self.prior[0]), *(F.lit(self.prior[d]) + scale * evidence(d) for d in range(1, len(self.domains)))]
        return _let(F.array(*logs), lambda soft: F.transform(soft, lambda x: 1.0 / F.aggregate(soft, F.lit(0.0), lambda a, y: a + F.exp(F.least(F.lit(700.0), y - x)))))

    def rate(self, posterior: Column) -> Column:
        """The document's rate: one, then every step's projected move."""
        if not self.steps:
            return F.lit(1.0)
        flat = _numbers([x for step in self.steps for x in step])
        d = len(self.domains)
        moves = F.transform(F.sequence(F.lit(0), F.lit(len(self.steps) - 1)), lambda k: F.aggregate(F.zip_with(posterior, F.slice(flat, k * d + 1, F.lit(d)), lambda p, g: p * g), F.lit(0.0), lambda a, x: a + x))
        return F.aggregate(moves, F.lit(1.0), lambda r, m: F.greatest(F.lit(0.0), r - m))


def classifier(documents: DataFrame, labelled: DataFrame, id_col: str = "doc_id", text_col: str = "text", domain_col: str = "domain", rows: int = SAMPLE_ROWS) -> Model:
    """Naive Bayes from (id_col, domain_col) rows; an id with several domains counts as the first by name."""
    marks = labelled.where(F.col(id_col).isNotNull() & F.col(domain_col).isNotNull()).groupBy(F.col(id_col).alias("id")).agg(F.min(F.col(domain_col).cast("string")).alias("domain"))
    picked = F.broadcast(marks.orderBy(F.xxhash64("id"), "id").limit(rows))  # bounded by rows
    texts = documents.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(picked, "id")
    counted = texts.select("domain", F.explode(words(F.col("text"))).alias("w")).groupBy("domain", _bucket(F.col("w")).alias("b")).agg(F.count("*").alias("n"))
    counts: dict[str, dict[int, int]] = {}
    for r in counted.collect():  # BUCKETS rows a domain at most
        counts.setdefault(r["domain"], {})[r["b"]] = r["n"]
    shares = {r["domain"]: r["n"] for r in texts.groupBy("domain").agg(F.count_distinct("id").alias("n")).collect()}
    domains = sorted(shares)
    total = sum(shares.values())
    logp = []
    for d in domains:
        c = counts.get(d, {})
        every = sum(c.values()) + 0.1 * BUCKETS
        logp.append([math.log((c.get(b, 0) + 0.1) / every) for b in range(BUCKETS)])
    odds = [[p - q for p, q in zip(row, logp[0], strict=True)] for row in logp]
    return Model(domains, [math.log(shares[d] / total) for d in domains], odds, [])


def fit(spark: SparkSession, documents: DataFrame, labelled: DataFrame, weights: dict[str, float], total: float | None = None, id_col: str = "doc_id", text_col: str = "text", domain_col: str = "domain") -> Model:
    """Classifier and steps for the targets: total tokens times the domains' weights.

    Without a total, it is the least one at which no domain has to give up tokens, so that
    rates stay at one or above and mixing drops nothing.
    """
    scratch = Scratch(spark, "mixing")
    model = classifier(documents, labelled, id_col, text_col, domain_col)
    count = len(model.domains)
    if not count:
        return model
    n, p = model.posterior(words(F.col(text_col)))
    table = scratch.keep(documents.select(n.cast("double").alias("t"), p.alias("p")), "posteriors")
    sums = [F.coalesce(F.sum(F.col("t") * F.col("p")[d]), F.lit(0.0)) for d in range(count)]
    pairs = [F.coalesce(F.sum(F.col("t") * F.col("p")[d] * F.col("p")[e]), F.lit(0.0)) for d in range(count) for e in range(count)]
    first = table.agg(*[x.alias(f"s{i}") for i, x in enumerate(sums + pairs)]).first()
    have, gram = [float(x) for x in first[:count]], [float(x) for x in first[count:]]
    if not sum(have):
        return model
    share = [max(0.0, float(weights.get(d, 0.0))) for d in model.domains]
    share = [x / sum(share) for x in share]
    total = total if total is not None else MARGIN * max(h / s for h, s in zip(have, share, strict=True) if s > 0)
    target = [total * s for s in share]
    # Residuals count relative to the domain's tokens; the step is one over the largest eigenvalue, bounded by row sums.
    scale = [1.0 / max(h, 1.0) for h in have]
    step = 1.0 / max(sum(abs(gram[d * count + e]) * math.sqrt(scale[d] * scale[e]) for e in range(count)) for d in range(count))
    reached = have
    for _ in range(ROUNDS):
        gap = [r - t for r, t in zip(reached, target, strict=True)]
        if max(abs(g) for g in gap) <= CLOSE * total:
            break
        model.steps.append([step * g * s for g, s in zip(gap, scale, strict=True)])
        r = model.rate(F.col("p"))
        reached = [float(x) for x in table.agg(*[F.sum(r * F.col("t") * F.col("p")[d]).alias(f"s{d}") for d in range(count)]).first()]
    scratch.drop("posteriors")
    return model


def with_rates(documents: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """All columns, and (_tokens, _posterior, _rate)."""
    n, p = model.posterior(words(F.col(text_col)))
    out = documents.withColumns({"_tokens": n.cast("long"), "_posterior": p})
    return out.withColumn("_rate", model.rate(F.col("_posterior")))


def draw(documents: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents as often as their rates say, a fraction by a hash of id and text: the same draw at every run."""
    out = with_rates(documents, model, text_col)
    chance = F.pmod(F.xxhash64(id_col, text_col), F.lit(1 << 20)) / float(1 << 20)
    times = (F.floor("_rate") + (chance < F.col("_rate") - F.floor("_rate")).cast("long")).cast("int")
    return out.select(*documents.columns, F.explode(F.array_repeat(F.lit(0), times)).alias("_copy")).drop("_copy")
