"""The registered queries of the operators, one a contract, and their SQL where SQL expresses them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import cap_filters, licences, lines, metric_search, mixing, packing, quality, repeats, simhash, toxicity


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_tokenizer() -> str:
    """Where the public tokenizer of the packing contract lies; read from its package at run time."""
    from trailmine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links at a cosine of 0.98 or more within a label, and their components."""
    return cap_filters.near_duplicates(spark, _table(spark, sf_dir, "embeddings"))


def op2_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licence of every document, its own or its directory's; a document's path is source/id div 1000/id div 100/id."""
    path = F.concat_ws("/", F.col("source"), F.expr("doc_id div 1000"), F.expr("doc_id div 100"), F.col("doc_id"))
    out = licences.scan(spark, _table(spark, sf_dir, "documents"), path=path)
    return out.withColumn("cosine", F.round("cosine", 6))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Place of every piece of every document in sequences of 4096 tokens."""
    return packing.pack(spark, _table(spark, sf_dir, "documents"), word_tokenizer())


def op4_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is left of every document without bytes of 400-byte strings that occur again."""
    return repeats.deduplicate(spark, _table(spark, sf_dir, "documents"))


def op5_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five highest integer inner products of every fiftieth vector."""
    rows = _table(spark, sf_dir, "embeddings")
    whole = F.transform("embedding", lambda x: F.floor(F.lit(256) * x.cast("double")).cast("double"))
    # floor() of a non-finite double is a large whole number, so those vectors go first.
    fit = F.when(metric_search.usable(F.col("embedding").cast("array<double>")), whole)
    return metric_search.top_k(spark, rows.select("vec_id", fit.alias("embedding")), F.col("vec_id") % 50 == 0, 5)


def _held_out(id_col: str) -> F.Column:
    """The third of the ids that classifiers learn nothing from."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document, learned from the labels that are not held out."""
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    model = toxicity.fit(docs, labels.where(~_held_out("doc_id")))
    return toxicity.score(docs, model).select("doc_id", _held_out("doc_id").alias("held_out"), "score", "predicted")


def graded(labels: DataFrame) -> DataFrame:
    """The ratings as three grades: 0 low quality, 1 good but toxic, 2 good."""
    return labels.select("doc_id", F.when(F.col("quality") == 0, 0).when(F.col("toxic") == 1, 1).when((F.col("quality") == 1) & (F.col("toxic") == 0), 2).alias("grade"))


def quality_model(docs: DataFrame, labels: DataFrame) -> quality.Model:
    """Fitted on the ratings of the two thirds of the ids that are not held out."""
    return quality.fit(docs, graded(labels.where(~_held_out("doc_id"))), 3)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Expected grade, tail probabilities and acceptance of every document."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    out = quality.score(docs, quality_model(docs, _table(spark, sf_dir, "labels")))
    return out.select("doc_id", _held_out("doc_id").alias("held_out"), "expected_grade", F.col("tail")[0].alias("p_good"), F.col("tail")[1].alias("p_clean"), "accepted")


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    return simhash.near_duplicates(spark, _table(spark, sf_dir, "documents"))


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What is left of every document without lines that an earlier line equals but for one edit at most."""
    out = lines.deduplicate(spark, _table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.col("_lines").cast("long").alias("n_lines"), F.col("_dropped").cast("long").alias("n_dropped"), F.length("text").cast("long").alias("n_chars"), F.sha2(F.col("text").cast("binary"), 256).alias("kept_sha256"))


#: Shares of the tokens that the mix aims at.
TARGETS = {"en": 0.5, "de": 0.2, "fr": 0.2, "es": 0.1}


def mixing_model(spark: SparkSession, docs: DataFrame, all_docs: DataFrame, labels: DataFrame) -> mixing.Model:
    """Domains are languages, as known for the rated documents; fitted to mix docs."""
    rated = all_docs.select("doc_id", F.col("lang").alias("domain")).join(labels.select("doc_id").distinct(), "doc_id", "left_semi")
    return mixing.fit(spark, docs, rated, TARGETS)


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Posteriors and rate of every document."""
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = mixing_model(spark, docs, docs, _table(spark, sf_dir, "labels"))
    out = mixing.with_rates(docs, model)
    shares = [F.round(F.col("_posterior")[i], 9).alias(f"p_{d}") for i, d in enumerate(model.domains)]
    return out.select("doc_id", F.col("_tokens").alias("n_tokens"), *shares, F.col("_rate").alias("rate"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"op1_embedding_dedup": op1_embedding_dedup, "op2_licences": op2_licences, "op3_packing": op3_packing, "op4_repeats": op4_repeats, "op5_topk": op5_topk, "op6_toxicity": op6_toxicity, "op7_quality": op7_quality, "op8_simhash": op8_simhash, "op9_line_dedup": op9_line_dedup, "op10_mixing": op10_mixing}


def oracle_sql() -> dict[str, str]:
    top = """
        WITH w AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS v FROM embeddings
                   WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0
                     AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
             s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(q.v, c.v) AS BIGINT) AS score
                   FROM w q JOIN w c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id),
             r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5"""
    return {"op5_topk": top}
