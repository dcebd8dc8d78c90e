"""Sources, sinks and streams."""

import random

from pyspark.sql import functions as F

from trailmine import plans, sources, streaming
from trailmine.functions import geo, udf
from trailmine.functions import keywords as kw
from trailmine.operators import evidence as ev
from trailmine.schema import POSTS
from trailmine.sources import corpus, datasource, fixtures, sinks


def triples(df):
    return {(r["user_id"], r["place_id"], r["mask"]) for r in df.collect()}


def test_posts_round_trips(spark, tmp_path):
    po, _ = fixtures.running_example(spark)
    want = {(r["user_id"], r["gx"], tuple(r["kws"])) for r in po.collect()}
    po.write.json(f"file://{tmp_path}/j")
    sources.write_posts_csv(po, f"file://{tmp_path}/c")
    sinks.write_orc(po, f"file://{tmp_path}/o")
    for df in (sources.posts_json(spark, f"file://{tmp_path}/j"), sources.posts_csv(spark, f"file://{tmp_path}/c"), sources.orc(spark, f"file://{tmp_path}/o")):
        assert {(r["user_id"], r["gx"], tuple(r["kws"])) for r in df.collect()} == want
    (tmp_path / "bad.json").write_text('{"user_id": 1, "kws": ["a"]}\nnot json\n')
    bad = sources.posts_json(spark, f"file://{tmp_path}/bad.json").cache()
    assert bad.where("_corrupt is not null").count() == 1
    assert sources.text(spark, f"file://{tmp_path}/bad.json").count() == 2


def test_bucketed_tables_join_without_exchange(spark):
    for n in ("left_t", "right_t"):
        spark.sql(f"DROP TABLE IF EXISTS {n}")
        sinks.save_bucketed(spark.range(100).withColumn("v", F.col("id") % 7), n, ["id"], 4)
    joined = spark.table("left_t").hint("merge").join(spark.table("right_t"), "id")
    assert not plans.has_node(joined, "Exchange") and joined.count() == 100
    for n in ("left_t", "right_t"):
        spark.sql(f"DROP TABLE {n}")


def test_partitioned_sink(spark, tmp_path):
    sinks.write_partitioned(spark.range(10).withColumn("k", F.col("id") % 2), f"file://{tmp_path}/p", "k")
    assert "PartitionFilters: [isnotnull(k" in plans.pushed_filters(spark.read.parquet(f"file://{tmp_path}/p").where("k = 1"))


def test_stream_equals_batch_in_any_order(spark, tmp_path):
    rnd = random.Random(4)
    _, pl = fixtures.running_example(spark)
    posts = [(i, rnd.randint(1, 5), fixtures.FAR * rnd.randint(1, 3), 0, None, [rnd.choice("abc")]) for i in range(60)]
    want = triples(ev.build(spark.createDataFrame(posts, POSTS), pl, ("a", "b"), 10))
    for run in range(2):
        rnd.shuffle(posts)
        for part in range(3):
            replay = posts[20 * part : 20 * part + 20] + posts[:5]
            spark.createDataFrame(replay, POSTS).coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/s{run}")
        stream = streaming.posts_stream(spark, f"file://{tmp_path}/s{run}")
        assert triples(streaming.run_available(streaming.evidence(stream, pl, ("a", "b"), 10), f"ev{run}", "complete")) == want
    seen = []
    streaming.remine(streaming.posts_stream(spark, f"file://{tmp_path}/s0"), pl, ("a", "b"), 10, f"file://{tmp_path}/v", lambda e, v: seen.append(triples(e)), f"file://{tmp_path}/ck").awaitTermination()
    assert seen[-1] == want and len(seen) > 1


def test_stream_windows(spark, data, tmp_path):
    corpus.event_trails(spark, data).repartition(2).write.parquet(f"file://{tmp_path}/e")
    stream = lambda: streaming.posts_stream(spark, f"file://{tmp_path}/e", 10)
    n = streaming.run_available(streaming.once(stream()), "once_t", "append").count()
    assert n == corpus.event_trails(spark, data).count()
    t = streaming.run_available(streaming.trails(stream()), "trails_t", "complete")
    assert t.agg(F.sum("posts")).first()[0] == n
    p = streaming.run_available(streaming.popularity(stream(), width="2 days", slide="1 day"), "pop_t", "complete")
    assert p.where("kw = 'click'").count() > 10


def test_python_data_source(spark, data):
    spark.dataSource.register(datasource.TrailSource)
    df = spark.read.format("trails").option("path", f"{data}/events.parquet").load()
    assert df.count() == 1000
    assert {(r[0], r[1]) for r in df.select("gx", "gy").collect()} == {(r[0], r[1]) for r in corpus.event_trails(spark, data).select("gx", "gy").collect()}


def test_column_twins(spark, data):
    po = corpus.event_trails(spark, data).limit(200)
    q = ("click", "high")
    assert po.where(kw.mask(F.col("kws"), q) != udf.mask_udf(q)("kws")).count() == 0
    df = spark.range(64).select((F.col("id") % 8).alias("x"), F.floor(F.col("id") / 8).cast("long").alias("y"))
    code = geo.morton(F.col("x"), F.col("y"), 3)
    ix, iy = geo.unmorton(F.col("c"), 3)
    back = df.withColumn("c", code).withColumn("ix", ix).withColumn("iy", iy)
    assert back.where("ix <> x or iy <> y").count() == 0 and back.select("c").distinct().count() == 64
