"""Every query against its SQL on the smallest tables, and plans."""

import math

import duckdb
import pytest

import __spark_entry__ as E
from trailmine import api, plans, queries
from trailmine.operators import baselines, locality, measures, relational
from trailmine.schema import PlaceSetQuery
from trailmine.sources import corpus, fixtures, table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"frequent_postings_bitmap", "frequent_pyramid_by_level", "overlap_by_cardinality", "overlap_by_cardinality_orders"}


def told(v):
    if v is None or isinstance(v, float) and math.isnan(v):
        return "null"
    return f"{v:.6g}" if isinstance(v, float) else str(v)


@pytest.fixture(scope="module")
def duck(data):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{data}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", [n for n in queries.QUERIES if n not in SLOW])
def test_query(spark, duck, data, name):
    df = queries.QUERIES[name](spark, data)
    cols = sorted(df.columns)
    got = sorted(tuple(told(r[c]) for c in cols) for r in df.collect())
    if name in queries.ORACLE:
        r = duck.sql(queries.ORACLE[name])
        assert sorted(r.columns) == cols
        at = [r.columns.index(c) for c in cols]
        assert got == sorted(tuple(told(x[i]) for i in at) for x in r.fetchall())


def test_entry_and_registry(spark):
    assert E.entry(spark).count() == 10 + 1287 + 11606
    assert set(queries.ORACLE) <= set(queries.QUERIES) and set(E.oracle_sql()) <= set(E.queries())


def test_grid_join_is_an_equi_join(spark, data):
    po, pl = corpus.event_trails(spark, data), corpus.lattice_places(spark)
    assert not plans.has_node(locality.local_pairs(po, pl, 100), "CartesianProduct", "BroadcastNestedLoopJoin", "BatchEvalPython")
    assert plans.has_node(locality.local_pairs(po, pl, 100, strategy="nested"), "CartesianProduct", "BroadcastNestedLoopJoin")


def test_scans_prune_and_push(spark, data):
    pushed = plans.pushed_filters(table(spark, data, "orders", "o_orderkey", "o_custkey").where("o_custkey = 7"))
    assert "EqualTo(o_custkey,7)" in pushed and "o_totalprice" not in pushed


def test_catalog_and_jaccard(spark):
    assert {c["approach"] for c in baselines.CATALOG if c["social"] and c["textual"]} == {"popularity", "association"}
    a, b = (spark.createDataFrame([(x,) for x in s], "set_key string") for s in (["1", "2"], ["2", "3", "4"]))
    assert measures.jaccard(a, b) == 0.25 and measures.mean_by_cardinality([(2, 0.5), (2, 0.0), (3, 1.0)]) == {2: 0.25, 3: 1.0}
    assert measures.recall(a, b) == 1 / 3


def test_sampling_takes_whole_trails(spark, data):
    po = corpus.event_trails(spark, data)
    some = relational.sample_users(po, 32)
    kept = [r["user_id"] for r in some.select("user_id").distinct().collect()]
    assert 0 < len(kept) < 15 and some.count() == po.where(po.user_id.isin(kept)).count()


def test_sql_surface(spark):
    po, pl = fixtures.running_example(spark)
    api.register(spark, po, pl, PlaceSetQuery(("a", "b"), eps=10, sigma=2))
    assert {r["set_key"] for r in spark.sql("SELECT set_key FROM place_sets").collect()} == {"1|2", "1|2|3", "2|3"}
    assert [tuple(r) for r in api.place_sets_for(spark, "a, b", 2, 2, eps=10).select("set_key", "support").collect()] == [("1|2", 2), ("2|3", 2)]
    got = spark.sql("SELECT s.set_key FROM VALUES (array(1, 2, 3)) t(p), LATERAL place_subsets(p, 2) s")
    assert {r["set_key"] for r in got.collect()} == {"1|2", "1|3", "2|3"}
