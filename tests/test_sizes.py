"""What must hold when tables grow: places that share a spot, pairs counted in blocks, rows that are never formed."""

import random
import time

import pytest

from test_mining import WAYS, brute, corpus_of, rows
from trailmine import plans, queries, streaming
from trailmine.operators import baselines, batch, lattice, miners, pairs, topk
from trailmine.operators import evidence as ev
from trailmine.schema import PlaceSetQuery


def shared_spots(spark, seed):
    """corpus_of with more places at three of its spots."""
    posts, places, po, _ = corpus_of(spark, seed)
    more = [*places, (20, *places[0][1:]), (21, *places[0][1:]), (22, *places[3][1:])]
    return posts, more, po, spark.createDataFrame(more, "place_id long, x long, y long")


@pytest.mark.parametrize("way", [WAYS[i] for i in (0, 1, 2, 6)], ids=lambda w: "-".join(map(str, w.values())))
def test_places_at_one_spot_are_mined_once(spark, way):
    posts, places, po, pl = shared_spots(spark, 7)
    want = brute(posts, places, ("a", "b"), 3, 25)
    found = miners.mine(po, pl, PlaceSetQuery(("a", "b"), m=3, eps=25, sigma=2), **way)
    assert rows(found.df) == sorted(("|".join(map(str, s)), v[0]) for s, v in want.items() if v[0] >= 2)
    assert found.stats.survivors[0] <= len({p[1:] for p in places}) < len(places)
    by_size = {r["size"]: r["max_support"] for r in miners.by_size(found, 3).collect()}
    assert by_size == {r["size"]: r["s"] for r in found.survivors.groupBy("size").agg({"support": "max"}).toDF("size", "s").collect()}


def test_a_place_at_two_spots_is_no_copy(spark):
    posts, places, po, _ = corpus_of(spark, 8)
    pl = spark.createDataFrame([*places, (20, *places[0][1:]), (20, *places[1][1:])], "place_id long, x long, y long")
    found = {r["set_key"]: r["support"] for r in miners.mine(po, pl, PlaceSetQuery(("a", "b"), m=1, eps=25, sigma=1)).df.collect()}
    at = [p[1:] for p in places[:2]]
    users = {}
    for u, x, y, k in posts:
        if any((x - a) ** 2 + (y - b) ** 2 <= 625 for a, b in at):
            users.setdefault(u, set()).update(k)
    assert found.get("20", 0) == sum({"a", "b"} <= k for k in users.values())


def test_pairs_in_blocks(spark, monkeypatch):
    rnd = random.Random(3)
    n, queries = 12, [3, 6, 8]
    e = [(f"u{u}", i, rnd.randint(1, 15), h) for u in range(30) if (h := rnd.randint(1, 15)) for i in range(n) if rnd.random() < 0.5]
    want = {}
    for u, i, a, h in e:
        for v, j, b, _ in e:
            if u == v and i < j:
                for q, w in enumerate(queries):
                    if a & w and b & w:
                        c = want.setdefault((q, i, j), [0, 0, 0])
                        c[0] += (a | b) & w == w
                        c[1] += 1
                        c[2] += h & w == w
    df = spark.createDataFrame(e, "user_id string, i int, mask long, has long")
    for cells in (pairs.CELLS, 300):
        monkeypatch.setattr(pairs, "CELLS", cells)
        got = pairs.count(pairs.dealt(df, 80_000), n, queries, 1, "cover").collect()
        assert {(r["q"], r["i"], r["j"]): [r["support"], r["cover"], r["eligible_cover"]] for r in got if r["i"] >= 0} == want
        assert sum(r["cover"] for r in got if r["i"] < 0) == len(want)
        top = pairs.count(pairs.dealt(df, 80_000), n, queries, 1, "support", 4).where("i >= 0").collect()
        for q in range(3):
            best = sorted((v[0] for k, v in want.items() if k[0] == q and v[0]), reverse=True)[:4]
            assert sorted((r["support"] for r in top if r["q"] == q), reverse=True)[: len(best)] == best


def test_no_row_for_each_user_and_pair(spark):
    """Level 3 grows from the pairs that survive, so only their rows are ever written."""
    e = spark.createDataFrame([(u, p, 1, True) for u in range(40) for p in (range(3) if u < 9 else [u, u + 1])], "user_id long, place_id long, mask long, elig boolean")
    stats = lattice.MiningStats()
    found, _ = lattice.run(e.where("place_id < 3 or place_id > 8"), 4, 9, 1, stats=stats)
    assert rows(found)[-1] == ("2", 9) and stats.survivors == [3, 3, 1] and stats.rows_grown == [27, 9]


@pytest.mark.parametrize("method", ["postings", "pyramid"])
def test_strongest_sets_of_shared_spots(spark, method):
    posts, places, po, pl = shared_spots(spark, 9)
    want = brute(posts, places, ("a", "b"), 2, 25)
    top = sorted((-v[0], len(s), s) for s, v in want.items() if v[0])[:7]
    found, sigma = topk.mine(po, pl, PlaceSetQuery(("a", "b"), m=2, eps=25, k=7), method)
    assert [(r["set_key"], r["support"]) for r in found.df.collect()] == [("|".join(map(str, s)), -n) for n, _, s in top]
    assert sigma <= -top[-1][0] and found.at.shared


def test_scan_forms_no_row_for_each_candidate_and_place(spark):
    posts, places, po, pl = shared_spots(spark, 4)
    q = PlaceSetQuery(("a", "b"), m=3, eps=25, sigma=3)
    scanned, mined = (miners.mine(po, pl, q, w, filter_by="cover") for w in ("scan", "postings"))
    assert sorted(map(str, scanned.survivors.collect())) == sorted(map(str, mined.survivors.select(scanned.survivors.columns).collect()))
    assert scanned.stats.sets_counted[2] <= len(brute(posts, places, ("a", "b"), 3, 25))


def test_pattern_growth_ends_at_m(spark):
    """Users who are all at 30 places have two to the 30 frequent sets; those of up to three places are few."""
    local = spark.createDataFrame([(u, p) for u in range(5) for p in range(30 if u < 4 else 3)], "user_id long, place_id long")
    found = baselines.copresence_fpgrowth(local, 4, 3).collect()
    assert {(r["size"], r["users"]) for r in found} == {(1, 4), (1, 5), (2, 4), (2, 5), (3, 4), (3, 5)} and len(found) == 30 + 435 + 4060
    assert [r["users"] for r in found if r["set_key"] in ("0|1|2", "1|29")] == [4, 5] or [r["users"] for r in found if r["set_key"] in ("0|1|2", "1|29")] == [5, 4]


def test_witness_reads_the_events(spark, data):
    for name in ("antimonotone_witness", "places_lattice"):
        assert any(f.endswith("events.parquet") for f in queries.QUERIES[name](spark, data).inputFiles()), name


def test_streamed_evidence_keeps_no_state(spark, tmp_path):
    posts, places, po, pl = corpus_of(spark, 6)
    po.repartition(3).write.parquet(f"file://{tmp_path}/posts")
    got = streaming.evidence_table(streaming.posts_stream(spark, f"file://{tmp_path}/posts"), pl, ("a", "b"), 25, f"file://{tmp_path}/out")
    want = ev.build(po, pl, ("a", "b"), 25)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert not (tmp_path / "out/offsets/state").exists()


@pytest.mark.parametrize("filter_by", ["cover", "eligible_cover"])
def test_keyword_sets_side_by_side(spark, monkeypatch, filter_by):
    """Each keyword set alone, and all at once, by both ways to count; pairs that the whole pool rules out are gone."""
    posts, places, po, pl = shared_spots(spark, 5)
    sets = [("a", "b"), ("b", "c"), ("a", "c", "d")]
    for formed in (batch.FORMED, -1):
        monkeypatch.setattr(batch, "FORMED", formed)
        got = batch.mine(po, pl, sets, 2, 4, 25, filter_by).collect()
        for s in sets:
            want = brute(posts, places, s, 2, 25)
            n = {"cover": 1, "eligible_cover": 2}[filter_by]
            assert {r["set_key"]: (r["support"], r["cover"]) for r in got if r["kw_set"] == "|".join(s)} == {"|".join(map(str, k)): (v[0], v[1] if n == 1 else r_cover(got, s, k)) for k, v in want.items() if v[n] >= 4}
    top = batch.top_k(batch.mine(po, pl, sets, 2, 1, 25, top=5), 5).collect()
    for s in sets:
        best = sorted((-v[0], len(k), k) for k, v in brute(posts, places, s, 2, 25).items() if v[0])[:5]
        assert {r["set_key"] for r in top if r["kw_set"] == "|".join(s)} == {"|".join(map(str, k)) for _, _, k in best}


def r_cover(got, s, k):
    return next((r["cover"] for r in got if r["kw_set"] == "|".join(s) and r["set_key"] == "|".join(map(str, k))), None)


def test_posts_are_counted_at_spots(spark):
    posts, places, po, pl = shared_spots(spark, 2)
    q = PlaceSetQuery(("a", "b"), m=2, eps=25)
    counts, local = baselines.counted(po, pl, q.keywords, 25), miners.local_posts(po, pl, q)
    assert sorted(map(tuple, baselines.popularity(counts, q).collect())) == sorted(map(tuple, baselines.popularity(local, q).collect()))
    assert [tuple(r) for r in baselines.proximity_topn(counts, pl, q, 5).collect()] == [tuple(r) for r in baselines.proximity_topn(local, pl, q, 5).collect()]


def shuffles(spark):
    """Files of shuffles that the session still has."""
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return {name for i in range(files.size()) if (name := files.apply(i).getName()).startswith("shuffle_")}


def test_a_stored_table_leaves_no_shuffles(spark):
    key = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before, set_to = shuffles(spark), spark.conf.get(key)
    kept = plans.store(spark.range(10_000).selectExpr("id % 7 AS k").groupBy("k").count())
    until = time.time() + 20
    while shuffles(spark) - before and time.time() < until:
        time.sleep(0.2)
    assert not shuffles(spark) - before
    assert sorted(r["count"] for r in kept.collect()) == [1428] * 3 + [1429] * 4
    assert spark.conf.get(key) == set_to


def test_levels_keep_no_shuffle_of_their_sets(spark):
    posts, places, po, pl = shared_spots(spark, 9)
    found = miners.mine(po, pl, PlaceSetQuery(("a", "b"), m=3, eps=25, sigma=1), method="postings")
    assert len(found.stats.sets_counted) == 3
    assert "ExistingRDD" not in plans.explained(found.spots.where("size = 3"))
    want = brute(posts, places, ("a", "b"), 3, 25)
    assert rows(found.df) == sorted(("|".join(map(str, s)), v[0]) for s, v in want.items() if v[0] >= 1)


def test_evidence_user_by_user(spark, monkeypatch):
    """The same rows as by the distance join, without a shuffle of the pairs; a user's rows are in one task, after each other."""
    posts, places, po, pl = shared_spots(spark, 3)
    pl = pl.unionByName(spark.createDataFrame([(30, -4, 7), (30, 90, 90), (None, 1, 1)], pl.schema))
    po = po.unionByName(spark.createDataFrame([(1, None, 5, ["b"]), (2, -30, 9999, ["a"]), (None, 1, 1, ["a"])], "user_id long, gx long, gy long, kws array<string>"), allowMissingColumns=True)
    has = {}
    for r in po.where("user_id is not null").collect():
        has.setdefault(r["user_id"], set()).update({"a": 1, "b": 2}.get(k, 0) for k in r["kws"] or [])
    monkeypatch.setattr(ev, "AT_ONCE", 3)
    monkeypatch.setattr(ev, "POSTS", 200)
    for eps in (0, 25):
        made = ev.by_user(po, pl, ("a", "b"), eps)
        assert plans.nodes(made).count("Exchange") == 1
        got = [tuple(r) for r in made.collect()]
        assert sorted(r[:3] for r in got) == sorted(map(tuple, ev.build(po, pl, ("a", "b"), eps).collect()))
        assert all(r[3] == sum(has[r[0]]) for r in got)
        users = [r[0] for r in got]
        assert sum(a != b for a, b in zip(users, users[1:], strict=False)) == max(len(set(users)) - 1, 0)


@pytest.mark.parametrize(("tiles", "by_user"), [(4, True), (8_000, False)])
def test_pairs_with_support_alone(spark, monkeypatch, tiles, by_user):
    """Only pairs that hold all keywords are formed, and only in pairs of tiles that reach sigma; the rows are those of the full count."""
    monkeypatch.setattr(lattice, "TILES", tiles)
    monkeypatch.setattr(pairs, "CHUNK", 50)
    if not by_user:
        monkeypatch.setattr(ev, "by_user", lambda *_, **__: None)
    posts, places, po, pl = shared_spots(spark, 12)
    for words, sigma, method in ((("a", "b"), 3, "postings"), (("a", "b", "c"), 2, "probe")):
        want = brute(posts, places, words, 2, 25)
        found = miners.mine(po, pl, PlaceSetQuery(words, m=2, eps=25, sigma=sigma), method, supported=True)
        assert sorted((r["set_key"], r["support"], r["eligible_cover"]) for r in found.df.collect()) == sorted(("|".join(map(str, s)), v[0], v[2]) for s, v in want.items() if v[0] >= sigma)
    most = {n: max(v[0] for s, v in want.items() if len(s) == n) for n in (1, 2)}
    assert dict(map(tuple, miners.by_size(miners.mine(po, pl, PlaceSetQuery(words, m=2, eps=25, sigma=1), supported=True, top=1), 2).collect())) == most


def test_pairs_without_support_are_still_told(spark):
    """At a sigma of one, pairs that are covered but hold not all keywords count with a support of zero."""
    po = spark.createDataFrame([(1, x, 0, ["a"]) for x in (0, 500)] + [(1, 900, 900, ["b"])], "user_id long, gx long, gy long, kws array<string>")
    pl = spark.createDataFrame([(1, 0, 0), (2, 500, 0)], "place_id long, x long, y long")
    q = PlaceSetQuery(("a", "b"), m=2, eps=10, sigma=1)
    assert sorted(map(tuple, miners.by_size(miners.mine(po, pl, q, supported=True, top=1), 2).collect())) == [(1, 0), (2, 0)]
