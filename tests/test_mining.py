"""Worked examples, and every miner against brute force."""

import random
from itertools import combinations

import pytest

from trailmine.operators import evidence as ev
from trailmine.operators import lattice, locality, miners, postings, pyramid, supports, topk
from trailmine.schema import POSTS, MiningStats, PlaceSetQuery
from trailmine.sources import corpus, fixtures

AB = ("a", "b")
WAYS = [dict(method="scan"), dict(method="postings"), dict(method="postings", counting="vertical"), dict(method="postings", refine="end"), dict(method="postings", filter_by="cover"), dict(method="probe"), dict(method="pyramid"), dict(method="pyramid", traversal="level")]


def rows(df):
    return sorted((r["set_key"], r["support"]) for r in df.collect())


def brute(posts, places, words, m, eps):
    """set -> (support, cover, eligible cover) of plain tuples, by the definitions."""
    seen, all_words = {}, {}
    for u, x, y, kws in posts:
        own = set(kws) & set(words)
        all_words.setdefault(u, set()).update(own)
        for p, px, py in places:
            if own and (x - px) ** 2 + (y - py) ** 2 <= eps * eps:
                seen.setdefault(u, {}).setdefault(p, set()).update(own)
    out = {}
    for i in range(1, m + 1):
        for s in combinations(sorted(p for p, _, _ in places), i):
            cover = [u for u, e in seen.items() if all(p in e for p in s)]
            good = [u for u in cover if set().union(*(seen[u][p] for p in s)) == set(words)]
            out[s] = (len(good), len(cover), sum(all_words[u] == set(words) for u in cover))
    return out


def corpus_of(spark, seed):
    rnd = random.Random(seed)
    places = [(i, rnd.randint(-60, 60), rnd.randint(-60, 60)) for i in range(8)]
    posts = [(rnd.randint(1, 9), rnd.randint(-70, 70), rnd.randint(-70, 70), [w for w in "abcd" if rnd.random() < 0.4]) for _ in range(120)]
    df = spark.createDataFrame([(None, u, x, y, None, k) for u, x, y, k in posts] + [(None, None, 0, 0, None, ["a"]), (None, 1, None, 0, None, ["b"]), (None, 2, 0, 0, None, None)], POSTS)
    return posts, places, df, spark.createDataFrame(places, "place_id long, x long, y long")


def test_running_example_measures(spark):
    po, pl = fixtures.running_example(spark)
    e, g = ev.build(po, pl, AB, 10), ev.eligible_users(po, AB)
    assert {r["user_id"] for r in g.collect()} == {1, 3, 4, 5}
    sets = spark.createDataFrame([([1],), ([2],), ([3],), ([1, 2],), ([1, 3],), ([2, 3],), ([1, 2, 3],)], "place_set array<long>")
    got = {r["set_key"]: (r["eligible_cover"], r["support"]) for r in supports.measure_sets(e, g, sets, 3).collect()}
    # The last row is 2 / 2 by the definitions: users 1 and 3 both back all three places.
    assert got == {"1": (3, 1), "2": (3, 1), "3": (3, 0), "1|2": (2, 2), "1|3": (2, 1), "2|3": (3, 2), "1|2|3": (2, 2)}
    users = lambda df: {r["user_id"] for r in df.collect()}
    assert users(supports.cover_users(e, (1, 2))) == {1, 2, 3}
    assert users(supports.theme_cover_users(e, (1, 2), 3)) == {1, 3, 5}
    assert users(supports.supporting_users(e, (1, 2), 3)) == users(supports.check_identity(e, (1, 2), 3)) == {1, 3}
    lists = postings.build(po, pl, 10).lists.collect()
    assert {(r["place_id"], r["kw"], r["user_id"]) for r in lists} == {(1, "a", 1), (1, "a", 2), (1, "a", 5), (1, "b", 3), (1, "b", 5), (2, "a", 1), (2, "a", 2), (2, "a", 3), (2, "b", 1), (2, "b", 4), (3, "a", 1), (3, "a", 3), (3, "a", 4)}


@pytest.mark.parametrize("way", WAYS, ids=lambda w: "-".join(map(str, w.values())))
def test_running_example_frequent(spark, way):
    po, pl = fixtures.running_example(spark)
    assert rows(miners.mine(po, pl, PlaceSetQuery(AB, m=3, eps=10, sigma=2), **way).df) == [("1|2", 2), ("1|2|3", 2), ("2|3", 2)]


def test_only_the_second_user(spark):
    po, pl = fixtures.running_example(spark)
    e = ev.build(po.where("user_id = 2"), pl, AB, 10)
    assert supports.cover_support(e, (1, 2)) == 1 and supports.support(e, (1, 2), 3) == 0


def test_support_grows_with_a_place(spark):
    po, pl = fixtures.growth_witness(spark)
    found = rows(miners.mine(po, pl, PlaceSetQuery(("a", "b", "c"), m=4, eps=10, sigma=2)).df)
    assert found == [("1|2|3|4", 2)]


@pytest.mark.parametrize("seed", [1, 2])
def test_all_miners_agree_with_brute_force(spark, seed):
    posts, places, po, pl = corpus_of(spark, seed)
    po, pl = po.cache(), pl.cache()
    words, eps = ("a", "b"), 25
    want = brute(posts, places, words, 3, eps)
    for sigma in (2, 4):
        expect = sorted(("|".join(map(str, s)), v[0]) for s, v in want.items() if v[0] >= sigma)
        for way in WAYS:
            assert rows(miners.mine(po, pl, PlaceSetQuery(words, m=3, eps=eps, sigma=sigma), **way).df) == expect, (way, sigma)
    top = sorted((-v[0], len(s), s) for s, v in want.items() if v[0])[:5]
    for method in miners.METHODS:
        found, sigma = topk.mine(po, pl, PlaceSetQuery(words, m=3, eps=eps, k=5), method)
        assert [(r["set_key"], r["support"]) for r in found.df.collect()] == [("|".join(map(str, s)), -n) for n, _, s in top], method
        assert sigma <= -top[-1][0]


def test_invariants_on_random_corpora(spark):
    posts, places, _, _ = corpus_of(spark, 3)
    want = brute(posts, places, ("a", "b", "c"), 3, 30)
    for s, (sup, cover, eligible) in want.items():
        assert sup <= eligible <= cover
        for p in s:
            rest = tuple(x for x in s if x != p)
            if rest:
                assert cover <= want[rest][1] and eligible <= want[rest][2]


@pytest.mark.parametrize("levels", [2, 4])
def test_pruning_keeps_every_place_with_cover(spark, levels):
    posts, places, po, pl = corpus_of(spark, 5)
    tree = pyramid.build(po, pl, levels)
    words, eps = ("a", "b"), 15
    want = brute(posts, places, words, 1, eps)
    for sigma in (3, 6, 9):
        must = {s[0] for s, v in want.items() if v[1] >= sigma}
        for traversal in ("level", "best_first"):
            stats = MiningStats()
            kept = {r["place_id"] for r in pyramid.candidate_places(tree, words, eps, sigma, stats, traversal).collect()}
            assert must <= kept, (sigma, traversal)
    assert stats.nodes_opened
    tight = {r["place_id"] for r in pyramid.candidate_places(tree, words, eps, 6, posts=po, score="distinct").collect()}
    assert {s[0] for s, v in want.items() if v[1] >= 6} <= tight


def test_locality_at_the_border(spark):
    places = spark.createDataFrame([(0, 0, 0)], "place_id long, x long, y long")
    at = [(100, 0), (101, 0), (60, 80), (71, 71), (-100, 0)]
    po = spark.createDataFrame([(i, 1, x, y, None, ["a"]) for i, (x, y) in enumerate(at)], POSTS)
    for strategy in ("grid", "broadcast", "nested"):
        assert {r["post_id"] for r in locality.local_pairs(po, places, 100, strategy=strategy).collect()} == {0, 2, 4}
    assert locality.local_pairs(po, places, 0).count() == 0
    turn = spark.createDataFrame([(1, 179.9999, 10.0), (2, 20.0, 60.0)], "place_id long, x double, y double")
    near = spark.createDataFrame([(1, 1, -179.9999, 10.0, None, ["a"]), (2, 1, 20.01, 60.0, None, ["a"]), (3, 1, 20.1, 60.0, None, ["a"])], "post_id long, user_id long, gx double, gy double, ts timestamp, kws array<string>")
    got = {(r["post_id"], r["place_id"]) for r in locality.local_pairs(near, turn, 1000, "haversine").collect()}
    assert got == {(r["post_id"], r["place_id"]) for r in locality.local_pairs(near, turn, 1000, "haversine", "nested").collect()} == {(1, 1), (2, 2)}


def test_edges_of_queries(spark):
    po, pl = fixtures.running_example(spark)
    assert miners.mine(po, pl, PlaceSetQuery(("nothing",), sigma=1, eps=10)).df.count() == 0
    assert miners.mine(po, pl, PlaceSetQuery(AB, sigma=99, eps=10)).df.count() == 0
    assert rows(miners.mine(po, pl, PlaceSetQuery(AB, m=1, sigma=1, eps=10)).df) == [("1", 1), ("2", 1)]
    assert rows(miners.mine(po, pl, PlaceSetQuery(AB, m=9, sigma=2, eps=10)).df) == [("1|2", 2), ("1|2|3", 2), ("2|3", 2)]
    assert PlaceSetQuery(("a", "b", "a")).keywords == AB
    assert PlaceSetQuery(AB, sigma_bp=15).threshold(1000) == 2
    for bad in (dict(sigma=0), dict(m=0), dict(eps=-1), dict(k=0), dict(eligibility="x")):
        with pytest.raises(ValueError):
            PlaceSetQuery(AB, **bad)
    with pytest.raises(ValueError):
        PlaceSetQuery(())
    with pytest.raises(ValueError):
        miners.mine(po, pl, PlaceSetQuery(AB, sigma=1), "other")
    found, sigma = topk.mine(po, pl, PlaceSetQuery(AB, eps=10, k=50))
    assert sigma == 1 and found.df.count() == 6


def test_eligibility_modes(spark):
    po, pl = fixtures.build(spark, {1: [(1, ("a",))], 2: [(1, ("a", "b"))]})
    far = spark.createDataFrame([(None, 1, 5, 999_999, None, ["b"])], POSTS)
    both = po.unionByName(far)
    q = lambda mode: PlaceSetQuery(AB, m=1, eps=10, sigma=1, eligibility=mode)
    wide, near = (miners.mine(both, pl, q(m)).df.first() for m in ("anywhere", "near_place"))
    assert (wide["support"], wide["eligible_cover"]) == (1, 2) and (near["support"], near["eligible_cover"]) == (1, 1)


def test_stored_index_refuses_another_radius(spark, tmp_path):
    po, pl = fixtures.running_example(spark)
    path = f"file://{tmp_path}/index"
    index = postings.build(po, pl, 10, path=path)
    assert index.users == 5
    assert rows(miners.mine(po, pl, PlaceSetQuery(AB, eps=10, sigma=2), index=postings.load(spark, path)).df) == [("1|2", 2), ("1|2|3", 2), ("2|3", 2)]
    with pytest.raises(ValueError, match="10.*20"):
        miners.mine(po, pl, PlaceSetQuery(AB, eps=20, sigma=2), index=index)


def test_level_guard_stops_and_does_not_cut(spark, data):
    po, pl = corpus.event_trails(spark, data), corpus.lattice_places(spark)
    with pytest.raises(RuntimeError, match="level 2"):
        miners.mine(po, pl, PlaceSetQuery(("click", "purchase"), sigma=3), max_rows_per_level=10)


def test_extend_needs_all_subsets(spark):
    two = spark.createDataFrame([(1, 2), (1, 3), (2, 3), (2, 4)], "p1 long, p2 long")
    assert [tuple(r) for r in lattice.extend(two, 2).collect()] == [(1, 2, 3)]


def test_events_counts(spark, data):
    po, pl = corpus.event_trails(spark, data), corpus.lattice_places(spark)
    found = miners.mine(po, pl, PlaceSetQuery(("click", "purchase"), m=3, sigma_bp=1500))
    assert {r["size"]: r["count"] for r in found.df.groupBy("size").count().collect()} == {1: 10, 2: 1287, 3: 11606}
    assert found.stats.survivors == [97, 2808, 17826]
