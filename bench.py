"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import re
import time

from trailmine.operators import workloads
from trailmine.queries import O2, O3, O4, Q2, QUERIES
from trailmine.schema import PlaceSetQuery
from trailmine.session import get_spark
from trailmine.sources import corpus

HEADLINE = (
    "corpus_orders", "local_pairs_grid", "edge_strength", "measure_sets", "frequent_postings", "frequent_probe", "frequent_pyramid", "frequent_orders_2kw", "frequent_orders_3kw", "frequent_orders_4kw",
    "frequent_orders_pyramid", "frequent_near_place", "topk_postings", "topk_orders_3kw", "popularity_topn", "proximity_diameter", "copresence_sets", "keyword_sets_top20_3", "survivor_ratio",
    "users_rollup", "trail_within_hour",
)


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = get_spark(f"local[{cpus}]", partitions=int(cpus) * 2)
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    for name in HEADLINE:
        start = time.time()
        QUERIES[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - start, 3)
    posts, places = corpus.order_trails(spark, sf_dir), corpus.order_places(spark, sf_dir)
    # Thresholds that sets reach, for two and four keywords; the slow reference once, on the small corpus.
    methods = [r for words, sigmas in ((O2.keywords, (20, 28)), (O4.keywords, (2, 3))) for r in workloads.timed(posts, places, PlaceSetQuery(words, m=2), sigmas)]
    small = corpus.event_trails(spark, sf_dir), corpus.lattice_places(spark)
    methods += workloads.timed(*small, PlaceSetQuery(Q2.keywords, m=2), [180], ("scan", "postings", "probe", "pyramid"))
    ranked = workloads.timed_topk(posts, places, PlaceSetQuery(O3.keywords, m=2), ks=(5, 10, 20, 50))
    sf = re.search(r"sf([0-9.]+)", sf_dir)
    print(json.dumps({"metric": "place-set mining, headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": float(sf[1]) if sf else sf_dir, "methods": methods, "topk": ranked}))


if __name__ == "__main__":
    main()
