"""Headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))


def main() -> None:
    from chainrelay.baselines import hub, search
    from chainrelay.chains.build import chains_greedy
    from chainrelay.index import store
    from chainrelay.metrics import size
    from chainrelay.query import answer
    from chainrelay.registry import QUERIES, Setting
    from chainrelay.session import cut
    from chainrelay.sources import edges as sources
    from chainrelay.sources import queries as batches

    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    found: dict[str, float] = {}

    def timed(name, run):
        began = time.time()
        out = run()
        found[name] = round(time.time() - began, 3)
        return out

    done = lambda df: df.write.format("noop").mode("overwrite").save()
    sizes: dict[str, float] = {}
    # 100,000 pairs on the lattice of all parts, as many as the published batches
    f = sources.part_lattice()
    x = Setting(spark, sf_dir, f, "bench")
    edges, vertices = x.edges, x.vertices
    chain = timed("chains_greedy", lambda: cut(chains_greedy(vertices, edges)))
    pairs = cut(batches.query_batch(vertices, 100_000))
    index = timed("build_relay_index", lambda: store.build(edges, chain))
    for name, run in {"reach_scan_100k": answer.reach_scan, "reach_segment_100k": answer.reach_segment}.items():
        timed(name, lambda run=run: done(run(pairs, index)))
    timed("reach_contour_100k", lambda: done(answer.reach_by_contour(pairs, index.contour, index.chain)))
    timed("reach_bfs_100k", lambda: done(search.reach_bfs(pairs, edges)))
    hubs = timed("build_hub", lambda: tuple(map(cut, hub.hub_pruned(edges, vertices))))
    timed("reach_hub_100k", lambda: done(hub.reach_hub(pairs, hubs)))
    for frame in (size.size_scan(index), size.size_segment(index)):
        row = frame.first()
        sizes[row["metric"]] = row["value"]
    for name in ("agg_pricing_summary", "win_rank_orders", "agg_rollup_geo", "join_orders_customer", "asof_events_prev_purchase", "range_join_segments"):
        timed(name, lambda name=name: done(QUERIES[name](spark, sf_dir)))
    try:
        from chainrelay.llm.queries import queries as more
    except ImportError:
        more = dict
    for name, run in more().items():
        if name.startswith("op"):
            timed(name, lambda run=run: done(run(spark, sf_dir)))
    print(json.dumps({"metric": "total_seconds", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sizes": sizes, "sf": sf_dir.rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
