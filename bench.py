"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    conf = {"spark.sql.shuffle.partitions": str(2 * int(cpus)), "spark.driver.memory": "5g", "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.ui.showConsoleProgress": "false"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    from pathreach.components import staged
    from pathreach.operators import frontier, index, sequential, update
    from pathreach.plans import workloads
    from pathreach.sources.tables import collection

    times: dict[str, float] = {}

    def timed(name: str, run) -> object:
        start = time.perf_counter()
        out = run()
        times[name] = round(time.perf_counter() - start, 3)
        return out

    dense = timed("collection_order_part", lambda: staged(collection(spark, sf_dir, "order_part"), "bench"))
    timed("build_adjacency", lambda: index.adjacency(index.transition_edges(dense)).write.format("noop").mode("overwrite").save())
    timed("build_postings", lambda: index.pack_postings(index.build_postings(dense)).write.format("noop").mode("overwrite").save())
    timed("build_links", lambda: index.build_links(index.build_postings(dense)).write.format("noop").mode("overwrite").save())
    pairs = staged(workloads.query_pairs(dense, 5000), "bench")
    timed("frontier_posting_5000", lambda: frontier.reach(pairs, dense, "posting").count())
    timed("frontier_link_virtual_5000", lambda: frontier.reach(pairs, dense, "link").count())
    # one snapshot, timed apart, serves all methods; edge_dfs is the baseline
    held = timed("sequential_snapshot", lambda: sequential.publish(dense))
    for method, n in (("edge_dfs", 1000), ("posting", 1000), ("link", 1000), ("suffix", 200)):
        few = staged(pairs.filter(f"qid < {n}"), "bench")
        timed(f"sequential_{method}_{n}", lambda m=method, q=few: sequential.search(q, dense, m, held=held).agg({"nodes_visited": "avg"}).collect())
    for percent in workloads.UPDATE_PERCENT:
        base, new = (staged(x, "bench") for x in workloads.update_split(dense, percent))
        store = update.IndexStore(spark)
        store.build(index.build_postings(base))
        timed(f"update_postings_{percent}", lambda u=new, t=store: t.add(update.delta_postings(u)))
        timed(f"merge_postings_{percent}", store.merge)
        timed(f"update_links_{percent}", lambda u=new, o=base: update.delta_links(u, o).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf_dir.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
