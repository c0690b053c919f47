"""Runs the headline queries and prints one JSON line with their seconds.

BENCH_SF_DIR (default /root/testdata/sf0.1) names the tables, BENCH_CPUS the cores.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from graphchunk.operators import labelprop, partition, programs, quality, stats, sweeps
from graphchunk.operators.labelprop import Config
from graphchunk.plans import memory
from graphchunk.sources import graphs

HEADLINE = ("graph_build", "profile", "edge_block", "lp_concurrent", "lp_baseline", "modularity", "pagerank", "lp_resident", "lp_overlap", "kcore_grid", "grid")


def main() -> None:
    cpus = int(os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4)))
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("graphchunk-bench").config("spark.sql.shuffle.partitions", str(2 * cpus)).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    facts: dict[str, object] = {}

    def timed(name: str, f):
        began = time.time()
        out = f()
        seconds[name] = round(time.time() - began, 3)
        return out

    graphs.order_parts(spark, sf_dir).count()  # starts the session's code paths
    edges = graphs.order_parts(spark, sf_dir).persist()
    timed("graph_build", edges.count)
    facts |= timed("profile", lambda: stats.profile(edges).first().asDict())
    v = graphs.vertices(edges).persist()
    placed = partition.edge_block(v, 2 * cpus).persist()
    timed("edge_block", placed.count)
    # both runs go on until nothing changes, so that quality and time to solution can be compared
    chunked = timed("lp_concurrent", lambda: labelprop.run(edges, Config(chunks=2 * cpus, local_cap=3, schedule="concurrent", batches=2, max_iter=40), placed=placed))
    base = timed("lp_baseline", lambda: labelprop.baseline(edges, 40, batches=2))
    facts["q_chunked"] = timed("modularity", lambda: quality.modularity(edges, chunked.labels).first()["q"])
    facts["q_baseline"] = quality.modularity(edges, base.labels).first()["q"]
    facts["q_ratio"] = facts["q_chunked"] / facts["q_baseline"]
    facts |= {"sweeps_chunked": len(chunked.ledger), "sweeps_baseline": len(base.ledger), "status": f"{chunked.status}, {base.status}"}
    facts["lp_speedup"] = round(seconds["lp_baseline"] / max(1e-9, seconds["lp_concurrent"]), 2)
    facts["lp_speedup_per_sweep"] = round(seconds["lp_baseline"] / len(base.ledger) / max(1e-9, seconds["lp_concurrent"] / len(chunked.ledger)), 2)
    timed("pagerank", lambda: programs.run(programs.PageRank(), edges, v, max_iter=3).values.agg(F.sum("value")).first())
    links = graphs.page_links(spark, sf_dir).persist()
    for name, placement in (("lp_resident", memory.Placement.resident_labels()), ("lp_overlap", memory.Placement.resident_labels(overlap=True))):
        timed(name, lambda placement=placement: labelprop.run(links, Config(chunks=3, local_cap=2, batches=2, max_iter=2, placement=placement)))
    facts["kcore_sweeps"] = timed("kcore_grid", lambda: [r["sweeps"] for r in sweeps.programs_grid(edges, "orderpart", "kcore", max_iter=10_000).orderBy("chunks", "local_cap").collect()])
    table = timed("grid", lambda: sweeps.summary(sweeps.grid(graphs.page_links(spark, sf_dir), "links", sweeps.cells((2, 5, 10), (1, 5), ("vertex_block", "edge_block", "random")))).collect())
    facts["grid_cells"] = len(table)
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf_dir.rsplit("sf", 1)[-1], "facts": {k: (round(x, 6) if isinstance(x, float) else x) for k, x in facts.items()}}))


if __name__ == "__main__":
    main()
