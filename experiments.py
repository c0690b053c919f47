"""Runs the experiments and prints their tables as Markdown: python experiments.py [folder of tables] [names...].

"""

from __future__ import annotations

import os
import sys
import time

from pyspark.sql import SparkSession

from graphchunk.operators import sweeps

SMALL = {"chunks": (2, 5, 10, 50), "local_cap": (1, 5, 20)}


def shares(spark, sf_dir):
    """Best speedup per sweep over the partitioners' and the placements' tables."""
    return sweeps.best(sweeps.partition_speed(spark, sf_dir, chunks=(2, 5)).where("variant <> 'baseline'"), sweeps.hybrid(spark, sf_dir, ("planted",), sweeps=2).where("variant <> 'baseline_cache'"))


def tiers(spark, sf_dir):
    """Modularity of runs whose vertices of highest degree vote in every visit."""
    rows = [(top, len(x := sweeps.hubs(spark, sf_dir, "links", top)), x[-1]["q"], x[-1]["labels"]) for top in (0.001, 0.01)]
    return spark.createDataFrame(rows, "top double, sweeps int, q double, labels long")


EXPERIMENTS = {
    "W1 profile": lambda s, d: sweeps.profile_all(s, d),
    "W2-W4 sweeps, modularity and Rand index over chunks and local passes": lambda s, d: sweeps.iter_heatmap(s, d, ("planted", "links"), (0, 1, 2), SMALL),
    "W5 partitioners, sweeps": lambda s, d: sweeps.partition_iters(s, d, ("planted", "links"), (0, 1, 2)),
    "W6 mixing": lambda s, d: sweeps.lfr(s, (0.05, 0.2, 0.4, 0.6), 4000),
    "W7 collapse": lambda s, d: sweeps.collapse(s, (0.7, 0.8), 4000),
    "W8 hybrid placements": lambda s, d: sweeps.hybrid(s, d, ("planted",), sweeps=3),
    "W9 least chunks": lambda s, d: sweeps.min_chunks(s, d, "links"),
    "W10 partitioners, speed": lambda s, d: sweeps.partition_speed(s, d),
    "W11 overlap": lambda s, d: sweeps.overlap(s, d, ("planted",), 3, 5, 2),
    "W12 best speedup": shares,
    "W13 curves": lambda s, d: sweeps.convergence_curves(s, d, ("planted",)).where("sweep in (0, 1, 2, 4, 9)").select("variant", "chunks", "local_cap", "sweep", "q", "seconds"),
    "W14 early gain": lambda s, d: sweeps.tail(s, d, ("planted", "links")),
    "W15 coreness": lambda s, d: sweeps.kcore(s, d),
    "W16 PageRank": lambda s, d: sweeps.pagerank(s, d, ("links", "custsupp")),
    "W17 ordering": lambda s, d: sweeps.ordering(s, d),
    "W18 loose convergence": lambda s, d: sweeps.loose(s, d, ("planted", "links")),
    "W19 worker split": lambda s, d: sweeps.split_trace(s, d, "links", 3, 2),
    "W20 messages": lambda s, d: sweeps.comm(s, d),
    "W21 hubs": tiers,
}


def markdown(df) -> str:
    rows = [[("" if x is None else f"{x:.4g}" if isinstance(x, float) else str(x)) for x in r] for r in df.collect()]
    rows.sort()
    return "\n".join("| " + " | ".join(r) + " |" for r in [df.columns, ["---"] * len(df.columns), *rows])


def main() -> None:
    sf_dir = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01"
    wanted = sys.argv[2:]
    cpus = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("graphchunk-experiments").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    for name, f in EXPERIMENTS.items():
        if wanted and name.split(" ")[0] not in wanted:
            continue
        began = time.time()
        try:
            table = markdown(f(spark, sf_dir))
        except Exception as e:  # a failed experiment is reported, the others go on
            table = f"failed: {type(e).__name__}: {str(e).splitlines()[0]}"
        print(f"\n## {name}\n\n{time.time() - began:.0f} s\n\n{table}", flush=True)


if __name__ == "__main__":
    main()
