"""Experiments: parameter grids over small graphs, one complete run per task.

A grid cell is a run of the numpy engine on the whole graph, so cells are independent rows of a DataFrame and Spark spreads them over
the cluster.  The graph is sent to the workers once; its size is checked against ``most_edges`` first, and larger graphs go
through :mod:`graphchunk.operators.labelprop` run by run.
"""

from __future__ import annotations

import itertools
import time
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.mix import mix_np
from ..plans import memory
from ..plans.storage import materialise
from ..sources import graphs, synth
from . import cost, kernels, labelprop, partition, quality, stats

STRATEGIES = ("vertex_block", "edge_block", "random", "explicit")
GRID = {"chunks": (2, 5, 10, 20, 50), "local_cap": (1, 2, 5, 10, 20, 50)}
RUNS = "graph string, variant string, partition string, chunks int, local_cap int, ordering string, seed long, sweep int, updates long, local_iters int, edges long, ghosts long, q double, labels long, work_s double, status string, rand double, nmi double"


def local_chunks(g: kernels.Csr, chunks: int, strategy: str, seed: int) -> np.ndarray:
    """Chunk of every vertex, as the DataFrame partitioners assign it."""
    n, deg = len(g.ids), g.degree()
    if strategy == "vertex_block":
        return np.arange(n) * chunks // max(1, n)
    if strategy == "edge_block":
        before = np.cumsum(deg) - deg
        return np.minimum(before * chunks // max(1, int(deg.sum())), chunks - 1)
    if strategy == "random":
        return mix_np(g.ids, seed) % chunks
    if strategy == "explicit":
        return kernels.explicit_chunks(g, chunks, seed=seed)
    raise ValueError(strategy)


def _agreement(a: np.ndarray, b: np.ndarray) -> tuple[float, float]:
    """(Rand index, NMI) of two labellings."""
    _, x = np.unique(a, return_inverse=True)
    _, y = np.unique(b, return_inverse=True)
    n = len(x)
    cell = np.unique(x.astype(np.int64) * (y.max() + 1 if n else 1) + y, return_counts=True)[1].astype(float)
    cx, cy = np.bincount(x).astype(float), np.bincount(y).astype(float)
    pairs = lambda c: (c * (c - 1)).sum() / 2
    total = n * (n - 1) / 2
    rand = (total + 2 * pairs(cell) - pairs(cx) - pairs(cy)) / total if total else 1.0
    h = lambda c: -(c / n * np.log(c / n)).sum()
    top, mean = h(cx) + h(cy) - h(cell), (h(cx) + h(cy)) / 2
    return float(rand), float(top / mean) if mean > 1e-12 else 1.0


def grid(
    edges: DataFrame, name: str, cells: list[dict], truth: DataFrame | None = None, max_iter: int = 100, most_edges: int = 20_000_000,
) -> DataFrame:
    """Ledger of all cells (chunks, local_cap, partition, ordering, schedule, seed) and of a baseline per seed.

    rand is the Rand index against the baseline with the same seed, nmi the agreement with ``truth``; both of the final labels.
    """
    spark = edges.sparkSession
    n = edges.count()
    if n > most_edges:
        raise ValueError(f"{n} edges are too many to send to every task; run the cells with labelprop.run")
    table = edges.toPandas()
    known = truth.toPandas().set_index("v")["label"] if truth is not None else None
    shared = spark.sparkContext.broadcast((table["src"].to_numpy(), table["dst"].to_numpy(), table["w"].to_numpy(), known))
    rows = [(i, c.get("variant", "chunked"), c.get("partition", "vertex_block"), int(c.get("chunks", 1)), int(c.get("local_cap", 1)), c.get("ordering", "batches"), c.get("schedule", "sequential"), int(c.get("seed", 0))) for i, c in enumerate(cells)]
    todo = spark.createDataFrame(rows, "i int, variant string, partition string, chunks int, local_cap int, ordering string, schedule string, seed long").repartition(len(rows), "i")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        src, dst, w, labels = shared.value
        g = kernels.Csr.of(src, dst, w)
        known_y = labels.reindex(g.ids).to_numpy() if labels is not None else None
        for f in frames:
            for c in f.itertuples():
                began = time.thread_time()  # of this task alone, whatever else the machine does
                r = base = kernels.propagate(g, np.zeros(len(g.ids), int), 1, max_iter, order=c.ordering, seed=c.seed)
                if c.variant != "baseline":
                    chunk, began = local_chunks(g, c.chunks, c.partition, c.seed), time.thread_time()
                    r = kernels.propagate(g, chunk, c.local_cap, max_iter, c.schedule, c.ordering, seed=c.seed)
                spent = (time.thread_time() - began) / max(1, len(r.ledger))
                rand = _agreement(r.labels, base.labels)[0]
                agree = None
                if known_y is not None:
                    ok = ~pd.isna(known_y)
                    agree = _agreement(r.labels[ok], pd.factorize(known_y[ok])[0])[1]
                out = pd.DataFrame(r.ledger)
                yield out.assign(graph=name, variant=c.variant, partition=c.partition, chunks=c.chunks, local_cap=c.local_cap, ordering=c.ordering, seed=c.seed, work_s=spent, status=r.status, rand=rand, nmi=agree)[[x.split(" ")[0] for x in RUNS.split(", ")]]

    return todo.mapInPandas(run, RUNS)


def summary(runs: DataFrame) -> DataFrame:
    """One row per cell: sweeps (geometric mean over seeds), percent more than the baseline, final q, percent change, Rand index, NMI, seconds per sweep, baseline's over them."""
    cell = ["graph", "variant", "partition", "chunks", "local_cap", "ordering"]
    one = runs.groupBy(*cell, "seed").agg(F.count(F.lit(1)).alias("n"), F.max_by("q", "sweep").alias("q"), F.first("rand").alias("rand"), F.first("nmi").alias("nmi"), F.first("work_s").alias("s"), F.sum("ghosts").alias("ghosts"), F.sum("edges").alias("edges"), F.sum("local_iters").alias("passes"))
    base = one.where("variant = 'baseline'").groupBy("graph", "seed").agg(F.first("n").alias("n0"), F.first("q").alias("q0"), F.first("s").alias("s0"))
    j = one.join(base, ["graph", "seed"]).withColumn("speedup", F.col("s0") / F.col("s"))
    return j.groupBy(*cell).agg(
        cost.geomean("n").alias("sweeps"), (100 * (F.avg(F.col("n") / F.col("n0")) - 1)).alias("more_sweeps"), F.avg("q").alias("q"), F.avg(F.try_divide(100 * (F.col("q") - F.col("q0")), F.col("q0"))).alias("q_change"),
        F.avg("rand").alias("rand"), F.avg("nmi").alias("nmi"), cost.geomean("s").alias("s_per_sweep"), F.avg("ghosts").alias("ghosts"), F.avg("edges").alias("edges_read"), F.avg("passes").alias("passes"),
        cost.geomean("speedup").alias("speedup"),
    )


def cells(chunks=(5,), local_cap=(5,), strategies=("vertex_block",), orderings=("batches",), schedules=("sequential",), seeds=(0,)) -> list[dict]:
    out = [{"variant": "baseline", "ordering": o, "seed": s} for o in orderings for s in seeds]
    for c, k, p, o, sch, s in itertools.product(chunks, local_cap, strategies, orderings, schedules, seeds):
        out.append({"variant": "chunked" if sch == "sequential" else "concurrent", "chunks": c, "local_cap": k, "partition": p, "ordering": o, "schedule": sch, "seed": s})
    return out


def _truth(spark: SparkSession, sf_dir: str, name: str) -> DataFrame | None:
    if name == "planted":
        return spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("v"), F.col("c_nationkey").cast("long").alias("label"))
    if name.startswith("docword"):
        return spark.read.parquet(f"{sf_dir}/documents.parquet").select((2 * F.col("doc_id")).alias("v"), F.xxhash64("lang").alias("label"))
    if name == "knn":
        return spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").alias("v"), F.col("label").cast("long").alias("label"))
    return None


def _on(spark, sf_dir, names, todo, **options) -> DataFrame:
    out = None
    for name in names:
        part = grid(graphs.build(spark, sf_dir, name), name, todo, _truth(spark, sf_dir, name), **options)
        out = part if out is None else out.unionByName(part)
    return out


QUALITY_GRAPHS = ("planted", "sharedline", "links")


def profile_all(spark, sf_dir, names=tuple(graphs.GRAPHS)) -> DataFrame:
    """Sizes and degrees of every graph."""
    out = None
    for name in names:
        part = stats.profile(graphs.build(spark, sf_dir, name)).select(F.lit(name).alias("graph"), "*")
        out = part if out is None else out.unionByName(part)
    return out


def iter_heatmap(spark, sf_dir, names=QUALITY_GRAPHS, seeds=(0, 1, 2, 3, 4), grid_of=GRID) -> DataFrame:
    """Percent more sweeps over chunks x local passes; q_change and rand are in the same table."""
    return summary(_on(spark, sf_dir, names, cells(grid_of["chunks"], grid_of["local_cap"], seeds=seeds)))


def quality_heatmap(spark, sf_dir, **options) -> DataFrame:
    """Percent change of modularity over the same cells."""
    return iter_heatmap(spark, sf_dir, **options).select("graph", "variant", "chunks", "local_cap", "q", "q_change")


def rand_heatmap(spark, sf_dir, **options) -> DataFrame:
    """Agreement with the baseline's labels over the same cells."""
    return iter_heatmap(spark, sf_dir, **options).select("graph", "variant", "chunks", "local_cap", "rand")


def partition_iters(spark, sf_dir, names=QUALITY_GRAPHS, seeds=(0, 1, 2), strategies=STRATEGIES) -> DataFrame:
    """Sweeps and quality by partitioner, five chunks and five local passes."""
    return summary(_on(spark, sf_dir, names, cells(strategies=strategies, seeds=seeds)))


def partition_speed(spark, sf_dir, names=("planted", "custsupp", "copart2"), chunks=(2, 5, 10), local_cap=(1, 5), seeds=(0,), sweeps: int = 40, strategies=STRATEGIES) -> DataFrame:
    """Seconds per sweep and quality by partitioner and parameters, at most ``sweeps`` sweeps."""
    return summary(_on(spark, sf_dir, names, cells(chunks, local_cap, strategies, seeds=seeds), max_iter=sweeps))


def lfr(spark, mus=(0.05, 0.2, 0.4, 0.6), n: int = 10_000, seeds=(0,)) -> DataFrame:
    """Sweeps and NMI over the mixing parameter, baseline and two chunked settings."""
    out = None
    for mu in mus:
        edges, truth = synth.lfr_like(spark, n, mu=mu)
        todo = cells((5,), (5,), seeds=seeds) + [c for c in cells((50,), (50,), seeds=seeds) if c["variant"] != "baseline"]
        part = summary(grid(edges, f"lfr-{mu}", todo, truth))
        out = part if out is None else out.unionByName(part)
    return out


def collapse(spark, mus=(0.7, 0.8), n: int = 10_000) -> DataFrame:
    """Mixing at which everything becomes one community."""
    return lfr(spark, mus, n)


def convergence_curves(spark, sf_dir, names=("planted", "copart2"), max_iter: int = 40) -> DataFrame:
    """Modularity by sweep and by time."""
    return _on(spark, sf_dir, names, cells((2, 5, 10), (1, 5)), max_iter=max_iter).withColumn("seconds", (F.col("sweep") + 1) * F.col("work_s"))


def tail(spark, sf_dir, names=QUALITY_GRAPHS) -> DataFrame:
    """Share of the final modularity that the first five sweeps bring."""
    runs = _on(spark, sf_dir, names, cells())
    key = ["graph", "variant", "seed"]
    return runs.groupBy(*key).agg(F.try_divide(F.max_by(F.when(F.col("sweep") < 5, F.col("q")), F.when(F.col("sweep") < 5, F.col("sweep"))), F.max_by("q", "sweep")).alias("first_five"), F.count(F.lit(1)).alias("sweeps"))


def ordering(spark, sf_dir, name="planted") -> DataFrame:
    """Natural against shuffled ids, by partitioner."""
    edges = graphs.build(spark, sf_dir, name)
    both = grid(edges, "natural", cells(strategies=STRATEGIES)).unionByName(grid(relabel(edges), "shuffled", cells(strategies=STRATEGIES)))
    return summary(both)


def relabel(edges: DataFrame, how: str = "shuffle", seed: int = 0) -> DataFrame:
    """New dense ids: by hash (``shuffle``), by falling degree (``degree``), or by depth from the least vertex (``bfs``)."""
    from ..functions.mix import mix
    from .ordinals import with_prefix

    v = graphs.vertices(edges)
    if how == "shuffle":
        keyed = v.select("v", mix(F.col("v"), F.lit(seed).cast("long")).alias("k"))
    elif how == "degree":
        keyed = v.select("v", (-F.col("deg")).alias("k"))
    else:
        least = v.agg(F.min("v").alias("v"))
        keyed = v.join(stats.bfs(edges, least), "v", "left").select("v", F.coalesce("depth", F.lit(1 << 30)).cast("long").alias("k"))
    ids = with_prefix(keyed, ["k", "v"], name="id").select("v", "id")
    return edges.join(ids.select(F.col("v").alias("src"), F.col("id").alias("s")), "src").join(ids.select(F.col("v").alias("dst"), F.col("id").alias("d")), "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"), "w")


def comm(spark, sf_dir, name="planted") -> DataFrame:
    """Labels sent between chunks, by schedule and number of local passes."""
    return summary(_on(spark, sf_dir, (name,), cells((5, 20), (1, 5), strategies=("edge_block",), schedules=("sequential", "concurrent"))))


def min_chunks(spark, sf_dir, name="docword", share: float = 0.25) -> DataFrame:
    """Least chunks by partitioner when a chunk may hold a share of the graph."""
    edges = graphs.build(spark, sf_dir, name)
    v = graphs.vertices(edges)
    s = v.agg(F.count(F.lit(1)), F.sum("deg")).first()
    budget = int(share * memory.graph_bytes(int(s[0]), int(s[1])) + memory.LABEL_BYTES * s[0])
    placement = memory.Placement("labels_and_chunk", labels=True, chunk_graph=True)
    rows = [(name, p, *_plan_row(memory.plan(edges, v, budget, placement, p, most=256))) for p in STRATEGIES]
    return spark.createDataFrame(rows, "graph string, partition string, chunks int, heaviest long, fast_bytes long, fits boolean")


def _plan_row(p) -> tuple:
    return p.chunks, p.heaviest, p.fast_bytes, p.fits


PLACEMENTS = {
    "slow_only": memory.Placement.slow(), "baseline_cache": memory.Placement.cache(), "hybrid_counters": memory.Placement.hybrid_counters(), "hybrid_graph": memory.Placement.hybrid_graph(),
    "resident_labels": memory.Placement.resident_labels(), "resident_labels_overlap": memory.Placement.resident_labels(True), "ghost_labels": memory.Placement.ghost_labels(),
    "ghost_labels_overlap": memory.Placement.ghost_labels(True), "pin_labels": memory.Placement.pin(labels=True), "pin_labels_counters": memory.Placement.pin(labels=True, counters=True),
}


def placed_runs(edges: DataFrame, name: str, variants=tuple(PLACEMENTS), chunks: int = 4, local_cap: int = 1, strategy: str = "edge_block", sweeps: int = 2, batches: int = 2) -> tuple[DataFrame, DataFrame]:
    """(ledger of every visit, labels by variant) of the DataFrame engine under each placement."""
    rows, labels = [], None
    for variant in variants:
        config = labelprop.Config(chunks, local_cap, strategy, max_iter=sweeps, batches=batches, placement=PLACEMENTS[variant])
        r = labelprop.run(edges, config)
        same = {"run_id": f"{variant}-{strategy}", "graph": name, "variant": variant, "partition": strategy, "chunks": chunks, "local_cap": local_cap, "ordering": "batches", "tie": "keep_hash", "seed": 0, "status": r.status}
        rows += [same | v for v in r.visits]
        mine = r.labels.select(F.lit(variant).alias("placement"), "v", "label")
        labels = mine if labels is None else labels.unionByName(mine)
    return cost.table(edges.sparkSession, rows), labels


def placements(spark, sf_dir, name="planted", chunks: int = 4, sweeps: int = 2) -> DataFrame:
    """Seconds per sweep of each placement on the DataFrame engine; labels are the same for all."""
    return cost.speedup(placed_runs(graphs.build(spark, sf_dir, name), name, chunks=chunks, sweeps=sweeps)[0], "baseline_cache")


def hybrid(spark, sf_dir, names=("planted", "custsupp"), chunks: int = 4, sweeps: int = 5) -> DataFrame:
    """Hybrid placements, counters or graph pinned, against the cache."""
    out = None
    for name in names:
        ledger, _ = placed_runs(graphs.build(spark, sf_dir, name), name, ("baseline_cache", "hybrid_counters", "hybrid_graph"), chunks, sweeps=sweeps)
        part = cost.speedup(ledger, "baseline_cache")
        out = part if out is None else out.unionByName(part)
    return out


def overlap(spark, sf_dir, names=("planted", "custsupp"), chunks: int = 4, local_cap: int = 5, sweeps: int = 3, strategies=STRATEGIES) -> DataFrame:
    """Prefetching against none, five local passes: seconds per sweep by partitioner, and their ratio."""
    out = None
    for name in names:
        edges = graphs.build(spark, sf_dir, name)
        for strategy in strategies:
            part = placed_runs(edges, name, ("resident_labels", "resident_labels_overlap"), chunks, local_cap, strategy, sweeps)[0]
            out = part if out is None else out.unionByName(part)
    per = out.groupBy("graph", "partition", "variant").agg((F.sum("work_s") + F.sum(F.when(F.col("variant") == "resident_labels", F.col("copy_s")).otherwise(0.0))).alias("s"), F.countDistinct("sweep").alias("n"))
    return per.groupBy("graph", "partition").agg(
        F.max(F.when(F.col("variant") == "resident_labels", F.col("s") / F.col("n"))).alias("s_without"), F.max(F.when(F.col("variant") != "resident_labels", F.col("s") / F.col("n"))).alias("s_with")
    ).withColumn("speedup", F.col("s_without") / F.col("s_with"))


def best(*tables: DataFrame) -> DataFrame:
    """The best speedup per sweep of each graph over tables with graph and speedup."""
    out = None
    for t in tables:
        part = t.select("graph", "speedup")
        out = part if out is None else out.unionByName(part)
    return out.groupBy("graph").agg(F.max("speedup").alias("speedup"))


PROGRAMS = "graph string, program string, partition string, chunks int, local_cap int, sweeps int, edges long, passes int, s_per_sweep double, status string, sweeps_ratio double, speedup double"


def programs_grid(edges: DataFrame, name: str, program: str, chunks=(5,), local_cap=(1, 5), strategies=("edge_block",), max_iter: int = 100, most_edges: int = 20_000_000) -> DataFrame:
    """PageRank or coreness by cell and unchunked, one run per task; ratios are against the unchunked run."""
    spark = edges.sparkSession
    n = edges.count()
    if n > most_edges:
        raise ValueError(f"{n} edges are too many to send to every task; run the cells with programs.run")
    table = edges.toPandas()
    shared = spark.sparkContext.broadcast((table["src"].to_numpy(), table["dst"].to_numpy(), table["w"].to_numpy()))
    todo = [("edge_block", 1, 1)] + [(p, c, k) for p in strategies for c in chunks for k in local_cap]
    rows = spark.createDataFrame(todo, "partition string, chunks int, local_cap int").repartition(len(todo), "partition", "chunks", "local_cap")

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = kernels.Csr.of(*shared.value)
        for f in frames:
            for c in f.itertuples():
                out = []
                for strategy, parts, cap in (("edge_block", 1, 1), (c.partition, c.chunks, c.local_cap)):
                    chunk, began = local_chunks(g, parts, strategy, 0), time.thread_time()
                    r = kernels.compute(g, chunk, program, cap, max_iter)
                    out.append((r, (time.thread_time() - began) / max(1, len(r.ledger))))
                (base, s0), (r, spent) = out
                cell = (name, program, c.partition, c.chunks, c.local_cap, len(r.ledger), sum(x["edges"] for x in r.ledger), sum(x["local_iters"] for x in r.ledger), spent, r.status, len(r.ledger) / max(1, len(base.ledger)), s0 / spent if spent else None)
                yield pd.DataFrame([cell], columns=[x.split(" ")[0] for x in PROGRAMS.split(", ")])

    return rows.mapInPandas(run, PROGRAMS)


def kcore(spark, sf_dir, names=("planted", "orderpart", "copart")) -> DataFrame:
    """Sweeps to exact coreness, five chunks, one and five local passes, by partitioner."""
    return _programs(spark, sf_dir, names, "kcore", 10_000)


def pagerank(spark, sf_dir, names=("links", "custsupp", "docword")) -> DataFrame:
    """A hundred PageRank sweeps, five chunks, one and five local passes, by partitioner."""
    return _programs(spark, sf_dir, names, "pagerank", 100)


def _programs(spark, sf_dir, names, program: str, max_iter: int) -> DataFrame:
    out = None
    for name in names:
        part = programs_grid(graphs.build(spark, sf_dir, name), name, program, strategies=("vertex_block", "edge_block", "random"), max_iter=max_iter)
        out = part if out is None else out.unionByName(part)
    return out


def loose(spark, sf_dir, names=QUALITY_GRAPHS, shares=(0.9, 0.95, 0.99), chunks=(5,), local_cap=(1, 5), seeds=(0,)) -> DataFrame:
    """Sweeps and seconds until a share of the baseline's final modularity is reached, and the baseline's seconds over them."""
    runs = _on(spark, sf_dir, names, cells(chunks, local_cap, ("edge_block",), seeds=seeds))
    final = runs.where("variant = 'baseline'").groupBy("graph", "seed").agg(F.max_by("q", "sweep").alias("q_base"))
    cell = ["graph", "variant", "chunks", "local_cap", "seed", "share"]
    at = runs.join(final, ["graph", "seed"]).withColumn("share", F.explode(F.array(*[F.lit(x) for x in shares]))).where(F.col("q") >= F.col("share") * F.col("q_base"))
    reached = at.groupBy(*cell).agg((F.min("sweep") + 1).alias("sweeps"), F.first("work_s").alias("s")).withColumn("seconds", F.col("sweeps") * F.col("s"))
    base = reached.where("variant = 'baseline'").select("graph", "seed", "share", F.col("seconds").alias("s0"))
    return reached.join(base, ["graph", "seed", "share"]).select(*cell, "sweeps", "seconds", (F.col("s0") / F.col("seconds")).alias("speedup"))


def split_trace(spark, sf_dir, name="docword", chunks: int = 4, sweeps: int = 3, rule: str = "balanced") -> DataFrame:
    """How the shares of workers move while uneven chunks (vertex blocks) are visited with prefetching."""
    from ..plans import overlap as ahead

    edges = graphs.build(spark, sf_dir, name)
    placed = materialise(partition.assign(edges, graphs.vertices(edges), chunks, "vertex_block"), "placed")
    stored = materialise(edges.join(placed.select(F.col("v").alias("src"), "chunk"), "src"), "graph", ["chunk"])
    controller = ahead.Controller(max(2, spark.sparkContext.defaultParallelism), rule=rule)
    pipe = ahead.Pipeline(spark, lambda c: stored.where(F.col("chunk") == c), lambda at, held: held.groupBy("dst").agg(F.sum("w")).count(), chunks, controller=controller)
    for k in range(sweeps):
        pipe.sweep(k + 1 < sweeps)
    pipe.close()
    rows = [(i, t["chunk"], float(t["work_s"]), float(t["copy_s"]), t["t_copy"], t["t_work"], t["next"]) for i, t in enumerate(controller.trace)]
    return spark.createDataFrame(rows, "step int, chunk int, work_s double, copy_s double, t_copy int, t_work int, next int")


def hubs(spark, sf_dir, name="docword", top: float = 0.001, sweeps: int = 2) -> list[dict]:
    """Ledger of a run in which the vertices of highest degree vote in every chunk's pass."""
    edges = graphs.build(spark, sf_dir, name)
    v = graphs.vertices(edges)
    cut = v.agg(F.percentile_approx("deg", 1 - top, 10_000)).first()[0]
    return labelprop.run(edges, labelprop.Config(chunks=4, max_iter=sweeps, batches=2, measure=True), hubs=v.where(F.col("deg") > cut)).ledger
