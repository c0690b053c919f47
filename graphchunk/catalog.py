"""Named queries of the library and their SQL counterparts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles
from .operators import components as cc
from .operators import labelprop, partition, programs, quality, relational, stats, sweeps, vote
from .operators.labelprop import Config
from .plans import memory, overlap
from .plans.storage import tidy
from .sources import graphs, synth

Query = Callable[[SparkSession, str], DataFrame]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Communities of the planted customer graph: concurrent chunks, exchange after every second local pass."""
    edges = graphs.planted_customers(spark, sf_dir)
    return labelprop.run(edges, Config(chunks=4, local_cap=2, schedule="concurrent", max_iter=10)).labels


def _rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def _edges(name: str) -> Query:
    return lambda s, d: graphs.build(s, d, name)


def _profile(name: str) -> Query:
    return lambda s, d: _rounded(stats.profile(graphs.build(s, d, name)))


def _chunks(name: str, strategy: str, chunks: int) -> Query:
    def query(s, d):
        return partition.assign(None, graphs.vertices(graphs.build(s, d, name)), chunks, strategy).select("v", "chunk")

    return query


def _report(name: str, strategy: str, chunks: int) -> Query:
    def query(s, d):
        e = graphs.build(s, d, name)
        return partition.report(e, partition.assign(e, graphs.vertices(e), chunks, strategy))

    return query


def _propagated(name: str, config: Config, start: str | None = None) -> Query:
    def query(s, d):
        e = graphs.build(s, d, name)
        seeds = graphs.vertices(e).select("v", F.expr(start).cast("long").alias("label")) if start else None
        return labelprop.run(e, config, start=seeds).labels

    return query


#: name: (graph, strategy, chunks, local cap, sweeps, batches, schedule)
RUNS = {
    "lp_baseline_batches": ("planted", "random", 1, 1, 3, 2, "sequential"),
    "lp_sync_one_sweep": ("planted", "random", 1, 1, 1, 1, "sequential"),
    "lp_chunked_vb_3_2": ("planted", "vertex_block", 3, 2, 1, 2, "sequential"),
    "lp_chunked_eb_3_2": ("planted", "edge_block", 3, 2, 1, 2, "sequential"),
    "lp_chunked_rnd_3_2": ("planted", "random", 3, 2, 1, 2, "sequential"),
    "lp_concurrent_4_2": ("planted", "edge_block", 4, 2, 2, 2, "concurrent"),
    "lp_concurrent_links_5_3": ("links", "edge_block", 5, 3, 2, 2, "concurrent"),
    "lp_weighted": ("nations", "edge_block", 2, 1, 2, 2, "sequential"),
}

#: Most sweeps of the runs named ..._full, which go on until nothing changes; SQL cannot unroll that far, so they have none.
FULL = 100


def _truth(s, d):
    return s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("v"), F.col("c_nationkey").cast("long").alias("label"))


def _other(s, d):
    return s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("v"), (F.col("c_custkey") % 25).alias("label"))


def _placements_agree(s: SparkSession, d: str) -> DataFrame:
    """Labels of one run under every placement."""
    return sweeps.placed_runs(graphs.build(s, d, "links"), "links", chunks=3, sweeps=1)[1]


def _overlapped(s: SparkSession, d: str) -> DataFrame:
    """Labels of a run whose next chunk is brought while one is worked on."""
    c = Config(3, 2, "edge_block", batches=2, max_iter=2, placement=memory.Placement.resident_labels(overlap=True))
    return labelprop.run(graphs.build(s, d, "links"), c).labels


#: The rule of ``hubs`` in the registered run: vertices with more neighbours than this vote in every visit.
HUB_DEGREE = 12


def _hubs(s: SparkSession, d: str) -> DataFrame:
    e = graphs.build(s, d, "links")
    return labelprop.run(e, Config(3, 1, "edge_block", batches=2, max_iter=2), hubs=graphs.vertices(e).where(F.col("deg") > HUB_DEGREE)).labels


def _clamped(schedule: str) -> Query:
    def query(s, d):
        e = graphs.build(s, d, "planted")
        seeds = graphs.vertices(e).where("v % 10 = 0").select("v", (F.col("v") % 25).alias("label"))
        return labelprop.run(e, Config(3, 2, "edge_block", schedule, batches=2, max_iter=2), seeds=seeds, clamp=True).labels

    return query


def _damped(s: SparkSession, d: str) -> DataFrame:
    """Labels of more than twenty vertices count half."""
    def half(state):
        return state.groupBy("label").agg(F.count(F.lit(1)).alias("size")).select("label", F.when(F.col("size") > 20, 0.5).otherwise(1.0).alias("factor"))

    return labelprop.run(graphs.build(s, d, "planted"), Config(3, 1, "edge_block", order="sync", max_iter=2), damp=half).labels


def _one_vote(s: SparkSession, d: str) -> DataFrame:
    e = graphs.build(s, d, "planted")
    state = graphs.vertices(e).select("v", F.col("v").alias("label"))
    return vote.pick(vote.count_labels(e, state), state, "keep_hash", 0, 0)


def _reach(s: SparkSession, d: str) -> DataFrame:
    """Vertices within two hops of the least one, by the table function over one chunk's adjacency (here the whole small graph)."""
    from .functions import udfs  # its functions need a session

    s.udtf.register("gc_reach_within", udfs.ReachWithin)
    e = graphs.build(s, d, "hosts")
    packed = e.agg(F.min("src").alias("start"), F.collect_list(F.struct("src", "dst")).alias("e")).select("start", F.col("e.src").alias("a"), F.col("e.dst").alias("b"))
    packed.createOrReplaceTempView("gc_packed")
    return s.sql("SELECT r.v, r.hops FROM gc_packed, LATERAL gc_reach_within(start, a, b, 2) r")


def _recursive(s: SparkSession, d: str) -> DataFrame:
    """Depths by a recursive common table expression, three hops."""
    graphs.build(s, d, "links").createOrReplaceTempView("gc_links")
    return s.sql("WITH RECURSIVE r(v, depth) AS (SELECT (SELECT min(src) FROM gc_links), 0 UNION ALL SELECT DISTINCT dst, depth + 1 FROM r JOIN gc_links ON src = v WHERE depth < 3) SELECT v, CAST(min(depth) AS BIGINT) AS depth FROM r GROUP BY v")


def _bounded_programs(program) -> Query:
    def query(s, d):
        e = graphs.build(s, d, "links")
        v = graphs.vertices(e)
        least = v.agg(F.min("v")).first()[0] or 0
        out = programs.run(program(least), e, v, 3, 2, 100).values.where("value is not null")
        return out.select("v", F.col("value").cast("long").alias("depth"))

    return query


def _symmetrised(s: SparkSession, d: str) -> DataFrame:
    x = s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("a"), F.col("c_nationkey").cast("long").alias("b"))
    return graphs.symmetrise(x)


def _generated(kind: str) -> Query:
    def query(s, d):
        return (synth.lfr_like(s, 1000, largest=100, mu=0.2) if kind == "lfr" else synth.two_level(s, 2000))[0]

    return query


def _worker_split(s: SparkSession, d: str) -> DataFrame:
    cases = [(68, 1, 4.0, 1.0), (68, 34, 1.0, 1.0), (8, 2, 3.0, 1.0), (8, 7, 0.1, 9.0)]
    rows = [(*c, overlap.split(*c, "published"), overlap.split(*c, "balanced")) for c in cases]
    return s.createDataFrame(rows, "total int, t_copy int, work_s double, copy_s double, published int, balanced int")


def _pagerank(name: str, iterations: int, chunks: int = 1) -> Query:
    def query(s, d):
        e = graphs.build(s, d, name)
        out = programs.run(programs.PageRank(), e, graphs.vertices(e), chunks, 1, iterations)
        return out.values.select("v", F.round("value", 9).alias("value"))

    return query


def _kcore(name: str, chunks: int = 1, cap: int = 1) -> Query:
    def query(s, d):
        e = graphs.build(s, d, name)
        v = graphs.vertices(e)
        out = programs.run(programs.KCore(), e, v, chunks, cap, v.count() + 1)  # a sweep that changes nothing ends it
        if out.status == "max_iter":
            raise RuntimeError("core numbers did not settle")
        return out.values

    return query


def _components(s, d):
    return cc.connected_components(graphs.build(s, d, "links").select("src", "dst"))


def _bfs(s, d):
    e = graphs.build(s, d, "links")
    return stats.bfs(e, e.agg(F.min("src").alias("v"))).select("v", F.col("depth").cast("long").alias("depth"))


def _async(s, d):
    e = graphs.build(s, d, "planted")
    return labelprop.run(e, Config(chunks=4, local_cap=2, schedule="concurrent", order="async", max_iter=3)).labels


def _explicit(s, d):
    e = graphs.build(s, d, "planted")
    return partition.explicit(e, graphs.vertices(e), 4, rounds=2).select("v", "chunk")


def _min_chunks(name: str, strategies=("vertex_block", "edge_block")) -> Query:
    def query(s, d):
        e = graphs.build(s, d, name)
        v = graphs.vertices(e)
        placement = memory.Placement("labels_and_chunk", labels=True, chunk_graph=True)
        rows = []
        for p in strategies:
            plan = memory.plan(e, v, 1_000_000, placement, p, most=64)
            rows.append((p, plan.chunks, plan.heaviest, plan.fast_bytes, plan.fits))
        return s.createDataFrame(rows, "partition string, chunks int, heaviest long, fast_bytes long, fits boolean")

    return query


def _history(s, d):
    e = graphs.build(s, d, "planted")
    return programs.history_propagation(e, graphs.vertices(e), 3, 2).select("v", "label")


def _overlapping(s, d):
    e = graphs.build(s, d, "links")
    out = programs.overlapping_propagation(e, graphs.vertices(e), 2, passes=2)
    return out.select("v", F.explode("beliefs").alias("label", "share")).select("v", "label", F.round("share", 6).alias("share"))


def _grid(s, d):
    return sweeps.partition_iters(s, d, ("planted",), (0,))


def _sql_report(s, d):
    e = graphs.build(s, d, "planted")
    e.createOrReplaceTempView("gc_edges")
    _truth(s, d).createOrReplaceTempView("gc_labels")
    return s.sql("SELECT a.label, count(DISTINCT src) AS members, sum(CASE WHEN a.label = b.label THEN 1 ELSE 0 END) AS inside FROM gc_edges JOIN gc_labels a ON a.v = src JOIN gc_labels b ON b.v = dst GROUP BY a.label")


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {"flagship": flagship}
    for name in graphs.GRAPHS:
        out[f"edges_{name}"] = _edges(name)
        out[f"degree_{name}"] = lambda s, d, name=name: graphs.vertices(graphs.build(s, d, name))
        out[f"profile_{name}"] = _profile(name)
    for strategy in ("vertex_block", "edge_block", "random"):
        out[f"chunks_{strategy}"] = _chunks("docword", strategy, 5)
        out[f"chunks_{strategy}_all"] = _chunks("docword_all", strategy, 5)
        out[f"chunk_report_{strategy}"] = _report("links", strategy, 5)
    for name, (g, strategy, chunks, cap, n, batches, schedule) in RUNS.items():
        out[name] = _propagated(g, Config(chunks, cap, strategy, schedule, "sync" if batches == 1 else "batches", batches, max_iter=n))
        if name != "lp_sync_one_sweep":
            out[f"{name}_full"] = _propagated(g, Config(chunks, cap, strategy, schedule, "sync" if batches == 1 else "batches", batches, max_iter=FULL))
    for tie in ("redraw", "keep_min", "keep_max"):
        out[f"lp_tie_{tie}"] = _propagated("planted", Config(2, 1, "edge_block", batches=2, tie=tie, max_iter=2))
    out["lp_sides"] = _propagated("custsupp", Config(1, 1, "random", order="sides", max_iter=2))
    out["lp_seeded"] = _propagated("planted", Config(1, 1, "random", batches=2, max_iter=2), "v % 25")
    out["lp_sides_full"] = _propagated("custsupp", Config(1, 1, "random", order="sides", max_iter=FULL))
    out["lp_seeded_full"] = _propagated("planted", Config(1, 1, "random", batches=2, max_iter=FULL), "v % 25")
    out |= {
        "modularity": lambda s, d: _rounded(quality.modularity(graphs.build(s, d, "planted"), _truth(s, d))),
        "mixing": lambda s, d: _rounded(quality.mixing(graphs.build(s, d, "planted"), _truth(s, d))),
        "conductance": lambda s, d: _rounded(quality.conductance(graphs.build(s, d, "planted"), _truth(s, d))),
        "community_profile": lambda s, d: _rounded(quality.community_profile(graphs.build(s, d, "planted"), _truth(s, d))),
        "nmi": lambda s, d: _rounded(quality.nmi(_truth(s, d), _other(s, d))),
        "rand_index": lambda s, d: _rounded(quality.rand_index(_truth(s, d), _other(s, d))),
        "placement_equivalence": _placements_agree,
        "worker_split_trace": _worker_split,
        "min_chunks_plan": _min_chunks("docword"),
        "min_chunks_plan_all": _min_chunks("docword_all"),
        "min_chunks_plan_strategies": _min_chunks("links", sweeps.STRATEGIES),
        "overlap_run": _overlapped,
        "vote_one_step": _one_vote,
        "lp_hubs": _hubs,
        "lp_clamped": _clamped("sequential"),
        "lp_clamped_concurrent": _clamped("concurrent"),
        "lp_damped": _damped,
        "bfs_program": _bounded_programs(programs.Bfs),
        "sssp_program": _bounded_programs(programs.Sssp),
        "diameter_lb": lambda s, d: s.createDataFrame([(stats.diameter_lb(graphs.build(s, d, "links")),)], "diameter long"),
        "lfr_graph": _generated("lfr"),
        "two_level_graph": _generated("two_level"),
        "q_symmetrise": _symmetrised,
        "q_udtf": _reach,
        "q_recursive_bfs": _recursive,
        "pagerank": _pagerank("links", 5),
        "pagerank_chunked": _pagerank("links", 2, 3),
        "pagerank_full": _pagerank("links", FULL),
        "pagerank_chunked_full": _pagerank("links", FULL, 3),
        "kcore": _kcore("planted"),
        "kcore_chunked": _kcore("planted", 3, 3),
        "components": _components,
        "bfs": _bfs,
        "lp_async": _async,
        "lp_explicit_partition": _explicit,
        "lp_history": _history,
        "lp_overlapping": _overlapping,
        "sweep_partition_iters": _grid,
        "q_sql_report": _sql_report,
    }
    made = ("lp_", "pagerank", "kcore", "placement", "overlap", "min_chunks", "chunk", "bfs", "sssp", "components", "diameter", "flagship")
    out = {name: tidy(f) if name.startswith(made) else f for name, f in out.items()}
    out |= {name: (lambda s, d, f=f: f(s, d)) for name, (f, _) in relational.QUERIES.items()}
    return out


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for name in graphs.GRAPHS:
        out[f"edges_{name}"] = oracles.edges(name)
        out[f"degree_{name}"] = f"{oracles.graph(name)} SELECT v, deg FROM V"
        out[f"profile_{name}"] = oracles.profile(name)
    for strategy in ("vertex_block", "edge_block", "random"):
        out[f"chunks_{strategy}"] = f"{oracles.graph('docword')} {oracles.chunk_of(strategy, 5)}"
        out[f"chunk_report_{strategy}"] = oracles.chunk_report("links", strategy, 5)
    for name, (g, strategy, chunks, cap, n, batches, schedule) in RUNS.items():
        out[name] = oracles.propagation(g, strategy, chunks, cap, n, batches, schedule=schedule)
    out["lp_sides"] = oracles.propagation("custsupp", "random", 1, 1, 2, 2, where="sides")
    out["lp_seeded"] = oracles.propagation("planted", "random", 1, 1, 2, 2, start="v % 25")
    names = ", ".join(f"('{x}')" for x in sweeps.PLACEMENTS)
    out["placement_equivalence"] = f"SELECT placement, v, label FROM (VALUES {names}) p(placement) CROSS JOIN ({oracles.propagation('links', 'edge_block', 3, 1, 1, 2)}) r"
    out["overlap_run"] = oracles.propagation("links", "edge_block", 3, 2, 2, 2)
    out["lp_hubs"] = oracles.propagation("links", "edge_block", 3, 1, 2, 2, hubs=f"deg > {HUB_DEGREE}")
    for schedule, name in (("sequential", "lp_clamped"), ("concurrent", "lp_clamped_concurrent")):
        out[name] = oracles.propagation("planted", "edge_block", 3, 2, 2, 2, schedule=schedule, start="CASE WHEN v % 10 = 0 THEN v % 25 ELSE v END", fixed="m.v % 10 = 0")
    out["lp_damped"] = oracles.propagation("planted", "edge_block", 3, 1, 2, 1, factor="CASE WHEN z.size > 20 THEN 0.5 ELSE 1.0 END")
    for tie in ("redraw", "keep_min", "keep_max"):
        out[f"lp_tie_{tie}"] = oracles.propagation("planted", "edge_block", 2, 1, 2, 2, tie=tie)
    out["vote_one_step"] = f"SELECT v, label AS new FROM ({oracles.propagation('planted', 'random', 1, 1, 1, 1)})"
    out["lp_history"] = oracles.history("planted", 3, 2)
    out["lp_overlapping"] = oracles.overlapping("links", 2, 2)
    out["min_chunks_plan"] = oracles.min_chunks("docword", 1_000_000, 64)
    out["pagerank_chunked"] = oracles.pagerank_chunked("links", 2, 3)
    out["bfs_program"] = out["sssp_program"] = oracles.bfs("links", "SELECT min(src) FROM E")
    out["q_symmetrise"] = "WITH t AS (SELECT DISTINCT least(c_custkey, c_nationkey) AS a, greatest(c_custkey, c_nationkey) AS b FROM customer WHERE c_custkey <> c_nationkey) SELECT a AS src, b AS dst, 1.0::DOUBLE AS w FROM t UNION ALL SELECT b, a, 1.0::DOUBLE FROM t"
    out["q_udtf"] = f"{oracles.graph('hosts')}, a0 AS (SELECT min(src) AS v FROM E), a1 AS (SELECT DISTINCT dst AS v FROM E JOIN a0 ON src = a0.v), a2 AS (SELECT DISTINCT dst AS v FROM E JOIN a1 ON src = a1.v) SELECT v, CAST(min(h) AS INTEGER) AS hops FROM (SELECT v, 0 AS h FROM a0 UNION ALL SELECT v, 1 FROM a1 UNION ALL SELECT v, 2 FROM a2) GROUP BY v"
    out["q_recursive_bfs"] = f"SELECT * FROM ({oracles.bfs('links', 'SELECT min(src) FROM E')}) WHERE depth <= 3"
    out |= oracles.QUALITY
    out["worker_split_trace"] = """SELECT CAST(total AS INTEGER) AS total, CAST(t AS INTEGER) AS t_copy, w AS work_s, c AS copy_s,
      CAST(greatest(1, least(total - 1, floor(total * (t * c) / ((total - t) * w)))) AS INTEGER) AS published, CAST(greatest(1, least(total - 1, floor(total * (t * c) / (t * c + (total - t) * w)))) AS INTEGER) AS balanced
      FROM (VALUES (68, 1, 4.0::DOUBLE, 1.0::DOUBLE), (68, 34, 1.0, 1.0), (8, 2, 3.0, 1.0), (8, 7, 0.1, 9.0)) x(total, t, w, c)"""
    out["pagerank"] = oracles.pagerank("links", 5)
    out["kcore"] = out["kcore_chunked"] = oracles.coreness("planted")
    out["components"] = oracles.components("links")
    out["bfs"] = oracles.bfs("links", "SELECT min(src) FROM E")
    out["q_sql_report"] = f"{oracles.graph('planted')}, {oracles.TRUTH} SELECT CAST(a.label AS BIGINT) AS label, count(DISTINCT src) AS members, count(*) FILTER (a.label = b.label) AS inside FROM E JOIN T a ON a.v = src JOIN T b ON b.v = dst GROUP BY a.label"
    out |= {name: sql for name, (_, sql) in relational.QUERIES.items() if sql}
    return out
