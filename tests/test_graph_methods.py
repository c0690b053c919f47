"""Hand-made goldens, invariants and engine agreement."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphchunk.functions.mix import mix, mix_np
from graphchunk.operators import components, convergence, kernels, labelprop, partition, programs, quality, stats, sweeps
from graphchunk.operators.labelprop import Config
from graphchunk.plans import memory, overlap
from graphchunk.sources import graphs

K4 = [(a, b) for a in range(4) for b in range(a)]
CLIQUES = K4 + [(a + 4, b + 4) for a, b in K4] + [(0, 4)]


def undirected(spark, pairs):
    return graphs.symmetrise(spark.createDataFrame(pairs or [(0, 0)], "a long, b long"))


def labels_of(df):
    return {r["v"]: r["label"] for r in df.collect()}


def test_hash_is_the_same_in_both_languages(spark):
    rows = spark.range(200).select("id", mix(F.col("id"), F.col("id") * 7).alias("h")).collect()
    assert [r["h"] for r in rows] == mix_np(np.arange(200), np.arange(200) * 7).tolist()


def test_symmetrise_drops_loops_and_repeats(spark):
    e = undirected(spark, [(1, 2), (2, 1), (1, 1), (1, 2)]).collect()
    assert sorted((r["src"], r["dst"]) for r in e) == [(1, 2), (2, 1)]


def test_two_cliques_modularity_and_agreement(spark):
    e = undirected(spark, CLIQUES)
    split = spark.createDataFrame([(v, v // 4) for v in range(8)], "v long, label long")
    assert quality.modularity(e, split).first()["q"] == pytest.approx(11 / 26)
    assert quality.nmi(split, split).first()["nmi"] == pytest.approx(1)
    r = quality.rand_index(split, split).first()
    assert (r["rand"], r["adjusted_rand"]) == (1, 1)
    assert quality.conductance(e, split).first()["conductance"] == pytest.approx(1 / 13)


def test_swap_graph_cycles_in_synchronous_order_only():
    g = kernels.Csr.of(np.array([0, 1]), np.array([1, 0]), np.ones(2))
    assert kernels.propagate(g, np.zeros(2, int), 1, 20, order="sync").status == "cycled"
    assert kernels.propagate(g, np.zeros(2, int), 1, 20, order="async").status == "converged"


@pytest.mark.parametrize("strategy", ["vertex_block", "edge_block", "random"])
def test_engines_agree(spark, sf_dir, strategy):
    e = graphs.page_links(spark, sf_dir)
    c = Config(chunks=3, local_cap=1, strategy=strategy, batches=2, max_iter=1)
    frames = labels_of(labelprop.run(e, c).labels)
    p = e.toPandas()
    g = kernels.Csr.of(p["src"].to_numpy(), p["dst"].to_numpy(), p["w"].to_numpy())
    run = kernels.propagate(g, sweeps.local_chunks(g, 3, strategy, 0), 1, 1, batches=2)
    assert frames == dict(zip(g.ids.tolist(), run.labels.tolist()))


def test_only_vertices_with_changed_neighbours_vote_again(spark, monkeypatch):
    """Labels of a full run are the kernel's, and what cannot change a label is not run."""
    e = graphs.planted_customers(spark, "/root/testdata/sf0.001").persist()
    seen, one_pass = [], labelprop.vote.one_pass

    def spy(edges, own, others, *args):
        seen.append(args[-3])
        return one_pass(edges, own, others, *args)

    monkeypatch.setattr(labelprop, "FEW", 1)
    monkeypatch.setattr(labelprop.vote, "one_pass", spy)
    r = labelprop.run(e, Config(chunks=3, local_cap=2, strategy="edge_block", batches=2, max_iter=100))
    p = e.toPandas()
    g = kernels.Csr.of(p["src"].to_numpy(), p["dst"].to_numpy(), p["w"].to_numpy())
    run = kernels.propagate(g, sweeps.local_chunks(g, 3, "edge_block", 0), 2, 100, batches=2)
    assert r.status == run.status and [x["updates"] for x in r.ledger] == [x["updates"] for x in run.ledger]
    assert labels_of(r.labels) == dict(zip(g.ids.tolist(), run.labels.tolist()))
    assert len(seen) < sum(x["local_iters"] for x in r.ledger)  # the last sweep has a pass that is known to change nothing
    assert any(recent is not None for recent in seen)


def test_concurrent_engine_agrees_with_the_kernel_and_certifies(spark, sf_dir):
    e = graphs.page_links(spark, sf_dir)
    r = labelprop.run(e, Config(chunks=3, local_cap=3, schedule="concurrent", max_iter=30))
    p = e.toPandas()
    g = kernels.Csr.of(p["src"].to_numpy(), p["dst"].to_numpy(), p["w"].to_numpy())
    run = kernels.propagate(g, sweeps.local_chunks(g, 3, "edge_block", 0), 3, 30, "concurrent")
    if r.status == run.status == "converged":
        assert labels_of(r.labels) == dict(zip(g.ids.tolist(), run.labels.tolist()))
        assert labelprop.certificate(e, r.labels).first()["violations"] == 0


def test_chunks_partition_the_vertices_and_edge_blocks_are_even(spark, sf_dir):
    e = graphs.order_parts(spark, sf_dir)
    v = graphs.vertices(e)
    n, top = v.count(), v.agg(F.max("deg"), F.sum("deg")).first()
    for strategy in ("vertex_block", "edge_block", "random", "explicit"):
        placed = partition.assign(e, v, 5, strategy)
        assert placed.count() == n and placed.select("v").distinct().count() == n
        if strategy == "edge_block":
            assert placed.groupBy("chunk").agg(F.sum("deg").alias("x")).agg(F.max("x")).first()[0] <= top[1] / 5 + top[0]


def test_coreness_is_the_same_for_all_chunkings(spark):
    tail = CLIQUES + [(7, 8), (8, 9)]
    e = undirected(spark, tail)
    v = graphs.vertices(e)
    want = {**{i: 3 for i in range(8)}, 8: 1, 9: 1}
    for chunks, cap in ((1, 1), (3, 2)):
        out = programs.run(programs.KCore(), e, v, chunks, cap, 50)
        assert {r["v"]: r["value"] for r in out.values.collect()} == want and out.status == "converged"


def test_pagerank_sums_to_one(spark):
    e = undirected(spark, CLIQUES)
    v = graphs.vertices(e).union(spark.createDataFrame([(99, 0)], "v long, deg long"))
    out = programs.run(programs.PageRank(), e, v, 1, 1, 4).values
    assert out.agg(F.sum("value")).first()[0] == pytest.approx(1)


def test_small_graphs_are_settled_by_one_task_as_by_rounds(spark, monkeypatch):
    pairs = [(i * i % 97, (i * i + 7 * i) % 89 + 200 * (i % 3)) for i in range(60)] + [(900, 900), (5, 5), (None, 3), (4, None), (901, 902), (902, 901)]
    made = []
    monkeypatch.setattr(components, "materialise", lambda df, name, real=components.materialise: made.append(name) or real(df, name))
    for kind in ("long", "int"):
        e = spark.createDataFrame(pairs, f"src {kind}, dst {kind}")
        out = components.connected_components(e)
        assert made == ["cc"] and out.dtypes == [("v", "bigint" if kind == "long" else "int"), ("label", "bigint" if kind == "long" else "int")]
        rounds = components.connected_components(e, local=10)
        assert len(made) > 3 and labels_of(out) == labels_of(rounds) and out.count() == rounds.count() == len({v for p in pairs if None not in p for v in p})
        made.clear()


def test_components_and_depths(spark):
    e = undirected(spark, [(i, i + 1) for i in range(6)] + [(10, 11)])
    assert labels_of(components.connected_components(e)) == {**{i: 0 for i in range(7)}, 10: 10, 11: 10}
    assert components.connected_components(e.limit(0)).count() == 0
    assert stats.diameter_lb(e.where("src < 9"), 2) == 6
    out = programs.run(programs.Components(), e, graphs.vertices(e), 2, 2, 20)
    assert {r["v"]: r["value"] for r in out.values.collect()}[6] == 0


def test_worker_split_goldens():
    assert overlap.split(68, 1, 4.0, 1.0, "published") == 1
    assert overlap.split(68, 34, 1.0, 1.0, "published") == 67
    assert overlap.split(68, 34, 1.0, 1.0, "balanced") == 34


def test_overlap_pipeline_visits_chunks_in_order_and_agrees_without_overlap(spark):
    table = spark.range(100).withColumn("chunk", F.col("id") % 4)
    for ahead in (True, False):
        p = overlap.Pipeline(spark, lambda c: table.where(F.col("chunk") == c), lambda c, held: (c, held.agg(F.sum("id")).first()[0]), 4, ahead)
        assert p.sweep(True) == p.sweep(False) == [(c, sum(range(c, 100, 4))) for c in range(4)]
        p.close()


def test_overlap_needs_more_chunks(spark, sf_dir):
    e = graphs.order_parts(spark, sf_dir)
    v = graphs.vertices(e)
    one = memory.plan(e, v, 60_000, memory.Placement.resident_labels(False), most=64)
    two = memory.plan(e, v, 60_000, memory.Placement.resident_labels(True), most=64)
    assert one.fits and two.chunks >= one.chunks


def test_stop_rules():
    rows = [{"updates": 9, "q": 0.1, "labels": 9}, {"updates": 3, "q": 0.2, "labels": 4}]
    assert convergence.min_updates(4)(rows) and not convergence.true()(rows)
    assert convergence.relative(0.25, 0.8)(rows) and convergence.label_count(4)(rows)
    assert not convergence.min_gain(10)(rows) and convergence.max_iter(2)(rows)


def test_grid_reports_every_cell(spark, sf_dir):
    e = graphs.page_links(spark, sf_dir)
    out = sweeps.summary(sweeps.grid(e, "links", sweeps.cells((2, 5), (1, 3)))).collect()
    assert len(out) == 5
    assert all(r["rand"] > 0.5 for r in out)


def test_more_local_passes_send_fewer_labels(spark, sf_dir):
    e = graphs.planted_customers(spark, "/root/testdata/sf0.01")
    out = {r["local_cap"]: r for r in sweeps.summary(sweeps.grid(e, "planted", sweeps.cells((5,), (1, 5), schedules=("concurrent",)), max_iter=40)).where("variant = 'concurrent'").collect()}
    assert out[5]["sweeps"] <= out[1]["sweeps"]


def test_empty_graph(spark):
    e = undirected(spark, [])
    assert quality.modularity(e, spark.createDataFrame([], "v long, label long")).first()["q"] == 0.0
    assert stats.profile(e).first()["n"] == 0


def test_full_runs_are_registered_and_unsettled_cores_are_told(monkeypatch):
    from types import SimpleNamespace

    from graphchunk import catalog

    asked = []

    def stopped(program, edges, vertices, chunks, cap, limit):
        asked.append(limit)
        return programs.Outcome(None, "max_iter", [])

    names = catalog.queries()
    assert {f"{n}_full" for n in ("lp_baseline_batches", "lp_chunked_vb_3_2", "lp_chunked_eb_3_2", "lp_chunked_rnd_3_2", "lp_sides", "lp_seeded", "pagerank", "pagerank_chunked")} <= set(names)
    monkeypatch.setattr(catalog.programs, "run", stopped)
    monkeypatch.setattr(catalog.graphs, "build", lambda *_: None)
    monkeypatch.setattr(catalog.graphs, "vertices", lambda _: SimpleNamespace(count=lambda: 500))
    with pytest.raises(RuntimeError):
        names["kcore"](None, "")
    assert asked == [501]


def test_large_shared_lines_link_all_their_documents(spark, tmp_path):
    rows = [(i, f"own {i}\nthis line stands in all documents") for i in range(205)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert graphs.build(spark, str(tmp_path), "sharedline").count() == 205 * 204


def test_partitions_and_budget_take_words_of_all_documents(spark, tmp_path):
    from graphchunk import catalog

    spark.createDataFrame([(i, f"everywhere own{chr(97 + i % 26)}") for i in range(205)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    names = catalog.queries()
    for strategy in ("vertex_block", "edge_block", "random"):
        assert names[f"chunks_{strategy}_all"](spark, str(tmp_path)).count() == 205 + 27
    assert names["min_chunks_plan_all"](spark, str(tmp_path)).count() == 2


def _csr(spark, name, sf="/root/testdata/sf0.01"):
    p = graphs.build(spark, sf, name).toPandas()
    return kernels.Csr.of(p["src"].to_numpy(), p["dst"].to_numpy(), p["w"].to_numpy())


@pytest.mark.parametrize("name", ["orderpart", "planted", "links"])
def test_concurrent_chunks_reach_the_baselines_quality(spark, name):
    g = _csr(spark, name)
    base = kernels.propagate(g, np.zeros(len(g.ids), int), 1, 100)
    for chunks, cap in ((16, 3), (4, 2)):
        run = kernels.propagate(g, sweeps.local_chunks(g, chunks, "edge_block", 0), cap, 60, "concurrent")
        assert run.status == "converged" and run.ledger[-1]["q"] >= 0.98 * base.ledger[-1]["q"]


def test_concurrent_engine_converges_and_keeps_lone_vertices(spark):
    e = graphs.build(spark, "/root/testdata/sf0.01", "links")
    v = graphs.vertices(e).union(spark.createDataFrame([(10**9, 0)], "v long, deg long"))
    placed = partition.random(v, 4)
    r = labelprop.run(e, Config(chunks=4, local_cap=2, schedule="concurrent", max_iter=40, measure=True), placed=placed)
    assert r.status == "converged" and r.ledger[-1]["q"] > 0.85
    assert labels_of(r.labels)[10**9] == 10**9 and labelprop.certificate(e, r.labels).first()["violations"] == 0


def test_concurrent_schedule_refuses_what_it_cannot_do(spark):
    e = undirected(spark, CLIQUES)
    c = Config(chunks=2, schedule="concurrent")
    with pytest.raises(ValueError):
        labelprop.run(e, c, hubs=spark.createDataFrame([(0,)], "v long"))
    with pytest.raises(ValueError):
        labelprop.run(e, c, damp=lambda state: state)


@pytest.mark.parametrize("schedule", ["sequential", "concurrent"])
def test_clamped_seeds_stay_and_spread(spark, schedule):
    e = undirected(spark, CLIQUES)
    seeds = spark.createDataFrame([(1, 100), (6, 200)], "v long, label long")
    out = labels_of(labelprop.run(e, Config(2, 2, "vertex_block", schedule, max_iter=20), seeds=seeds, clamp=True).labels)
    assert out[1] == 100 and out[6] == 200 and set(out) == set(range(8))


def test_one_chunk_with_one_pass_is_the_baseline(spark, sf_dir):
    e = graphs.page_links(spark, sf_dir)
    a = labelprop.run(e, Config(1, 1, "edge_block", batches=2, max_iter=2)).labels
    b = labelprop.baseline(e, 2, batches=2).labels
    assert labels_of(a) == labels_of(b)


def test_only_the_visited_chunk_is_rewritten(spark):
    from graphchunk.plans.chunktables import ChunkTables

    rows = spark.createDataFrame([(i, i % 3, i) for i in range(9)], "v long, chunk int, label long")
    t = ChunkTables(rows, "test", total=F.sum("label"))
    before = dict(t.paths)
    seen = t.write(1, t.read([1]).withColumn("label", F.lit(5).cast("long")))
    assert seen["total"] == 15 and t.total("total") == 36 - 12 + 15 and {c for c in before if before[c] != t.paths[c]} == {1}
    assert sorted(r["label"] for r in t.read().collect()) == sorted([0, 3, 6, 5, 5, 5, 2, 5, 8])


def test_volume_gains_are_what_single_moves_save(spark):
    rng = np.random.default_rng(0)
    e = undirected(spark, [tuple(map(int, x)) for x in rng.integers(0, 14, (30, 2))])
    v = graphs.vertices(e)
    placed = partition.random(v, 3).cache()
    chunk = {r["v"]: r["chunk"] for r in placed.collect()}
    ends = [(r["src"], r["dst"]) for r in e.collect()]

    def volume(c):
        return len({(c[a], b) for a, b in ends if c[a] != c[b]})

    assert partition.volume(e, placed) == volume(chunk)
    gains = partition.volume_gains(e, placed).collect()
    assert len(gains) > 10
    for r in gains:
        assert r["n"] == volume(chunk) - volume(chunk | {r["v"]: r["there"]})


def test_explicit_partitions_cut_less_and_stay_balanced(spark):
    e = graphs.planted_customers(spark, "/root/testdata/sf0.01")
    v = graphs.vertices(e)
    blocks = partition.edge_block(v, 5)
    for objective in ("cut", "comm_volume"):
        placed = partition.explicit(e, v, 5, objective=objective, rounds=3)
        loads = [r["load"] for r in partition.report(e, placed).collect()]
        assert max(loads) <= 1.06 * sum(loads) / 5 + 60
        assert partition.volume(e, placed) < partition.volume(e, blocks)
    g = _csr(spark, "planted")
    cut = lambda c: int((c[np.repeat(np.arange(len(g.ids)), g.degree())] != c[g.nbr]).sum())
    assert cut(kernels.explicit_chunks(g, 5)) < cut(sweeps.local_chunks(g, 5, "edge_block", 0))


@pytest.mark.parametrize("mu", [0.05, 0.4])
def test_benchmark_graphs_meet_their_parameters(mu):
    from graphchunk.sources import synth

    e, label = synth._lfr(4000, 15, 400, 2.0, 1.0, mu, (20, 100), 1)
    deg = np.bincount(e.ravel(), minlength=4000)
    assert abs(deg.mean() - 15) < 1.5 and deg.max() > 300 and abs((label[e[:, 0]] != label[e[:, 1]]).mean() - mu) < 0.03


def test_programs_in_one_task_equal_the_engine(spark):
    e = graphs.page_links(spark, "/root/testdata/sf0.001")
    v = graphs.vertices(e)
    p = e.toPandas()
    g = kernels.Csr.of(p["src"].to_numpy(), p["dst"].to_numpy(), p["w"].to_numpy())
    chunk = sweeps.local_chunks(g, 3, "edge_block", 0)
    core = kernels.compute(g, chunk, "kcore", 2, 100)
    assert core.status == "converged"
    assert {r["v"]: r["value"] for r in programs.run(programs.KCore(), e, v, 3, 2, 100, overlap=True).values.collect()} == dict(zip(g.ids.tolist(), core.labels.tolist()))
    rank = kernels.compute(g, chunk, "pagerank", 1, 2).labels
    for r in programs.run(programs.PageRank(), e, v, 3, 1, 2).values.collect():
        assert r["value"] == pytest.approx(rank[np.searchsorted(g.ids, r["v"])], abs=1e-12)


def test_pipeline_follows_a_new_order_and_counts_what_it_brought_in_vain(spark):
    table = spark.range(40).withColumn("chunk", F.col("id") % 4)
    p = overlap.Pipeline(spark, lambda c: table.where(F.col("chunk") == c), None, 4)
    for order in ([0, 1, 2, 3], [2, 0, 3, 1]):
        p.order, p.work = order, lambda at, held, order=order: (order[at], held.count())
        assert p.sweep(True) == [(c, 10) for c in order]
    p.close()
    assert p.wasted == 2 and len(p.controller.trace) == 8


def test_experiments_report(spark):
    sf = "/root/testdata/sf0.001"
    assert {r["partition"] for r in sweeps.partition_iters(spark, sf, ("links",), (0,)).collect()} == set(sweeps.STRATEGIES)
    cores = sweeps.programs_grid(graphs.page_links(spark, sf), "links", "kcore").collect()
    assert len(cores) == 3 and all(r["status"] == "converged" for r in cores)
    reached = sweeps.loose(spark, sf, ("links",)).collect()
    assert all(r["sweeps"] >= 1 for r in reached) and len(reached) >= 6
    assert sweeps.best(sweeps.partition_speed(spark, sf, ("links",), (2,), (1,))).first()["speedup"] > 0


def test_only_a_querys_result_stays(spark):
    from graphchunk.plans import storage

    made = []

    def query(s, d):
        for _ in range(2):
            made.append(storage.materialise(s.range(5).toDF("x"), "part"))
        return made[0].join(made[1], "x").where("x > 2")

    out = storage.tidy(query)(spark, "")
    assert sorted(r["x"] for r in out.collect()) == [3, 4]
    assert storage.exists(spark, out._graphchunk_path) and not any(storage.exists(spark, t._graphchunk_path) for t in made)


def test_salted_joins_equal_plain_ones(spark):
    from graphchunk.plans.skew import salted_join

    rows = spark.range(3000).select(F.when(F.col("id") % 3 == 0, 0).otherwise(F.col("id") % 50).alias("k"), "id")
    table = rows.groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.max("id").alias("top")).where("k <> 7")
    for how in ("inner", "left"):
        got = salted_join(rows, table, ["k"], "n", ["id"], how, salts=8, least=100)
        want = rows.join(table.drop("n"), "k", how)
        assert got.columns == want.columns and got.exceptAll(want).isEmpty() and want.exceptAll(got).isEmpty()
