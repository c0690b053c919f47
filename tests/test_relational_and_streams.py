"""Plans, sinks and streams."""

from pyspark.sql import functions as F

from graphchunk.sources import edgelists, graphs
from graphchunk.streaming import streams


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_two_columns_only(spark, sf_dir):
    from graphchunk.operators.relational import QUERIES

    plan = plan_of(QUERIES["q_scan_parquet"][0](spark, sf_dir))
    assert "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in plan


def test_edge_list_round_trip(spark, sf_dir, tmp_path):
    e = graphs.page_links(spark, sf_dir)
    for kind in edgelists.FORMATS:
        path = f"file://{tmp_path}/{kind}"
        edgelists.write(e, path, kind)
        back = edgelists.read(spark, path, kind)
        assert back.exceptAll(e).count() == 0 and back.count() == e.count()


def test_csr_round_trip(spark, sf_dir, tmp_path):
    e = graphs.page_links(spark, sf_dir)
    edgelists.write_rows(e, f"file://{tmp_path}/rows")
    assert edgelists.read_rows(spark, f"file://{tmp_path}/rows").exceptAll(e).count() == 0


def test_streamed_counts_equal_batch(spark, sf_dir, tmp_path):
    src = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    src.repartition(3).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(src.schema).parquet(f"{tmp_path}/in")
    streams.run_once(streams.tumbling_counts(stream, "1 hour", None), "gc_counts", "complete", f"{tmp_path}/cp")
    want = src.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").count().count()
    assert spark.table("gc_counts").count() == want


def test_streamed_labels_follow_new_edges(spark, tmp_path):
    pairs = [[(0, 1), (1, 2), (0, 2)], [(5, 6), (6, 7), (5, 7)]]
    for i, p in enumerate(pairs):
        graphs.symmetrise(spark.createDataFrame(p, "a long, b long")).coalesce(1).write.parquet(f"{tmp_path}/in/b{i}")
    schema = "src long, dst long, w double"
    stream = spark.readStream.schema(schema).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    store = streams.LabelStore(spark, f"{tmp_path}/store")
    store.follow(stream, f"{tmp_path}/cp")
    got = {r["v"]: r["label"] for r in store.labels().collect()}
    assert len({got[v] for v in (0, 1, 2)}) == 1 and len({got[v] for v in (5, 6, 7)}) == 1 and got[0] != got[5]


def test_state_of_users_over_a_stream(spark, sf_dir, tmp_path):
    src = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", "event_id")
    src.repartition(2).write.parquet(f"{tmp_path}/in")
    stream = spark.readStream.schema(src.schema).parquet(f"{tmp_path}/in")
    streams.run_once(streams.running_degree(stream), "gc_degree", "update", f"{tmp_path}/cp")
    got = {r["user_id"]: r["n"] for r in spark.table("gc_degree").groupBy("user_id").agg(F.max("n").alias("n")).collect()}
    want = {r["user_id"]: r["count"] for r in src.groupBy("user_id").count().collect()}
    assert got == want
