"""Graphs built from the input tables.

Every builder returns undirected simple graphs as rows (src, dst, w) in both directions, distinct and without loops.  Two-sided
graphs number their sides 2 k and 2 k + 1.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.mix import P
from ..operators.nearest import nearest
from ..operators.ordinals import with_prefix
from .tables import load


def symmetrise(pairs: DataFrame, weight: str | None = None) -> DataFrame:
    """Both directions of (a, b) pairs, null ends and loops dropped; repeated pairs are one edge (weights add up)."""
    ok = pairs.where("a is not null and b is not null and a <> b")
    w = F.col(weight).cast("double") if weight else F.lit(1.0)
    one = ok.select(F.least("a", "b").cast("long").alias("a"), F.greatest("a", "b").cast("long").alias("b"), w.alias("w"))
    one = one.groupBy("a", "b").agg(F.sum("w").alias("w")) if weight else one.distinct()
    return one.select(F.explode(F.array(F.struct(F.col("a").alias("src"), F.col("b").alias("dst"), "w"), F.struct(F.col("b").alias("src"), F.col("a").alias("dst"), "w"))).alias("e")).select("e.*")


def vertices(edges: DataFrame) -> DataFrame:
    """(v, deg) of every vertex that has an edge."""
    return edges.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("deg"))


def two_sided(pairs: DataFrame) -> DataFrame:
    """Pairs of keys (a, b) of two different sides."""
    return symmetrise(pairs.where("a is not null and b is not null").select((2 * F.col("a")).alias("a"), (2 * F.col("b") + 1).alias("b")))


def _words(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}]+"))).alias("word")).where(F.length("word") >= 2)


def document_words(spark: SparkSession, sf_dir: str, least: int = 1, most: int | None = None) -> DataFrame:
    """Document - word pairs; ``least`` and ``most`` bound the number of documents of a word."""
    pairs = _words(load(spark, sf_dir, "documents", "doc_id", "text"))
    df = pairs.groupBy("word").agg(F.count(F.lit(1)).alias("df"))
    ids = with_prefix(df.select("word"), ["word"], name="word_id")
    chosen = df.where(F.col("df") >= least) if most is None else df.where(F.col("df").between(least, most))
    named = ids.join(chosen.select("word"), "word", "left_semi")
    return two_sided(pairs.join(named, "word").select(F.col("doc_id").alias("a"), F.col("word_id").alias("b")))


def shared_lines(spark: SparkSession, sf_dir: str, least_chars: int = 20) -> DataFrame:
    """Documents that share a trimmed line, whatever the number of documents that hold it."""
    lines = load(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("l"))
    lines = lines.select("doc_id", F.trim("l").alias("l")).where(F.length("l") >= least_chars).distinct()
    pairs = lines.select("l", F.col("doc_id").alias("a")).join(lines.select("l", F.col("doc_id").alias("b")), "l").where("a < b").select("a", "b")
    return symmetrise(pairs)


def _hrefs(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("href"))
    return found.distinct()


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Page - link target."""
    pairs = _hrefs(spark, sf_dir)
    ids = with_prefix(pairs.select("href").distinct(), ["href"], name="b", partitions=16)
    return two_sided(pairs.join(ids, "href").select(F.col("page_id").alias("a"), "b"))


def host_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Host - link target."""
    pairs = _hrefs(spark, sf_dir).select("host", "href").distinct()
    hosts = with_prefix(pairs.select("host").distinct(), ["host"], name="a", partitions=16)
    ids = with_prefix(pairs.select("href").distinct(), ["href"], name="b", partitions=16)
    return two_sided(pairs.join(ids, "href").join(hosts, "host").select("a", "b"))


def parts_together(spark: SparkSession, sf_dir: str, orders: int = 1) -> DataFrame:
    """Parts that stand together in at least ``orders`` orders."""
    items = load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").distinct()
    pairs = items.select("l_orderkey", F.col("l_partkey").alias("a")).join(items.select("l_orderkey", F.col("l_partkey").alias("b")), "l_orderkey").where("a < b")
    return symmetrise(pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= orders))


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_suppkey").join(load(spark, sf_dir, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))


def customer_suppliers(spark, sf_dir):
    return two_sided(_sales(spark, sf_dir).select(F.col("o_custkey").alias("a"), F.col("l_suppkey").alias("b")))


def customer_parts(spark, sf_dir):
    return two_sided(_sales(spark, sf_dir).select(F.col("o_custkey").alias("a"), F.col("l_partkey").alias("b")))


def part_suppliers(spark, sf_dir):
    return two_sided(load(spark, sf_dir, "lineitem", "l_partkey", "l_suppkey").select(F.col("l_partkey").alias("a"), F.col("l_suppkey").alias("b")))


def order_parts(spark, sf_dir):
    return two_sided(load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").select(F.col("l_orderkey").alias("a"), F.col("l_partkey").alias("b")))


def nation_trade(spark, sf_dir):
    """Nations weighted by the number of line items that one's customers buy from the other's suppliers."""
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    s = load(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    sales = _sales(spark, sf_dir).groupBy("o_custkey", "l_suppkey").agg(F.count(F.lit(1)).alias("n"))
    j = sales.join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return symmetrise(j.groupBy(F.col("c_nationkey").alias("a"), F.col("s_nationkey").alias("b")).agg(F.sum("n").alias("w")), "w")


def nearest_vectors(spark, sf_dir, k: int = 10, mutual: bool = False) -> DataFrame:
    """Union (or mutual pairs) of each vector's k nearest by cosine, ties to the smaller id; vectors meet in blocks."""
    top = nearest(load(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding", k)
    if mutual:
        top = top.join(top.select(F.col("b").alias("a"), F.col("a").alias("b")), ["a", "b"], "left_semi")
    return symmetrise(top)


def consecutive_users(spark, sf_dir):
    """Users of events that follow one another within a day."""
    e = load(spark, sf_dir, "events", "event_id", "ts", "user_id").withColumn("day", F.to_date("ts"))
    over = Window.partitionBy("day").orderBy("ts", "event_id")
    return symmetrise(e.select(F.col("user_id").alias("a"), F.lag("user_id").over(over).alias("b")))


def user_keys(spark, sf_dir):
    """User - (event type, key of props)."""
    e = load(spark, sf_dir, "events", "user_id", "event_type", "props").select("user_id", F.concat_ws("|", "event_type", F.get_json_object("props", "$.k")).alias("key")).distinct()
    ids = with_prefix(e.select("key").distinct(), ["key"], name="b", partitions=8)
    return two_sided(e.join(ids, "key").select(F.col("user_id").alias("a"), "b"))


def turn_paths(spark, sf_dir):
    """Turns of a conversation, each with the next."""
    t = load(spark, sf_dir, "conversations", "conv_id", "turn")
    node = F.col("conv_id") * 100 + F.col("turn")
    return symmetrise(t.select(node.alias("a"), F.lead(node).over(Window.partitionBy("conv_id").orderBy("turn")).alias("b")))


def benchmark_overlap(spark, sf_dir, width: int = 8):
    """Document - benchmark item that share a run of ``width`` words."""
    def grams(df: DataFrame, key: str) -> DataFrame:
        w = F.filter(F.split(F.lower("text"), r"[^\p{L}]+"), lambda x: x != "")
        runs = F.transform(F.sequence(F.lit(1), F.size("w") - width + 1), lambda i: F.concat_ws(" ", F.slice("w", i, width)))
        return df.select(F.col(key).alias("k"), w.alias("w")).where(F.size("w") >= width).select("k", F.explode(F.array_distinct(runs)).alias("g"))

    d = grams(load(spark, sf_dir, "documents", "doc_id", "text"), "doc_id").select(F.col("k").alias("a"), "g")
    b = grams(load(spark, sf_dir, "benchmark", "item_id", "text"), "item_id").select(F.col("k").alias("b"), "g")
    return two_sided(d.join(b, "g").select("a", "b"))


def planted_customers(spark, sf_dir, mu: float = 0.25, stubs: int = 12) -> DataFrame:
    """Planted partition over customers: 12 stubs each, a share 1 - mu of them inside the customer's nation."""
    c = load(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    order = Window.partitionBy("c_nationkey").orderBy("c_custkey")
    inside = c.select("c_nationkey", F.col("c_custkey").alias("member"), (F.row_number().over(order) - 1).alias("at"))
    sizes = inside.groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("size"))
    everyone = with_prefix(c.select(F.col("c_custkey").alias("other")), ["other"], name="pos", partitions=16)
    n = c.agg(F.count(F.lit(1)).alias("n"))
    long = lambda x: F.lit(x).cast("long")
    drawn = c.withColumn("stub", F.explode(F.sequence(long(0), long(stubs - 1))))
    h = (F.col("c_custkey") * long(7919) + F.col("stub") * long(104729) + long(12345)) % long(1000003) * long(48271) % long(P)
    drawn = drawn.withColumn("h", h).join(F.broadcast(sizes), "c_nationkey").crossJoin(F.broadcast(n))
    local = F.col("h") % 100 < round(100 * (1 - mu))
    part = F.floor(F.col("h") / 100).cast("long")
    near = drawn.where(local).withColumn("at", part % F.col("size")).join(inside, ["c_nationkey", "at"]).select(F.col("c_custkey").alias("a"), F.col("member").alias("b"))
    far = drawn.where(~local).withColumn("pos", part % F.col("n")).join(everyone, "pos").select(F.col("c_custkey").alias("a"), F.col("other").alias("b"))
    return symmetrise(near.union(far))


GRAPHS = {
    "planted": planted_customers,
    "docword": lambda s, d: document_words(s, d, 2, 200),
    "docword_all": document_words,
    "sharedline": shared_lines,
    "links": page_links,
    "hosts": host_links,
    "copart": parts_together,
    "copart2": lambda s, d: parts_together(s, d, 2),
    "custsupp": customer_suppliers,
    "custpart": customer_parts,
    "partsupp": part_suppliers,
    "orderpart": order_parts,
    "nations": nation_trade,
    "knn": nearest_vectors,
    "users": consecutive_users,
    "userkey": user_keys,
    "turns": turn_paths,
    "bench": benchmark_overlap,
}


def build(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return GRAPHS[name](spark, sf_dir)
