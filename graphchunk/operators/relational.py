"""General operators around the graph methods: one query each, with the SQL that states the same for DuckDB.

``QUERIES`` maps a name to (Spark function of session and folder, SQL text).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.mix import mix, mix_sql
from ..sources.tables import load

QUERIES: dict[str, tuple] = {}


def query(sql: str):
    def add(f):
        QUERIES["q_" + f.__name__] = (f, sql)
        return f

    return add


def _sales(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return load(s, d, "orders", "o_orderkey", "o_custkey", "o_totalprice"), load(s, d, "customer", "c_custkey", "c_nationkey")


@query("SELECT o_orderkey, o_custkey FROM orders")
def scan_parquet(s, d):
    return load(s, d, "orders", "o_orderkey", "o_custkey")


@query("SELECT o_orderkey AS k, CAST(o_custkey AS VARCHAR) AS c, round(o_totalprice * 2, 2) AS twice FROM orders")
def project(s, d):
    return load(s, d, "orders").select(F.col("o_orderkey").alias("k"), F.col("o_custkey").cast("string").alias("c"), F.round(F.col("o_totalprice") * 2, 2).alias("twice"))


@query("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND (l_linestatus LIKE 'F%' OR l_discount > 0.05) AND l_shipdate IS NOT NULL")
def filter(s, d):
    x = load(s, d, "lineitem")
    return x.where(F.col("l_quantity").between(10, 20) & F.col("l_returnflag").isin("A", "R") & (F.col("l_linestatus").like("F%") | (F.col("l_discount") > 0.05)) & F.col("l_shipdate").isNotNull()).select("l_orderkey", "l_quantity")


JOIN = "SELECT o_orderkey, c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey"


def _joined(s, d, hint):
    o, c = _sales(s, d)
    return o.join(c.hint(hint) if hint else c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_nationkey")


query(JOIN)(type("f", (), {"__name__": "join_hash", "__call__": lambda self, s, d: _joined(s, d, "shuffle_hash")})())
query(JOIN)(type("f", (), {"__name__": "join_merge", "__call__": lambda self, s, d: _joined(s, d, "merge")})())
query(JOIN)(type("f", (), {"__name__": "join_broadcast", "__call__": lambda self, s, d: _joined(s, d, "broadcast")})())


def _outer(s, d, how):
    o, c = _sales(s, d)
    return o.where("o_orderkey % 7 = 0").join(c.where("c_custkey % 3 = 0"), F.col("o_custkey") == F.col("c_custkey"), how).select("o_orderkey", "c_custkey")


for _how in ("left", "right", "full"):
    query(f"SELECT o_orderkey, c_custkey FROM (SELECT * FROM orders WHERE o_orderkey % 7 = 0) {_how.upper()} JOIN (SELECT * FROM customer WHERE c_custkey % 3 = 0) ON o_custkey = c_custkey")(
        type("f", (), {"__name__": f"join_{_how}", "__call__": lambda self, s, d, how=_how: _outer(s, d, how)})()
    )


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
def join_semi(s, d):
    o, c = _sales(s, d)
    return c.join(o.where("o_totalprice > 200000"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
def join_anti(s, d):
    o, c = _sales(s, d)
    return c.join(o.where("o_totalprice > 200000"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("SELECT n_nationkey, r_regionkey FROM nation, region")
def join_cross(s, d):
    return load(s, d, "nation", "n_nationkey").crossJoin(F.broadcast(load(s, d, "region", "r_regionkey")))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_self(s, d):
    n = load(s, d, "nation", "n_nationkey", "n_regionkey")
    return n.alias("a").join(n.alias("b"), (F.col("a.n_regionkey") == F.col("b.n_regionkey")) & (F.col("a.n_nationkey") < F.col("b.n_nationkey"))).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@query("SELECT c_custkey, CAST(c_custkey // 100 AS BIGINT) AS block FROM customer")
def join_range(s, d):
    """Ordinals to block bounds: a bin of the bound's width turns the range into an equality."""
    c = load(s, d, "customer", "c_custkey").withColumn("bin", F.floor(F.col("c_custkey") / 100))
    top = load(s, d, "customer", "c_custkey").agg((F.floor(F.max("c_custkey") / 100) + 1).alias("n"))
    bounds = top.select(F.explode(F.sequence(F.lit(0).cast("long"), "n")).alias("block")).withColumn("low", F.col("block") * 100)
    return c.join(bounds, (F.col("bin") == F.col("block")) & (F.col("c_custkey") >= F.col("low")) & (F.col("c_custkey") < F.col("low") + 100)).select("c_custkey", F.col("block").cast("long").alias("block"))


@query("SELECT event_id, (SELECT max(o_orderkey) FROM orders o WHERE o.o_custkey = e.user_id AND o.o_orderdate = (SELECT max(o_orderdate) FROM orders p WHERE p.o_custkey = e.user_id AND p.o_orderdate <= e.ts)) AS o_orderkey FROM events e")
def join_asof(s, d):
    """The last order of a user at each event: both streams in one window, last order carried forward."""
    e = load(s, d, "events", "event_id", "ts", "user_id").select(F.col("user_id").alias("k"), F.col("ts").alias("t"), F.lit(1).alias("side"), "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    o = load(s, d, "orders", "o_orderkey", "o_custkey", "o_orderdate").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("t"), F.lit(0).alias("side"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    over = Window.partitionBy("k").orderBy("t", "side", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("o_orderkey", F.last("o_orderkey", True).over(over)).where("side = 1").select("event_id", "o_orderkey")


@query("SELECT a.event_id AS x, b.event_id AS y FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id <> b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 SECONDS")
def join_interval(s, d):
    """Events of other users within a minute: minute bins, the own and the next."""
    e = load(s, d, "events", "event_id", "ts", "user_id", "event_type").withColumn("bin", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 60))
    b = e.select(F.col("event_id").alias("y"), F.col("ts").alias("bts"), F.col("user_id").alias("bu"), F.col("event_type").alias("bt"), F.explode(F.array("bin", F.col("bin") - 1)).alias("bbin"))
    on = (F.col("bin") == F.col("bbin")) & (F.col("event_type") == F.col("bt")) & (F.col("user_id") != F.col("bu")) & (F.col("bts") > F.col("ts")) & (F.col("bts") <= F.col("ts") + F.expr("INTERVAL 60 SECONDS"))
    return e.join(b, on).select(F.col("event_id").alias("x"), "y")


@query("SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM customer JOIN orders ON o_custkey = c_custkey) WHERE r <= 2")
def join_lateral(s, d):
    """Top two per key by a ranked window (a lateral join would repeat the inner scan's shuffle)."""
    o, c = _sales(s, d)
    top = o.withColumn("r", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 2")
    return c.join(top, F.col("o_custkey") == F.col("c_custkey")).select("c_custkey", "o_orderkey")


@query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_discount), 6) AS d, min(l_partkey) AS lo, max(l_partkey) AS hi, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY l_returnflag")
def agg_basic(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("q"), F.round(F.avg("l_discount"), 6).alias("d"), F.min("l_partkey").alias("lo"), F.max("l_partkey").alias("hi"), F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@query("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def agg_distinct(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers"))


@query("")
def agg_approx(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_suppkey")).alias("suppliers"))


@query("SELECT o_custkey, arg_max(o_orderkey, o_totalprice) AS top FROM orders GROUP BY 1")
def agg_argmax(s, d):
    return load(s, d, "orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", "o_totalprice").alias("top"))


@query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS p50, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY 1")
def agg_percentile(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("p50"), F.percentile("l_quantity", 0.9).alias("p90"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def grouping_sets(s, d):
    x = load(s, d, "lineitem")
    return x.groupingSets([[x.l_returnflag], [x.l_linestatus], []], x.l_returnflag, x.l_linestatus).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube(s, d):
    return load(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup(s, d):
    return load(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def pivot(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12")
def having(s, d):
    return load(s, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).where("n > 12")


@query("SELECT l_returnflag, round(exp(avg(ln(l_quantity))), 6) AS g, round(sum(l_discount * l_quantity) / sum(l_quantity), 6) AS w FROM lineitem GROUP BY 1")
def geomean(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.exp(F.avg(F.log("l_quantity"))), 6).alias("g"), F.round(F.sum(F.col("l_discount") * F.col("l_quantity")) / F.sum("l_quantity"), 6).alias("w"))


_RANK = "OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)"


@query(f"SELECT o_orderkey, row_number() {_RANK} AS rn, rank() {_RANK} AS rk, dense_rank() {_RANK} AS dr, round(percent_rank() {_RANK}, 6) AS pr, round(cume_dist() {_RANK}, 6) AS cd, ntile(3) {_RANK} AS nt FROM orders")
def win_rank(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
    r = lambda c, n: F.round(c.over(w), 6).alias(n)
    long = lambda c, n: c.over(w).cast("long").alias(n)
    return load(s, d, "orders").select("o_orderkey", long(F.row_number(), "rn"), long(F.rank(), "rk"), long(F.dense_rank(), "dr"), r(F.percent_rank(), "pr"), r(F.cume_dist(), "cd"), long(F.ntile(3), "nt"))


@query(f"SELECT o_orderkey, lag(o_orderkey) {_RANK} AS a, lead(o_orderkey, 2) {_RANK} AS b, first_value(o_orderkey) {_RANK} AS c, nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS e FROM orders")
def win_analytic(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
    all_rows = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("a"), F.lead("o_orderkey", 2).over(w).alias("b"), F.first("o_orderkey").over(w).alias("c"), F.nth_value("o_orderkey", 2).over(all_rows).alias("e"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS t FROM orders")
def win_running(s, d):
    return load(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)), 2).alias("t"))


@query("SELECT o_orderkey, round(avg(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS t FROM orders")
def win_sliding(s, d):
    return load(s, d, "orders").select("o_orderkey", F.round(F.avg("o_totalprice").over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(-2, 0)), 4).alias("t"))


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS n FROM orders")
def win_range(s, d):
    return load(s, d, "orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_orderkey").rangeBetween(-100, 0)).alias("n"))


@query("SELECT o_orderkey, o_custkey FROM orders ORDER BY o_custkey DESC NULLS LAST, o_orderkey LIMIT 50 OFFSET 10")
def sort(s, d):
    return load(s, d, "orders", "o_orderkey", "o_custkey").orderBy(F.desc_nulls_last("o_custkey"), "o_orderkey").offset(10).limit(50)


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk(s, d):
    return load(s, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_orderkey % 2 = 0", "SELECT o_custkey AS k FROM orders WHERE o_orderkey % 3 = 0"


def _ab(s, d):
    o = load(s, d, "orders", "o_orderkey", "o_custkey")
    return o.where("o_orderkey % 2 = 0").select(F.col("o_custkey").alias("k")), o.where("o_orderkey % 3 = 0").select(F.col("o_custkey").alias("k"))


@query(f"{_A} UNION {_B}")
def union(s, d):
    a, b = _ab(s, d)
    return a.unionByName(b).distinct()


@query(f"{_A} INTERSECT ALL {_B}")
def intersect(s, d):
    a, b = _ab(s, d)
    return a.intersectAll(b)


@query(f"{_A} EXCEPT ALL {_B}")
def except_(s, d):
    a, b = _ab(s, d)
    return a.exceptAll(b)


@query("SELECT p_partkey, upper(substr(p_name, 1, 5)) AS a, length(p_name) AS n, replace(p_name, 'a', '_') AS r, concat(p_brand, '/', p_type) AS c, regexp_extract(p_brand, '([0-9]+)', 1) AS digits, levenshtein(p_name, p_brand) AS lev FROM part")
def strings(s, d):
    return load(s, d, "part").select("p_partkey", F.upper(F.substring("p_name", 1, 5)).alias("a"), F.length("p_name").cast("long").alias("n"), F.replace("p_name", F.lit("a"), F.lit("_")).alias("r"), F.concat("p_brand", F.lit("/"), "p_type").alias("c"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("digits"), F.levenshtein("p_name", "p_brand").cast("long").alias("lev"))


@query("SELECT item_id, count(DISTINCT g) AS n FROM (SELECT item_id, array_to_string(w[i : i + 2], ' ') AS g FROM (SELECT item_id, w, unnest(range(1, len(w) - 1)) AS i FROM (SELECT item_id, string_split_regex(lower(text), '\\s+') AS w FROM benchmark))) GROUP BY 1".replace("\\\\", "\\"))
def shingles(s, d):
    w = load(s, d, "benchmark").select("item_id", F.split(F.lower("text"), r"\s+").alias("w")).where(F.size("w") >= 3)
    g = F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.concat_ws(" ", F.slice("w", i, 3)))
    return w.select("item_id", F.size(F.array_distinct(g)).cast("long").alias("n"))


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract(url, 'utm_source=([a-z]+)', 1) AS source FROM pages")
def url_host(s, d):
    return load(s, d, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("url", "utm_source=([a-z]+)", 1).alias("source"))


@query("SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS m, date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS days, year(o_orderdate) AS y, CAST(o_orderdate AS DATE) + 7 AS week_on FROM orders")
def dates(s, d):
    t = F.col("o_orderdate")
    return load(s, d, "orders").select("o_orderkey", F.date_trunc("month", t).cast("timestamp_ntz").alias("m"), F.datediff(t.cast("date"), F.lit("1995-01-01").cast("date")).cast("long").alias("days"), F.year(t).cast("long").alias("y"), F.date_add(t.cast("date"), 7).alias("week_on"))


@query("SELECT o_orderkey, round(sqrt(o_totalprice), 6) AS r, round(ln(o_totalprice), 6) AS l, floor(o_totalprice / 1000)::BIGINT AS f, o_custkey & 7 AS b, round(power(o_totalprice, 0.25), 6) AS p FROM orders")
def math(s, d):
    p = F.col("o_totalprice")
    return load(s, d, "orders").select("o_orderkey", F.round(F.sqrt(p), 6).alias("r"), F.round(F.log(p), 6).alias("l"), F.floor(p / 1000).alias("f"), F.col("o_custkey").bitwiseAND(7).alias("b"), F.round(F.pow(p, F.lit(0.25)), 6).alias("p"))


@query(f"SELECT o_orderkey, {mix_sql('o_orderkey', 'o_custkey')} AS h FROM orders")
def mix_hash(s, d):
    return load(s, d, "orders").select("o_orderkey", mix(F.col("o_orderkey"), F.col("o_custkey")).alias("h"))


@query("SELECT o_custkey, len(k) AS n, k[1] AS first, list_sum(k)::BIGINT AS total, list_contains(k, 7) AS has7 FROM (SELECT o_custkey, list_sort(list(o_orderkey)) AS k FROM orders GROUP BY 1)")
def arrays(s, d):
    g = load(s, d, "orders").groupBy("o_custkey").agg(F.sort_array(F.collect_list("o_orderkey")).alias("k"))
    return g.select("o_custkey", F.size("k").cast("long").alias("n"), F.element_at("k", 1).alias("first"), F.aggregate("k", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_contains("k", 7).alias("has7"))


@query("SELECT vec_id, round(list_inner_product(e, z) / sqrt(list_inner_product(e, e) * list_inner_product(z, z)), 5) AS c FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings), (SELECT embedding::DOUBLE[] AS z FROM embeddings WHERE vec_id = 0)")
def cosine(s, d):
    e = load(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    z = e.where("vec_id = 0").select(F.col("e").alias("z"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda a, b: a * b), F.lit(0.0), lambda a, b: a + b)
    return e.crossJoin(F.broadcast(z)).select("vec_id", F.round(dot("e", "z") / F.sqrt(dot("e", "e") * dot("z", "z")), 5).alias("c"))


@query("SELECT l_orderkey, count(*) AS n, max(q)::DOUBLE AS hi FROM (SELECT l_orderkey, l_linenumber, max(l_quantity) AS q FROM lineitem GROUP BY 1, 2) GROUP BY 1")
def maps(s, d):
    one = load(s, d, "lineitem").groupBy("l_orderkey", "l_linenumber").agg(F.max("l_quantity").alias("q"))
    m = one.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("l_linenumber", "q"))).alias("m"))
    return m.select("l_orderkey", F.size(F.map_keys("m")).cast("long").alias("n"), F.array_max(F.map_values("m")).alias("hi"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")
def json(s, d):
    return load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").alias("k"))


@query("SELECT o_orderkey, CASE WHEN o_totalprice > 200000 THEN 'high' WHEN o_totalprice > 100000 THEN 'mid' ELSE 'low' END AS c, nullif(o_orderstatus, 'F') AS s, greatest(o_orderkey, o_custkey) AS g FROM orders")
def conditional(s, d):
    p = F.col("o_totalprice")
    return load(s, d, "orders").select("o_orderkey", F.when(p > 200000, "high").when(p > 100000, "mid").otherwise("low").alias("c"), F.nullif("o_orderstatus", F.lit("F")).alias("s"), F.greatest("o_orderkey", "o_custkey").alias("g"))


@query("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders p WHERE p.o_custkey = o.o_custkey) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_nationkey < 5)")
def subquery(s, d):
    load(s, d, "orders").createOrReplaceTempView("gc_orders")
    load(s, d, "customer").createOrReplaceTempView("gc_customer")
    return s.sql("SELECT o_orderkey FROM gc_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM gc_orders p WHERE p.o_custkey = o.o_custkey) AND o_custkey IN (SELECT c_custkey FROM gc_customer WHERE c_nationkey < 5)")


@query(f"SELECT c_custkey FROM customer WHERE {mix_sql('c_custkey', '5')} % 10 = 0")
def sample_hash(s, d):
    return load(s, d, "customer", "c_custkey").where(mix(F.col("c_custkey"), F.lit(5)) % 10 == 0)


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling(s, d):
    e = load(s, d, "events")
    return e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("SELECT time_bucket(INTERVAL 30 MINUTES, ts) - k * INTERVAL 30 MINUTES AS start, count(*) AS n FROM events, range(2) t(k) GROUP BY ALL")
def sliding(s, d):
    e = load(s, d, "events")
    return e.groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(gap) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOURS THEN 1 ELSE 0 END AS gap FROM events)) GROUP BY user_id, g")
def session(s, d):
    e = load(s, d, "events")
    return e.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query(f"SELECT c_custkey, {mix_sql('c_custkey', '9')} AS h FROM customer")
def udf(s, d):
    from ..functions.udfs import mix_udf

    return load(s, d, "customer", "c_custkey").select("c_custkey", mix_udf(F.col("c_custkey"), F.lit(9).cast("long")).alias("h"))


@query("SELECT c_nationkey, round(-sum(p * ln(p)), 6) AS entropy FROM (SELECT c_nationkey, count(*) / sum(count(*)) OVER (PARTITION BY c_nationkey) AS p FROM customer GROUP BY c_nationkey, c_mktsegment) GROUP BY 1")
def udaf(s, d):
    from ..functions.udfs import entropy_udaf

    return load(s, d, "customer").groupBy("c_nationkey").agg(F.round(entropy_udaf("c_mktsegment"), 6).alias("entropy"))
