"""The relational surface around the graphs, one query per operator. REGISTRY: name -> (query, SQL)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeworks.plans.oracles import EDGES
from edgeworks.plans.session import table
from edgeworks.sources import graphs

REGISTRY: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}
PARTS = EDGES["parts"]


def operator(sql: str | None):
    def add(f):
        REGISTRY[f"rel_{f.__name__}"] = (f, sql)
        return f

    return add


@operator("SELECT l_orderkey AS src, l_partkey AS dst, l_quantity AS w FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_quantity BETWEEN 10 AND 20")
def filter_projection(spark, d):
    """Filter and projection reach the scan."""
    return table(spark, d, "lineitem").filter((F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp")) & F.col("l_quantity").between(10, 20)).select(
        F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"), F.col("l_quantity").alias("w"))


@operator(f"WITH e AS ({PARTS}) SELECT src, dst FROM e WHERE src IN (SELECT p_partkey FROM part WHERE p_size < 20) AND dst IN (SELECT p_partkey FROM part WHERE p_size < 20)")
def induced(spark, d):
    """Subgraph on a vertex set: two semi joins."""
    keep = table(spark, d, "part", "p_partkey", "p_size").filter("p_size < 20").select(F.col("p_partkey").alias("id"))
    e = graphs.parts(spark, d)
    return e.join(keep, F.col("src") == F.col("id"), "left_semi").join(keep, F.col("dst") == F.col("id"), "left_semi").select("src", "dst")


@operator("SELECT n_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def broadcast_join(spark, d):
    """Nations are 25 rows by their kind."""
    return table(spark, d, "customer", "c_nationkey").join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("customers"))


@operator("SELECT o_orderstatus, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderstatus")
def hash_join(spark, d):
    o = table(spark, d, "orders", "o_orderkey", "o_orderstatus")
    return table(spark, d, "lineitem", "l_orderkey", "l_linenumber").join(o.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderstatus").agg(F.sum("l_linenumber").alias("lines"))


@operator("SELECT l_orderkey, count(*) AS n, max(o_custkey) AS cust FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey")
def smj(spark, d):
    """One exchange on the key serves the join and the aggregate."""
    o = table(spark, d, "orders", "o_orderkey", "o_custkey")
    return table(spark, d, "lineitem", "l_orderkey").hint("merge").join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("n"), F.max("o_custkey").alias("cust"))


@operator("""WITH g AS (SELECT user_id, count(*) AS deg FROM events GROUP BY user_id) SELECT a.user_id AS u, b.user_id AS v FROM g a JOIN g b ON a.deg > b.deg AND a.user_id < b.user_id""")
def theta_join(spark, d):
    """Pairs by inequality: by nature as large as its answer."""
    g = table(spark, d, "events", "user_id").groupBy("user_id").agg(F.count(F.lit(1)).alias("deg"))
    a, b = g.alias("a"), g.alias("b")
    return a.join(b, (F.col("a.deg") > F.col("b.deg")) & (F.col("a.user_id") < F.col("b.user_id"))).select(F.col("a.user_id").alias("u"), F.col("b.user_id").alias("v"))


@operator("SELECT a.r_regionkey AS row_id, b.r_regionkey AS col_id FROM region a CROSS JOIN region b")
def cross(spark, d):
    r = table(spark, d, "region", "r_regionkey")
    return r.select(F.col("r_regionkey").alias("row_id")).crossJoin(r.select(F.col("r_regionkey").alias("col_id")))


@operator("SELECT o_orderkey, b.node FROM orders JOIN (VALUES (0, 0.0, 50000.0), (1, 50000.0, 150000.0), (2, 150000.0, 300000.0), (3, 300000.0, NULL)) b(node, lo, hi) ON o_totalprice >= b.lo AND (b.hi IS NULL OR o_totalprice < b.hi)")
def range_join_open(spark, d):
    """The last range has no end, so no order is left out."""
    bounds = spark.createDataFrame([(0, 0.0, 50000.0), (1, 50000.0, 150000.0), (2, 150000.0, 300000.0), (3, 300000.0, None)], "node int, lo double, hi double")
    return table(spark, d, "orders", "o_orderkey", "o_totalprice").join(F.broadcast(bounds), (F.col("o_totalprice") >= F.col("lo")) & (F.col("hi").isNull() | (F.col("o_totalprice") < F.col("hi")))).select("o_orderkey", "node")


@operator("""SELECT e.event_id, max_by(p.event_id, (p.ts, p.event_id)) AS prior FROM events e JOIN events p ON p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts, p.event_id) < (e.ts, e.event_id) GROUP BY e.event_id""")
def asof_join(spark, d):
    """Each event's last earlier purchase of the user: a union in time order and the last value, no pairs."""
    ev = table(spark, d, "events", "event_id", "ts", "user_id", "event_type")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    prior = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(before)
    return ev.select("event_id", prior.alias("prior")).filter("prior is not null")


@operator("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def interval_join(spark, d):
    """Events of one user within an hour: equal on user and hour bucket, or the next, then exact."""
    ev = table(spark, d, "events", "event_id", "ts", "user_id").withColumn("hour", F.expr("timestampdiff(HOUR, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)"))
    a = ev.withColumn("hour", F.explode(F.array(F.col("hour"), F.col("hour") + 1))).alias("a")
    b = ev.alias("b")
    near = (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("interval 1 hour"))
    return a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.hour") == F.col("b.hour")) & near).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))


@operator("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def semi(spark, d):
    return table(spark, d, "documents", "doc_id").join(table(spark, d, "labels", "doc_id"), "doc_id", "left_semi")


@operator("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL)")
def anti(spark, d):
    return table(spark, d, "documents", "doc_id").join(table(spark, d, "labels", "doc_id"), "doc_id", "left_anti")


@operator(f"""WITH e AS ({PARTS}), o AS (SELECT src AS id, count(*) AS outs FROM e GROUP BY src), i AS (SELECT dst AS id, count(*) AS ins FROM e GROUP BY dst) SELECT id, outs, ins FROM o FULL JOIN i USING (id)""")
def full_outer(spark, d):
    e = graphs.parts(spark, d)
    return e.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("outs")).join(e.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("ins")), "id", "full_outer")


@operator("SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > 200000")
def left_outer(spark, d):
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_totalprice").filter("o_totalprice > 200000")
    return table(spark, d, "customer", "c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", "o_orderkey")


def _hops(first: DataFrame, e: DataFrame) -> DataFrame:
    a, b = first.alias("a"), e.alias("b")
    return a.join(b, F.col("a.dst") == F.col("b.src")).groupBy(F.col("a.src").alias("src"), F.col("b.dst").alias("dst")).agg(F.count(F.lit(1)).alias("ways"))


@operator(f"WITH e AS ({PARTS}) SELECT a.src, b.dst, count(*) AS ways FROM e a JOIN e b ON a.dst = b.src GROUP BY 1, 2")
def two_hop_all(spark, d):
    """From every vertex."""
    e = graphs.parts(spark, d)
    return _hops(e, e)


@operator("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag) * 2 + grouping(l_linestatus) AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube(spark, d):
    return table(spark, d, "lineitem", "l_returnflag", "l_linestatus").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("g"))


@operator("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
def rollup(spark, d):
    return table(spark, d, "orders", "o_orderstatus", "o_orderpriority").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@operator("SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def grouping_sets(spark, d):
    return table(spark, d, "documents", "lang", "source").groupingSets([[F.col("lang")], [F.col("source")], []], "lang", "source").agg(F.count(F.lit(1)).alias("n"))


@operator("SELECT o_custkey, o_orderkey, CAST(r AS INTEGER) AS r FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_per_group(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, d, "orders", "o_custkey", "o_orderkey", "o_totalprice").withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_custkey", "o_orderkey", "r")


@operator("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def topk(spark, d):
    return table(spark, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10)


@operator(f"WITH e AS ({PARTS}), u AS ({EDGES['buyers']}) SELECT src, dst FROM e UNION SELECT src, dst FROM u")
def union(spark, d):
    return graphs.parts(spark, d).select("src", "dst").unionByName(graphs.buyers(spark, d).select("src", "dst")).distinct()


@operator(f"WITH e AS ({PARTS}) SELECT src, dst FROM e INTERSECT SELECT dst, src FROM e")
def intersect(spark, d):
    """Reciprocal edges."""
    e = graphs.parts(spark, d)
    return e.select("src", "dst").intersect(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@operator(f"WITH e AS ({PARTS}) SELECT src, dst FROM e EXCEPT SELECT dst, src FROM e")
def except_(spark, d):
    e = graphs.parts(spark, d)
    return e.select("src", "dst").subtract(e.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


@operator("SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def except_all(spark, d):
    return table(spark, d, "orders").select(F.col("o_custkey").alias("k")).exceptAll(table(spark, d, "customer").select(F.col("c_custkey").alias("k")))


@operator("SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def json_props(spark, d):
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, d, "events", "event_type", "props").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(k).alias("k"))


@operator(f"WITH e AS ({PARTS}) SELECT src, string_agg(CAST(dst * 2 AS VARCHAR), ',' ORDER BY dst) FILTER (WHERE dst % 2 = 0) AS even, max(dst) - min(dst) AS spread, CAST(sum(dst) AS BIGINT) AS total FROM e GROUP BY src")
def map_array(spark, d):
    """Arrays by function: filter, transform, aggregate, element_at."""
    g = graphs.parts(spark, d).groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("x"))
    even = F.array_join(F.transform(F.filter("x", lambda v: v % 2 == 0), lambda v: (v * 2).cast("string")), ",")
    return g.select("src", F.when(even != "", even).alias("even"), (F.element_at("x", -1) - F.element_at("x", 1)).alias("spread"), F.aggregate("x", F.lit(0).cast("long"), lambda a, v: a + v).alias("total"))


@operator("SELECT lang, count(*) FILTER (WHERE source = 'src0') AS src0, count(*) FILTER (WHERE source = 'src1') AS src1 FROM documents GROUP BY lang")
def pivot(spark, d):
    return table(spark, d, "documents", "lang", "source").groupBy("lang").pivot("source", ["src0", "src1"]).agg(F.count(F.lit(1))).na.fill(0)


@operator("SELECT s_suppkey AS id, 'nation' AS what, CAST(s_nationkey AS BIGINT) AS value FROM supplier UNION ALL SELECT s_suppkey, 'cents', CAST(floor(s_acctbal * 100 + 0.5) AS BIGINT) FROM supplier")
def unpivot(spark, d):
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_nationkey").cast("long").alias("nation"), F.floor(F.col("s_acctbal") * 100 + 0.5).alias("cents"))
    return s.unpivot("id", ["nation", "cents"], "what", "value")


@operator("""SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS day, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 1 PRECEDING) AS two FROM events""")
def window_frames(spark, d):
    ev = table(spark, d, "events", "event_id", "ts", "user_id").withColumn("us", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)"))
    day = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    two = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, -1)
    return ev.select("event_id", F.count(F.lit(1)).over(day).alias("day"), F.count(F.lit(1)).over(two).alias("two"))


@operator("""SELECT p_partkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS INTEGER) AS q FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)""")
def ranking(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return table(spark, d, "part", "p_partkey", "p_brand", "p_size").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("q"))


@operator("SELECT o_orderstatus, quantile_disc(o_orderkey, 0.5) AS mid, min(o_orderkey) AS lo, max_by(o_orderkey, o_custkey * 100000000 + o_orderkey) AS last FROM orders GROUP BY o_orderstatus")
def percentile(spark, d):
    o = table(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderstatus")
    return o.groupBy("o_orderstatus").agg(F.expr("percentile_disc(0.5) within group (order by o_orderkey)").cast("long").alias("mid"), F.min("o_orderkey").alias("lo"), F.max_by("o_orderkey", F.col("o_custkey") * 100000000 + F.col("o_orderkey")).alias("last"))


@operator("SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (WHERE event_type = 'purchase') AS bought FROM events GROUP BY user_id")
def distinct_aggs(spark, d):
    return table(spark, d, "events", "user_id", "event_type").groupBy("user_id").agg(F.count_distinct("event_type").alias("kinds"), F.count_if(F.col("event_type") == "purchase").alias("bought"))


@operator(None)
def approximate(spark, d):
    """Sketches: distinct counts and quantiles within their stated error."""
    return table(spark, d, "lineitem", "l_partkey", "l_quantity", "l_returnflag").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5, 1000).alias("mid"))


@operator("SELECT n_name, (SELECT count(*) FROM customer c WHERE c.c_nationkey = n.n_nationkey) AS customers FROM nation n WHERE EXISTS (SELECT 1 FROM supplier s WHERE s.s_nationkey = n.n_nationkey)")
def subqueries(spark, d):
    """Correlated subqueries in SQL; Catalyst turns them into joins."""
    for name in ("nation", "customer", "supplier"):
        table(spark, d, name).createOrReplaceTempView(f"sub_{name}")
    return spark.sql("SELECT n_name, (SELECT count(*) FROM sub_customer c WHERE c.c_nationkey = n.n_nationkey) AS customers FROM sub_nation n WHERE EXISTS (SELECT 1 FROM sub_supplier s WHERE s.s_nationkey = n.n_nationkey)")


@operator(f"WITH RECURSIVE e AS ({EDGES['regions']}), r(id, depth) AS (SELECT CAST(0 AS BIGINT), 0 UNION SELECT dst, depth + 1 FROM r JOIN e ON src = id WHERE depth < 2) SELECT DISTINCT id, depth FROM r")
def recursive_bfs(spark, d):
    """A bounded search as a recursive common table: a cross-check, capped by the engine's level limit."""
    graphs.regions(spark, d).createOrReplaceTempView("recursive_edges")
    return spark.sql("WITH RECURSIVE r(id, depth) AS (SELECT 0L, 0 UNION ALL SELECT dst, depth + 1 FROM r JOIN recursive_edges ON src = id WHERE depth < 2) SELECT DISTINCT id, depth FROM r")


@operator("SELECT role, nxt, count(*) AS n FROM (SELECT role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL GROUP BY role, nxt")
def role_transitions(spark, d):
    w = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, d, "conversations", "conv_id", "turn", "role").select("role", F.lead("role").over(w).alias("nxt")).filter("nxt is not null").groupBy("role", "nxt").agg(F.count(F.lit(1)).alias("n"))


@operator("SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, length(url) AS n, upper(substring(url, 1, 5)) AS head FROM pages")
def strings(spark, d):
    return table(spark, d, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.char_length("url").cast("long").alias("n"), F.upper(F.substring("url", 1, 5)).alias("head"))


@operator("SELECT date_trunc('month', ts) AS month, count(*) AS n, min(extract(dow FROM ts)) AS dow FROM events GROUP BY 1")
def dates(spark, d):
    ev = table(spark, d, "events", "ts")
    return ev.groupBy(F.date_trunc("month", "ts").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.min(F.dayofweek("ts").cast("long") - 1).alias("dow"))


@operator(None)
def stratified_sample(spark, d):
    """A seeded sample by return flag, for tuning on a part of the edges."""
    li = table(spark, d, "lineitem", "l_orderkey", "l_returnflag")
    return li.sampleBy("l_returnflag", {"A": 0.1, "N": 0.05, "R": 0.1}, 7).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))
