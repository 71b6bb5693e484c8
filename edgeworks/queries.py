"""One query for each method, variant, baseline, measure and workload, with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.operators import algorithms as alg
from edgeworks.operators import layouts, placement, relational
from edgeworks.operators.config import PRESETS, Config, preset
from edgeworks.plans import advisor, measures, oracles, workloads
from edgeworks.plans.session import reliable, table
from edgeworks.sources import graphs
from edgeworks.streaming import events as streams
from edgeworks.functions import udfs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


KEPT: dict[tuple[str, str], tuple[DataFrame, int]] | None = None  # graphs that stay loaded between queries, if a caller wants that


def load(spark: SparkSession, d: str, name: str) -> tuple[DataFrame, int]:
    """A graph's edges, materialised once, and its number of vertices."""
    if KEPT is not None:
        if (d, name) not in KEPT:
            KEPT[d, name] = _load(spark, d, name)
        return KEPT[d, name]
    return _load(spark, d, name)


def _load(spark: SparkSession, d: str, name: str) -> tuple[DataFrame, int]:
    made = getattr(graphs, name)(spark, d)
    edges = reliable(made[0] if isinstance(made, tuple) else made)
    return edges, graphs.size_of(edges)


# Traversals and whole-graph algorithms under every layout, flow, synchronisation and placement.

def _bfs(graph: str, config: Config) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        return alg.bfs(edges, n, graphs.busiest(edges), config).result
    return run


EARLY = {"sorted_lists": True, "early_stop": True}
for _name, _graph, _config in [
    ("bfs_edge_array", "word", PRESETS["edge_array"]),
    ("bfs_adj_push", "word", Config()),
    ("bfs_adj_pull", "parts", Config(flow="pull", sync="owned")),
    ("bfs_adj_pull_early_stop", "word", Config(flow="pull", sync="owned", **EARLY)),
    ("bfs_sorted_adj_push", "parts", Config(sorted_lists=True)),
    ("bfs_push_pull", "word", Config(flow="push_pull", **EARLY)),
    ("bfs_push_pull_undirected", "parts", Config(flow="push_pull", undirected=True, **EARLY)),
    ("bfs_grid_push_shared", "parts", Config("grid")),
    ("bfs_grid_push_owned", "parts", Config("grid", sync="owned")),
    ("bfs_grid_pull_owned", "parts", Config("grid", flow="pull", sync="owned")),
    ("bfs_grid_dynamic", "parts", Config("grid", "dynamic")),
    ("bfs_placed", "buyers", Config(placement="placed", flow="push_pull", **EARLY)),
    ("bfs_interleaved", "buyers", Config(placement="interleaved", flow="push_pull", **EARLY)),
    ("bfs_adj_dynamic", "parts", Config(builder="dynamic")),
    ("bfs_adj_count_sort", "parts", Config(builder="count_sort")),
    ("bfs_lattice", "lattice", Config()),
]:
    query(_name, oracles.bfs(_graph, _config.undirected))(_bfs(_graph, _config))


def _log(config: Config) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, "word")
        done = alg.bfs(edges, n, graphs.busiest(edges), config, counted=True)
        return done.log.frame(spark).select("iter", "frontier", "edges_touched", "found")
    return run


_LEVELS = f"""{oracles.bfs_ctes("word")},
    f AS (SELECT depth + 1 AS iter, count(*) AS frontier, coalesce(sum(deg), 0) AS out_edges FROM lv LEFT JOIN deg USING (id) GROUP BY depth),
    n AS (SELECT depth AS iter, count(*) AS found FROM lv WHERE depth > 0 GROUP BY depth),
    ins AS (SELECT dst AS id, count(*) AS k FROM e GROUP BY dst)"""
query("bfs_frontier_log_push", f"{_LEVELS} SELECT CAST(f.iter AS INTEGER) AS iter, frontier, CAST(out_edges AS BIGINT) AS edges_touched, coalesce(found, 0) AS found FROM f LEFT JOIN n USING (iter)")(_log(Config()))
query("bfs_frontier_log_pull", f"""{_LEVELS} SELECT CAST(f.iter AS INTEGER) AS iter, frontier,
      CAST((SELECT coalesce(sum(k), 0) FROM ins WHERE id NOT IN (SELECT id FROM lv WHERE depth < f.iter)) AS BIGINT) AS edges_touched, coalesce(found, 0) AS found FROM f LEFT JOIN n USING (iter)""")(_log(Config(flow="pull", sync="owned")))


query("bfs_frontier_log_early_stop", f"""{_LEVELS},
      hit AS (SELECT f.iter, e.dst, min(e.src) AS first FROM f JOIN lv ON lv.depth = f.iter - 1 JOIN e ON e.src = lv.id WHERE e.dst NOT IN (SELECT id FROM lv WHERE depth < f.iter) GROUP BY f.iter, e.dst),
      looked AS (SELECT hit.iter, count(*) AS k FROM hit JOIN e ON e.dst = hit.dst AND e.src <= hit.first GROUP BY hit.iter),
      rest AS (SELECT f.iter, coalesce(sum(ins.k), 0) AS k FROM f JOIN ins ON ins.id NOT IN (SELECT id FROM lv WHERE depth < f.iter) LEFT JOIN hit ON hit.iter = f.iter AND hit.dst = ins.id WHERE hit.dst IS NULL GROUP BY f.iter)
    SELECT CAST(f.iter AS INTEGER) AS iter, frontier, CAST(coalesce(looked.k, 0) + coalesce(rest.k, 0) AS BIGINT) AS edges_touched, coalesce(found, 0) AS found
    FROM f LEFT JOIN n USING (iter) LEFT JOIN looked USING (iter) LEFT JOIN rest USING (iter)""")(_log(Config(flow="pull", sync="owned", **EARLY)))


@query("bfs_push_pull_switches")
def bfs_push_pull_switches(spark, d):
    edges, n = load(spark, d, "word")
    done = alg.bfs(edges, n, graphs.busiest(edges), Config(flow="push_pull", **EARLY), counted=True)
    return done.log.frame(spark).select("iter", "flow", "frontier", "found")


@query("bfs_tree_paths", f"""{oracles.bfs_ctes("parts")},
    paths(id, path) AS (SELECT id, CAST(id AS VARCHAR) FROM tree WHERE depth = 0 UNION ALL SELECT t.id, p.path || '>' || t.id FROM tree t JOIN paths p ON t.parent = p.id)
    SELECT id, path FROM paths""")
def bfs_tree_paths(spark, d):
    edges, n = load(spark, d, "parts")
    return alg.tree_paths(alg.bfs(edges, n, graphs.busiest(edges), Config()).result)


def _wcc(graph: str, config: Config) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        return alg.wcc(edges, n, config).result
    return run


for _name, _graph, _config in [
    ("wcc_edge_array", "links", PRESETS["edge_array"]),
    ("wcc_adj_push", "links", Config()),
    ("wcc_adj_pull", "links", Config(flow="pull", sync="owned")),
    ("wcc_push_pull", "links", Config(flow="push_pull")),
    ("wcc_grid_push_owned", "links", Config("grid", sync="owned")),
    ("wcc_grid_pull_owned", "links", Config("grid", flow="pull", sync="owned")),
    ("wcc_users", "users", PRESETS["edge_array"]),
]:
    query(_name, oracles.wcc(_graph))(_wcc(_graph, _config))


@query("wcc_lattice_sizes", f"{oracles.wcc_ctes('lattice')} SELECT component, count(*) AS size FROM c GROUP BY component")
def wcc_lattice_sizes(spark, d):
    edges, n = load(spark, d, "lattice")
    return alg.wcc(edges, n, Config()).result.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


@query("wcc_chain", f"{oracles.wcc_ctes('chain')} SELECT component, count(*) AS size FROM c GROUP BY component")
def wcc_chain(spark, d):
    edges, n = load(spark, d, "chain")
    return alg.wcc(edges, n, PRESETS["edge_array"]).result.groupBy("component").agg(F.count(F.lit(1)).alias("size"))


def _sssp(graph: str, config: Config) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        return alg.sssp(edges, n, graphs.busiest(edges), config).result
    return run


for _name, _graph, _config in [
    ("sssp_edge_array", "parts", PRESETS["edge_array"]),
    ("sssp_adj_push", "word", Config()),
    ("sssp_adj_pull", "parts", Config(flow="pull", sync="owned")),
    ("sssp_push_pull", "parts", Config(flow="push_pull")),
    ("sssp_grid", "parts", Config("grid", sync="owned")),
    ("sssp_lattice", "lattice", Config()),
]:
    query(_name, oracles.sssp(_graph))(_sssp(_graph, _config))


def _pagerank(graph: str, config: Config, **options) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        return alg.pagerank(edges, n, config, **options).result
    return run


for _name, _graph, _config, _dangling in [
    ("pagerank_edge_array", "word", PRESETS["edge_array"], "drop"),
    ("pagerank_adj_push_shared", "word", Config(), "drop"),
    ("pagerank_adj_pull_owned", "word", Config(flow="pull", sync="owned"), "drop"),
    ("pagerank_grid_push_shared", "parts", Config("grid"), "drop"),
    ("pagerank_grid_push_owned", "parts", Config("grid", sync="owned"), "drop"),
    ("pagerank_grid_pull_owned", "word", Config("grid", flow="pull", sync="owned"), "drop"),
    ("pagerank_sorted_adj", "buyers", Config(sorted_lists=True), "drop"),
    ("pagerank_placed", "buyers", Config(flow="pull", sync="owned", placement="placed"), "drop"),
    ("pagerank_links_dangling_drop", "links", PRESETS["edge_array"], "drop"),
    ("pagerank_links_dangling_spread", "links", PRESETS["edge_array"], "spread"),
]:
    query(_name, oracles.pagerank(_graph, dangling=_dangling))(_pagerank(_graph, _config, dangling=_dangling))


@query("pagerank_double", f"{oracles.pagerank_ctes('regions')} SELECT id, CAST(round(rank / 1e12 / n, 6) AS DOUBLE) AS rank FROM r10, v")
def pagerank_double(spark, d):
    edges, n = load(spark, d, "regions")
    return alg.pagerank(edges, n, Config(), numeric="double").result.select("id", F.round("rank", 6).alias("rank"))


@query("pagerank_topk", f"""{oracles.pagerank_ctes('parts')} SELECT id, rank FROM r10 ORDER BY rank DESC, id LIMIT 10""")
def pagerank_topk(spark, d):
    edges, n = load(spark, d, "parts")
    return alg.pagerank(edges, n, PRESETS["edge_array"]).result.orderBy(F.desc("rank"), "id").limit(10)


def _spmv(graph: str, config: Config, transpose: bool) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        return alg.spmv(edges, n, config, transpose=transpose).result
    return run


for _name, _graph, _config, _turned in [
    ("spmv_edge_array", "word", PRESETS["edge_array"], False),
    ("spmv_adj_push", "word", Config(), False),
    ("spmv_adj_pull", "word", Config(flow="pull", sync="owned"), False),
    ("spmv_grid_push_owned", "parts", Config("grid", sync="owned"), False),
    ("spmv_grid_pull_owned", "parts", Config("grid", flow="pull", sync="owned"), False),
    ("spmv_transpose", "supply", PRESETS["edge_array"], True),
]:
    query(_name, oracles.spmv(_graph, _turned))(_spmv(_graph, _config, _turned))


def _als(side: str) -> Query:
    def run(spark, d):
        user, item = alg.als_fixed(graphs.rate(spark, d))
        return user if side == "user" else item
    return run


query("als_rank1_users", f"{oracles.als_ctes()} SELECT id, f FROM u2")(_als("user"))
query("als_rank1_items", f"{oracles.als_ctes()} SELECT id, f FROM i2")(_als("item"))


@query("als_rank1_rmse", f"""{oracles.als_ctes()} SELECT count(*) AS n, CAST(sum((x * x) // 1000000) AS BIGINT) AS squared FROM (
    SELECT w * 1000000 - (u2.f * i2.f) // 1000000 AS x FROM e JOIN u2 ON u2.id = src JOIN i2 ON i2.id = dst)""")
def als_rank1_rmse(spark, d):
    rows = reliable(graphs.rate(spark, d))
    return alg.als_rmse(rows, *alg.als_fixed(rows))


@query("als_rank4_topk")
def als_rank4_topk(spark, d):
    user, item = alg.als(graphs.rate(spark, d))
    return alg.recommend(user, item, 3).select("user", "item", F.round("score", 6).alias("score"))


@query("als_rank4_rmse")
def als_rank4_rmse(spark, d):
    rows = reliable(graphs.rate(spark, d))
    return spark.createDataFrame([(4, float(alg.rmse(rows, *alg.als(rows))))], "rank int, rmse double")


# Layouts and builders.

def _lists(builder: str, direction: str = "out", chunk: int = 65_536, graph: str = "parts") -> Query:
    def run(spark, d):
        edges, _ = load(spark, d, graph)
        lists = layouts.adjacency(edges, direction, builder, True, chunk)
        return lists.groupBy("id").agg(F.sum("deg").alias("deg"), F.array_join(F.transform(F.array_sort(F.flatten(F.collect_list("nbrs"))), lambda x: x["nbr"].cast("string")), ",").alias("nbrs"))
    return run


_OUT = "SELECT src AS id, count(*) AS deg, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM e GROUP BY src"
for _b in ("dynamic", "count_sort", "radix"):
    query(f"adj_{_b}_out", f"WITH {oracles.graph('word')} {_OUT}")(_lists(_b, graph="word"))
    query(f"adj_{_b}_in", f"WITH {oracles.graph('parts')} SELECT dst AS id, count(*) AS deg, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS nbrs FROM e GROUP BY dst")(_lists(_b, "in"))


def _both(builder: str) -> Query:
    def run(spark, d):
        edges, _ = load(spark, d, "parts")
        text = lambda c: F.array_join(F.transform(F.array_sort(c), lambda x: x["nbr"].cast("string")), ",").alias(c)
        return layouts.adjacency(edges, "both", builder).select("id", text("outs"), text("ins"))
    return run


_BOTH_SQL = f"""WITH {oracles.graph('parts')}, o AS (SELECT src AS id, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS outs FROM e GROUP BY src),
    i AS (SELECT dst AS id, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS ins FROM e GROUP BY dst) SELECT id, outs, ins FROM o FULL JOIN i USING (id)"""
for _b in ("dynamic", "count_sort", "radix"):
    query(f"adj_{_b}_in_out", _BOTH_SQL)(_both(_b))


@query("adj_chunked_hubs", f"WITH {oracles.graph('word')} SELECT src AS id, CAST(k // 64 AS INTEGER) AS chunk, count(*) AS n FROM (SELECT src, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS k FROM e) GROUP BY 1, 2")
def adj_chunked_hubs(spark, d):
    edges, _ = load(spark, d, "word")
    return layouts.adjacency(edges, "out", "radix", chunk=64).select("id", "chunk", F.col("deg").alias("n"))


@query("adj_dynamic_chunks", f"WITH {oracles.graph('word')} SELECT src AS id, CAST(unnest(range((count(*) + 63) // 64)) AS INTEGER) AS chunk, count(*) AS deg FROM e GROUP BY src")
def adj_dynamic_chunks(spark, d):
    edges, _ = load(spark, d, "word")
    lists = layouts.build_dynamic(edges, 64)
    return lists.select("id", "chunk").join(lists.groupBy("id").agg(F.sum("deg").alias("deg")), "id")


@query("csr_index", f"WITH {oracles.graph('parts')} SELECT id, CAST(sum(deg) OVER (ORDER BY id) - deg AS BIGINT) AS offset, deg FROM deg".replace(" AS offset", ' AS "offset"'))
def csr_index(spark, d):
    return layouts.csr(load(spark, d, "parts")[0])[0]


@query("csr_edges", f"WITH {oracles.graph('parts')} SELECT row_number() OVER (ORDER BY src, dst) - 1 AS pos, src, dst FROM e")
def csr_edges(spark, d):
    return layouts.csr(load(spark, d, "parts")[0])[1]


@query("radix_digits", f"WITH {oracles.graph('word')} SELECT CAST(level AS INTEGER) AS level, (src >> (8 * level)) & 255 AS bucket, count(*) AS n FROM e, (SELECT unnest(range(3)) AS level) GROUP BY ALL")
def radix_digits(spark, d):
    edges, n = load(spark, d, "word")
    levels = F.explode(F.array(*[F.struct(F.lit(k).alias("level"), layouts.radix_digit("src", k).alias("bucket")) for k in range(3)]))
    return edges.select(levels.alias("x")).groupBy("x.level", "x.bucket").agg(F.count(F.lit(1)).alias("n"))


def _named(keys: DataFrame, column: str) -> int:
    top = keys.agg(F.max(column)).first()[0]
    return 0 if top is None else top + 1


_KEYS = [("lineitem", "l_orderkey"), ("lineitem", "l_partkey"), ("lineitem", "l_suppkey"), ("orders", "o_custkey"), ("events", "event_id")]


@query("radix_passes", " UNION ALL ".join(f"SELECT '{c}' AS key, n AS vertices, {oracles.passes('n')} AS passes FROM (SELECT coalesce(max({c}) + 1, 0) AS n FROM {t})" for t, c in _KEYS))
def radix_passes(spark, d):
    """Passes of a radix build over the vertices that each key column names."""
    tops = [(c, _named(table(spark, d, t, c), c)) for t, c in _KEYS]
    return spark.createDataFrame([(c, n, layouts.radix_passes(n)) for c, n in tops], "key string, vertices long, passes int")


@query("grid_cells", f"WITH {oracles.graph('word')} SELECT CAST(src * 16 // n AS INTEGER) AS row_id, CAST(dst * 16 // n AS INTEGER) AS col_id, count(*) AS edges FROM e, v GROUP BY 1, 2")
def grid_cells(spark, d):
    edges, n = load(spark, d, "word")
    return layouts.grid(edges, n, 16, "col").groupBy("row_id", "col_id").agg(F.count(F.lit(1)).alias("edges"))


@query("grid_cells_width", f"WITH {oracles.graph('parts')} SELECT CAST(src // 256 AS INTEGER) AS row_id, CAST(dst // 256 AS INTEGER) AS col_id, count(*) AS edges FROM e GROUP BY 1, 2")
def grid_cells_width(spark, d):
    edges, n = load(spark, d, "parts")
    return layouts.grid(edges, n, width=256).groupBy("row_id", "col_id").agg(F.count(F.lit(1)).alias("edges"))


@query("undirected_edges", f"WITH {oracles.graph('parts')} SELECT src, dst FROM e UNION SELECT dst, src FROM e")
def undirected_edges(spark, d):
    return layouts.clean(layouts.undirect(load(spark, d, "parts")[0])).select("src", "dst")


@query("dense_ids", f"""WITH t AS (SELECT DISTINCT l_partkey AS key FROM lineitem) SELECT key, row_number() OVER (ORDER BY key) - 1 AS id FROM t""")
def dense_ids(spark, d):
    return layouts.densify(table(spark, d, "lineitem", "l_partkey").select(F.col("l_partkey").alias("key")), "key")


query("rmat_edges", oracles.rmat_events())(lambda spark, d: graphs.rmat_events(spark, d))


@query("rmat_degrees", f"SELECT deg, count(*) AS n FROM (SELECT src, count(*) AS deg FROM ({oracles.rmat_events()}) GROUP BY src) GROUP BY deg")
def rmat_degrees(spark, d):
    return layouts.degrees(graphs.rmat_events(spark, d)).groupBy("deg").agg(F.count(F.lit(1)).alias("n"))


for _g in ("users", "buyers", "lattice", "chain", "rate", "supply", "regions", "links", "word", "parts"):
    query(f"graph_{_g}", f"{oracles.EDGES[_g]}")(lambda spark, d, g=_g: load(spark, d, g)[0].select("src", "dst", "w"))

query("graph_near_all", """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 64) AS BIGINT)) AS v FROM embeddings),
    s AS (SELECT a.vec_id AS src, b.vec_id AS dst, CAST(list_sum(list_transform(range(1, len(a.v) + 1), lambda i: a.v[i] * b.v[i])) AS BIGINT) AS w FROM e a JOIN e b ON a.vec_id <> b.vec_id)
    SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS r FROM s) WHERE r <= 3""")(lambda spark, d: graphs.near_all(spark, d))


# Measures.

_LAYOUTS = [("edge_array", "edge_array", 1), ("adjacency", "adjacency", 1), ("sorted_adjacency", "sorted_adjacency", 1), ("grid_16", "grid", 16), ("grid_32", "grid", 32)]


def _misses(graph: str, cases: list[tuple[str, str, int]], block: int, sets: int) -> Query:
    def run(spark, d):
        edges, n = load(spark, d, graph)
        out = None
        for label, layout, ranges in cases:
            one = measures.miss_ratio(reliable(measures.trace(edges, layout, n, ranges)), block, sets).select(F.lit(label).alias("layout"), "accesses", "misses")
            out = one if out is None else out.unionByName(one)
        return out
    return run


query("miss_ratio_bfs_block", oracles.misses("parts", _LAYOUTS, 64, 16))(_misses("parts", _LAYOUTS, 64, 16))
query("miss_ratio_pagerank_block", oracles.misses("word", _LAYOUTS, 6, 256))(_misses("word", _LAYOUTS, 6, 256))
_SWEEP = [(f"grid_{k}", "grid", k) for k in (4, 8, 16, 64)]
query("grid_tuning", oracles.misses("parts", _SWEEP, 6, 64))(_misses("parts", _SWEEP, 6, 64))


@query("realloc_count", f"WITH {oracles.graph('word')} SELECT CAST(sum(ceil(log2(deg))) AS BIGINT) AS reallocs FROM deg")
def realloc_count(spark, d):
    return measures.reallocations(load(spark, d, "word")[0])


@query("update_conflicts", f"WITH {oracles.graph('word')} SELECT count(*) AS messages, count(DISTINCT dst) AS targets FROM e")
def update_conflicts(spark, d):
    return measures.update_conflicts(load(spark, d, "word")[0])


_BOUNDS = f"""{oracles.graph('parts')}, ins AS (SELECT id, coalesce(k, 0) AS k FROM (SELECT CAST(unnest(range((SELECT n FROM v))) AS BIGINT) AS id) LEFT JOIN (SELECT dst AS id, count(*) AS k FROM e GROUP BY dst) USING (id)),
    run AS (SELECT id, sum(k) OVER (ORDER BY id) AS s, (SELECT count(*) FROM e) AS t FROM ins),
    cut AS (SELECT j, (SELECT min(id) + 1 FROM run WHERE s * 4 >= t * (j + 1)) AS hi FROM (SELECT unnest(range(3)) AS j)),
    bounds AS (SELECT CAST(j AS INTEGER) AS node, coalesce(lag(hi) OVER (ORDER BY j), 0) AS lo, hi FROM (SELECT * FROM cut UNION ALL SELECT 3, (SELECT n FROM v)))"""


@query("placement_bounds", f"WITH {_BOUNDS} SELECT node, lo, hi FROM bounds")
def placement_bounds(spark, d):
    edges, n = load(spark, d, "parts")
    return spark.createDataFrame(placement.bounds(edges, n, 4), "node int, lo long, hi long")


@query("placement_cut_balance", f"WITH {_BOUNDS} SELECT b.node, count(*) AS edges, count(*) FILTER (WHERE src < b.lo OR src >= b.hi) AS remote FROM e JOIN bounds b ON dst >= b.lo AND dst < b.hi GROUP BY b.node")
def placement_cut_balance(spark, d):
    edges, n = load(spark, d, "parts")
    return placement.quality(edges, placement.bounds(edges, n, 4))


@query("placement_hotspot")
def placement_hotspot(spark, d):
    edges, n = load(spark, d, "lattice")
    tree = alg.bfs(edges, n, graphs.busiest(edges), Config()).result
    return measures.hotspot(tree, edges, placement.bounds(edges, n, 4))


@query("placement_refined")
def placement_refined(spark, d):
    edges, n = load(spark, d, "links")
    start = spark.range(n).select("id", placement.node_of("id", placement.bounds(edges, n, 4)).alias("node"))
    return placement.refine(edges, start, 4).groupBy("node").agg(F.count(F.lit(1)).alias("n"))


_CASES = [(b, m, s) for b in ("dynamic", "count_sort", "radix") for m in (100.0, 380.0) for s in (4.0, 20.0)]
EDGE_BYTES = 24


@query("loading_model", f"""WITH {oracles.graph('parts')}, x AS (SELECT builder, medium, build, (SELECT count(*) * {EDGE_BYTES} / 1e6 FROM e) / medium AS load
      FROM (SELECT unnest(['dynamic', 'count_sort', 'radix']) AS builder), (SELECT unnest([CAST(100 AS DOUBLE), 380]) AS medium), (SELECT unnest([CAST(4 AS DOUBLE), 20]) AS build))
    SELECT builder, medium, build, CAST(floor(1e6 * CASE builder WHEN 'dynamic' THEN greatest(load, build) WHEN 'count_sort' THEN greatest(load, build * CAST(0.4 AS DOUBLE)) + build * (1 - CAST(0.4 AS DOUBLE)) ELSE load + build * CAST(0.5 AS DOUBLE) END) AS BIGINT) AS micros FROM x""")
def loading_model(spark, d):
    """Loading and building the part graph's edges from media and with builds of given speeds."""
    size = load(spark, d, "parts")[0].count() * EDGE_BYTES / 1e6
    return spark.createDataFrame([(b, m, s, int(1e6 * measures.loading_seconds(size, m, s, b))) for b, m, s in _CASES], "builder string, medium double, build double, micros long")


@query("break_even", f"""WITH {oracles.graph('parts')}, r AS (SELECT CAST(id * 16 // n AS INTEGER) AS part, CAST(sum(deg) AS BIGINT) AS edges, max(deg) AS most, {oracles.passes('any_value(n)')} AS passes FROM deg, v GROUP BY 1)
    SELECT part, CAST(CASE WHEN edges > most THEN edges * passes // (edges - most) + 1 END AS BIGINT) AS runs FROM r""")
def break_even(spark, d):
    """Steps from the busiest vertex of each id range after which lists (radix passes first, then its edges) beat looking at every edge."""
    edges, n = load(spark, d, "parts")
    found = layouts.degrees(edges).groupBy(layouts.range_of("id", n, 16).alias("part")).agg(F.sum("deg").alias("edges"), F.max("deg").alias("most")).collect()
    rows = [(r["part"], measures.break_even(0, r["edges"], r["edges"] * layouts.radix_passes(n), r["most"])) for r in found]
    return spark.createDataFrame(rows, "part int, runs long")


@query("graph_profile", " UNION ALL ".join(f"SELECT '{g}' AS graph, v, e, max_deg, 1000 * e // v AS mean_deg_1000 FROM (SELECT count(*) AS v FROM (SELECT src FROM ({oracles.EDGES[g]}) UNION SELECT dst FROM ({oracles.EDGES[g]}))), (SELECT CAST(sum(k) AS BIGINT) AS e, max(k) AS max_deg FROM (SELECT count(*) AS k FROM ({oracles.EDGES[g]}) GROUP BY src))" for g in ("parts", "users", "regions")))
def graph_profile(spark, d):
    out = None
    for g in ("parts", "users", "regions"):
        one = measures.profile(load(spark, d, g)[0]).withColumn("graph", F.lit(g))
        out = one if out is None else out.unionByName(one)
    return out


@query("degree_histogram", f"WITH {oracles.graph('word')} SELECT deg, count(*) AS n FROM deg GROUP BY deg")
def degree_histogram(spark, d):
    return layouts.degrees(load(spark, d, "word")[0]).groupBy("deg").agg(F.count(F.lit(1)).alias("n"))


_PROFILED = (("parts", False, False), ("buyers", False, False), ("chain", True, False), ("rate", False, True))  # high diameter, bipartite


@query("advisor_answer_key", "WITH " + ", ".join(f"e_{g} AS MATERIALIZED ({oracles.EDGES[g]})" for g, *_ in _PROFILED) + ", g AS (" + " UNION ALL ".join(f"SELECT '{g}' AS graph, {high} AS high, {bip} AS bip, (SELECT count(*) FROM e_{g}) / (SELECT count(*) FROM (SELECT src FROM e_{g} UNION SELECT dst FROM e_{g})) AS degree" for g, high, bip in _PROFILED) + "),"  + """
    a AS (SELECT unnest(['bfs', 'pagerank', 'wcc', 'spmv', 'sssp', 'als']) AS algorithm)
    SELECT algorithm, graph, CASE WHEN algorithm IN ('als', 'bfs', 'sssp') THEN 'adjacency' WHEN algorithm = 'pagerank' AND degree >= 16 THEN 'grid' WHEN algorithm = 'wcc' AND high THEN 'adjacency' ELSE 'edge_array' END AS layout,
      CASE WHEN algorithm IN ('als', 'pagerank') THEN 'pull' ELSE 'push' END AS flow, algorithm = 'als' OR (algorithm = 'pagerank' AND degree >= 16) AS lock_free
    FROM g, a WHERE bip = (algorithm = 'als')""")
def advisor_answer_key(spark, d):
    """The advisor's choices for graphs of the given tables."""
    found = {}
    for g, high, bipartite in _PROFILED:
        size = measures.profile(load(spark, d, g)[0]).first()
        found[g] = advisor.Profile(float(size["v"]), float(size["e"]), high, bipartite)
    return spark.createDataFrame(advisor.choices(found), "algorithm string, graph string, layout string, flow string, lock_free boolean")


_PRESETS = ("vertex_switching", "vertex_switching_placed_a", "vertex_switching_placed_b", "edge_streaming", "cell_streaming")


@query("preset_answers", f"{oracles.bfs_ctes('parts')} SELECT preset, count(*) AS reached, CAST(sum(depth) AS BIGINT) AS sum_depth FROM lv, (SELECT unnest({list(_PRESETS)}) AS preset) GROUP BY preset")
def preset_answers(spark, d):
    edges, n = load(spark, d, "parts")
    source, out = graphs.busiest(edges), None
    for name in _PRESETS:
        one = alg.bfs(edges, n, source, preset(name)).result.agg(F.count(F.lit(1)).alias("reached"), F.sum("depth").alias("sum_depth")).withColumn("preset", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("build_scaling_work", " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS n, CAST(sum(q) AS BIGINT) AS edges, {oracles.passes(f'(1::BIGINT << CAST({n} AS INTEGER))')} AS passes, CAST(sum(ceil(log2(q))) AS BIGINT) AS reallocs FROM (SELECT count(*) AS q FROM ({e}) GROUP BY src)" for n, e in map(oracles.rmat_doubling, range(4))))
def build_scaling_work(spark, d):
    out = None
    for k, edges in graphs.rmat_doubling(spark, d).items():
        one = edges.agg(F.count(F.lit(1)).alias("edges")).join(measures.reallocations(edges), how="cross").select(F.lit(k).alias("n"), "edges", F.lit(layouts.radix_passes(1 << k)).alias("passes"), "reallocs")
        out = one if out is None else out.unionByName(one)
    return out


def _accounted(algorithm: str, graph: str, names: tuple[str, ...]) -> Query:
    """End-to-end seconds by phase of one workload under several configurations."""
    def run(spark, d):
        return workloads.sweep(spark, lambda: getattr(graphs, graph)(spark, d), graph, algorithm, names)
    return run


for _algorithm, _names in workloads.CANDIDATES.items():
    query(f"workload_{_algorithm}_phases")(_accounted(_algorithm, "parts", _names))


@query("workload_best_and_regret")
def workload_best_and_regret(spark, d):
    return workloads.best_and_regret(spark, lambda: graphs.parts(spark, d), "parts")


@query("build_scaling_slope")
def build_scaling_slope(spark, d):
    return workloads.build_slope(spark, (10, 11, 12, 13))


for _module in (relational, udfs, streams):
    for _name, (_f, _sql) in _module.REGISTRY.items():
        query(_name, _sql)(_f)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
