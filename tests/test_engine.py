"""Layouts, flows and algorithms on hand-written graphs; every configuration gives the same rows."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from edgeworks.operators import algorithms as alg
from edgeworks.operators import layouts, placement
from edgeworks.operators.config import PRESETS, Config, ConfigError

TINY_DAG = [(0, 1), (0, 2), (1, 3), (2, 3), (3, 4)]
LEGAL = [
    Config("edge_array", "none"), Config(), Config(builder="dynamic"), Config(builder="count_sort"), Config(flow="pull", sync="owned"),
    Config(flow="push_pull", sorted_lists=True, early_stop=True, alpha=2), Config("grid", ranges=2), Config("grid", sync="owned", ranges=2),
    Config("grid", flow="pull", sync="owned", ranges=2), Config(placement="placed", nodes=2), Config("grid", "dynamic", ranges=2),
]


def edges_of(spark, pairs):
    rows = [(*p, 1) if len(p) == 2 else p for p in pairs]
    return spark.createDataFrame(rows, "src long, dst long, w long")


def test_illegal_configurations():
    for bad in (dict(layout="edge_array", builder="none", sync="owned"), dict(layout="edge_array"), dict(builder="none"), dict(sync="owned"), dict(layout="grid", builder="count_sort"), dict(layout="grid", flow="push_pull"), dict(early_stop=True), dict(layout="heap"), dict(ranges=0)):
        with pytest.raises(ConfigError):
            Config(**bad).validate()
    for c in PRESETS.values():
        c.validate()


@pytest.mark.parametrize("config", LEGAL[::2], ids=str)
def test_bfs_and_sssp_agree(spark, config):
    edges = edges_of(spark, [(0, 1, 10), (0, 2, 1), (2, 1, 2), (1, 3, 1), (5, 0, 1)])
    tree = sorted(tuple(r) for r in alg.bfs(edges, 6, 0, config).result.collect())
    assert tree == [(0, 0, None), (1, 1, 0), (2, 1, 0), (3, 2, 1)]
    assert sorted(tuple(r) for r in alg.sssp(edges, 6, 0, config).result.collect()) == [(0, 0), (1, 3), (2, 1), (3, 4)]


@pytest.mark.parametrize("config", LEGAL[1::3], ids=str)
def test_wcc_spmv_and_pagerank_agree(spark, config):
    two = edges_of(spark, [(0, 1), (2, 3), (3, 2)])
    assert sorted(tuple(r) for r in alg.wcc(two, 4, config).result.collect()) == [(0, 0), (1, 0), (2, 2), (3, 2)]
    edges = edges_of(spark, TINY_DAG)
    if config.flow == "push_pull":
        return
    assert sorted(tuple(r) for r in alg.spmv(edges, 5, config).result.collect()) == [(1, 1), (2, 1), (3, 5), (4, 4)]
    rank = {r["id"]: r["rank"] for r in alg.pagerank(edges, 5, config).result.collect()}
    want = [10**12] * 5
    deg = {0: 2, 1: 1, 2: 1, 3: 1}
    for _ in range(10):
        msg = [0] * 5
        for a, b in TINY_DAG:
            msg[b] += want[a] // deg[a]
        want = [10**12 * 15 // 100 + 85 * m // 100 for m in msg]
    assert [rank[i] for i in range(5)] == want


def test_empty_graph_and_absent_source(spark):
    none = spark.createDataFrame([], "src long, dst long, w long")
    assert [tuple(r) for r in alg.bfs(none, 1, 0, Config()).result.collect()] == [(0, 0, None)]
    assert alg.wcc(none, 1, PRESETS["edge_array"]).result.count() == 0
    assert [r["id"] for r in alg.bfs(edges_of(spark, TINY_DAG), 5, 99, Config()).result.collect()] == [99]


def test_negative_weights_are_rejected(spark):
    with pytest.raises(ValueError):
        alg.sssp(edges_of(spark, [(0, 1, -1)]), 2, 0, Config())


def test_hub_lists_are_chunked(spark):
    star = edges_of(spark, [(0, i) for i in range(1, 301)])
    for build in layouts.BUILD.values():
        rows = build(star.repartition(3), 64).collect()
        assert sorted(r["deg"] for r in rows) == [44, 64, 64, 64, 64]
        assert sorted(x["nbr"] for r in rows for x in r["nbrs"]) == list(range(1, 301))


def test_grid_cells_and_placement(spark):
    grid = edges_of(spark, [(i, j) for i in range(4) for j in range(4) if i != j])
    cells = {(r["row_id"], r["col_id"]): r["count"] for r in layouts.grid(grid, 4, 2).groupBy("row_id", "col_id").count().collect()}
    assert cells == {(0, 0): 2, (0, 1): 4, (1, 0): 4, (1, 1): 2}
    ranges = placement.bounds(grid, 4, 2)
    assert ranges == [(0, 0, 2), (1, 2, 4)]
    assert {r["node"]: (r["edges"], r["remote"]) for r in placement.quality(grid, ranges).collect()} == {0: (6, 4), 1: (6, 4)}


@pytest.mark.parametrize("balance", ["edges", "vertices", "both"])
def test_bounds_are_exact_beyond_the_buckets(spark, balance):
    rng = np.random.default_rng(5)
    n, nodes = 997, 4
    dst = np.minimum(rng.geometric(0.01, 3000), n - 1)
    edges = spark.createDataFrame([(0, int(x), 1) for x in dst], "src long, dst long, w long")
    weight = {"edges": np.bincount(dst, minlength=n), "vertices": np.ones(n, int), "both": np.bincount(dst, minlength=n) + 1}[balance]
    run = np.cumsum(weight)
    ends = [int(np.argmax(run * nodes >= run[-1] * (j + 1))) + 1 for j in range(nodes - 1)] + [n]
    for buckets in (7, 4096):
        assert placement.bounds(edges, n, nodes, balance, buckets) == list(zip(range(nodes), [0, *ends], ends, strict=False))


OWNED = [
    (Config("grid", sync="owned", ranges=2), "push"), (Config("grid", flow="pull", sync="owned", ranges=2), "pull"),
    (Config(flow="pull", sync="owned"), "pull"), (Config(placement="placed", nodes=2), "push"), (Config(flow="pull", sync="owned", placement="placed", nodes=2), "pull"),
]


@pytest.mark.parametrize("rows", [0, 1000])
@pytest.mark.parametrize(("config", "flow"), OWNED, ids=str)
def test_owned_steps_move_states_but_no_edges(spark, monkeypatch, config, flow, rows):
    """With broadcasts and without: states are matched with their blocks' owners and go there; nothing else moves."""
    from edgeworks.operators import engine

    edges = edges_of(spark, [*TINY_DAG, (4, 0), (2, 4)])
    with engine.fixed_plans(spark):
        p = engine.prepare(edges, 5, config)
        monkeypatch.setattr(engine, "BROADCAST_ROWS", rows)
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        try:
            active = spark.range(5).select("id", F.col("id").alias("value"))
            out = engine.messages(p, active, 5, flow, lambda v, w, s: v, F.sum)
            plan = out._jdf.queryExecution().executedPlan().toString()
            got = sorted(tuple(r) for r in out.collect())
        finally:
            spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("Exchange hashpartitioning") == plan.count("Exchange hashpartitioning(block") == (0 if rows else 2)
    assert plan.count("Exchange shufflepartitionidpassthrough") == (0 if rows else 1)
    assert got == [(0, 4), (1, 0), (2, 0), (3, 3), (4, 5)]


def test_placed_lists_lie_with_their_bounds(spark):
    from edgeworks.operators.engine import prepare

    rng = np.random.default_rng(3)
    pairs = sorted({(int(a), int(b)) for a, b in rng.integers(0, 40, (300, 2)) if a != b})
    for flow in ("push", "pull"):
        p = prepare(edges_of(spark, pairs).repartition(3), 40, Config(flow=flow, placement="placed", nodes=3, sync="owned" if flow == "pull" else "shared"))
        node = {i: k for k, lo, hi in p.bounds for i in range(lo, hi)}
        found = set()
        for k, part in enumerate((p.outs if flow == "push" else p.ins).rdd.glom().collect()):
            for r in part:
                ends = [(r["id"], x["nbr"]) if flow == "push" else (x["nbr"], r["id"]) for x in r["nbrs"]]
                assert all(node[b] == k for _, b in ends)
                remote = [node[a] != k for a, _ in ends]
                assert remote == sorted(remote)
                found |= set(ends)
        assert found == set(pairs)


def test_plans_stay_the_same_size_over_90_levels(spark, monkeypatch):
    """A path: the leaves of each step's plan are as many at the end as at the start."""
    leaves = []
    real = alg.write_stored

    def counted(df, *by):
        leaves.append(df._jdf.queryExecution().analyzed().collectLeaves().size())
        return real(df, *by)

    monkeypatch.setattr(alg, "write_stored", counted)
    monkeypatch.setattr(alg.tail, "TAIL_AFTER", 10**9)  # steps to the end
    path = edges_of(spark, [(i, i + 1) for i in range(90)])
    assert alg.bfs(path, 91, 0, Config()).result.count() == 91
    push, leaves[:] = max(leaves), []
    short = edges_of(spark, [(i, i + 1) for i in range(20)])
    assert alg.bfs(short, 21, 0, Config(flow="pull", sync="owned", sorted_lists=True, early_stop=True)).result.count() == 21
    assert max(leaves) <= push <= 8


def test_early_stop_reads_no_further(spark):
    from edgeworks.operators.engine import first_hits

    nbrs = np.arange(40)
    bits = np.zeros(1, np.uint64)
    for x in (3, 25):
        bits[0] |= np.uint64(1 << x)
    start, end = np.array([0, 10, 20, 30, 5]), np.array([10, 20, 30, 40, 5])
    found, looked = first_hits(nbrs, start, end, bits, True)
    assert found.tolist() == [3, 20, 25, 40, 5] and looked.tolist() == [4, 10, 6, 10, 0]
    assert first_hits(nbrs, start, end, bits, False)[1].tolist() == [10, 10, 10, 10, 0]


def test_unsorted_lists_keep_the_order_of_arrival(spark):
    edges = edges_of(spark, [(0, x) for x in (5, 2, 9, 1, 7)]).coalesce(1)
    for builder in layouts.BUILD:
        row = layouts.adjacency(edges, builder=builder).first()
        assert [x["nbr"] for x in row["nbrs"]] == [5, 2, 9, 1, 7]
        assert [x["nbr"] for x in layouts.adjacency(edges, builder=builder, sorted_lists=True).first()["nbrs"]] == [1, 2, 5, 7, 9]


def test_ranks_hold_for_a_hundred_million_vertices(spark):
    assert alg.rank_type(10**4) == "long" and alg.rank_type(10**8) == "decimal(38,0)"
    edges = edges_of(spark, TINY_DAG)
    plain = {r["id"]: int(r["rank"]) for r in alg.pagerank(edges, 5, Config()).result.collect()}
    wide = {r["id"]: int(r["rank"]) for r in alg.pagerank(edges, 5, Config(), kind="decimal(38,0)").result.collect()}
    assert plain == wide and plain[0] == 10**12 * 15 // 100
    big = spark.createDataFrame([(str(10**30 + 7),)], "x string").select(alg._div(F.col("x").cast("decimal(38,0)"), 9, "decimal(38,0)").alias("y"))
    assert int(big.first()["y"]) == (10**30 + 7) // 9


def test_ranks_of_large_graphs_stay_longs(spark):
    """Up to nine million vertices; 85 times the hub's messages would not fit a long."""
    n = 120_001
    star = spark.range(1, n).selectExpr("id as src", "0L as dst", "1L as w")
    assert alg.rank_type(9 * 10**6) == "long"
    for config in (Config(flow="pull", sync="owned"), Config("grid", flow="pull", sync="owned")):
        out = alg.pagerank(star, n, config, iters=1).result
        assert dict(out.dtypes)["rank"] == "bigint"
        assert out.filter("id < 2").orderBy("id").collect() == [(0, 15 * 10**10 + 85 * (n - 1) * 10**12 // 100), (1, 15 * 10**10)]


def test_dense_steps_leave_the_edges_where_they_are(spark, monkeypatch):
    """A state beyond the broadcast bound is still broadcast if there are many edges for each of its rows."""
    from edgeworks.operators import engine

    monkeypatch.setattr(engine, "BROADCAST_ROWS", 1)
    pairs = [(a, b) for a in range(8) for b in range(8) if a != b]
    for config in (Config("grid", flow="pull", sync="owned"), Config(flow="pull", sync="owned"), Config("edge_array", "none")):
        for edges, n, sent in ((pairs, 8, True), ([(i, i + 1) for i in range(7)], 8, False)):
            p = engine.prepare(edges_of(spark, edges), n, config)
            active = spark.range(n).select("id", F.lit(1).cast("long").alias("value"))
            before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
            spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
            try:
                out = engine.messages(p, active, n, config.flow, lambda v, w, s: v, F.sum)
                assert ("BroadcastHashJoin" in out._jdf.queryExecution().executedPlan().toString()) == sent
            finally:
                spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
            assert sorted(tuple(r) for r in out.collect()) == ([(i, 7) for i in range(8)] if sent else [(i, 1) for i in range(1, 8)])


def test_als_improves_on_the_mean(spark):
    rng = np.random.default_rng(0)
    u, v = rng.normal(size=(20, 2)), rng.normal(size=(15, 2))
    rows = [(i, 1000 + j, float(u[i] @ v[j] + 3)) for i in range(20) for j in range(15) if rng.random() < 0.7]
    ratings = spark.createDataFrame(rows, "src long, dst long, w double")
    error = alg.rmse(ratings, *alg.als(ratings, rank=3, iters=3, reg=0.01))
    assert error < np.std([r[2] for r in rows])


def test_paths_of_a_deep_tree(spark):
    rows = [(i, i, i - 1 if i else None) for i in range(104)] + [(200, 103, 102)]
    paths = dict(tuple(r) for r in alg.tree_paths(spark.createDataFrame(rows, "id long, depth int, parent long")).collect())
    trunk = [str(i) for i in range(104)]
    assert paths == {i: ">".join(trunk[: i + 1]) for i in range(104)} | {200: ">".join([*trunk[:103], "200"])}


def test_loops_that_do_not_end_say_so(spark):
    path = edges_of(spark, [(i, i + 1) for i in range(5)])
    for run in (lambda: alg.bfs(path, 6, 0, Config(), max_iters=2), lambda: alg.sssp(path, 6, 0, Config(), max_iters=2), lambda: alg.wcc(path, 6, PRESETS["edge_array"], max_iters=2)):
        with pytest.raises(RuntimeError):
            run()
    assert alg.bfs(path, 6, 0, Config(), max_iters=6).result.count() == 6


@pytest.mark.parametrize("config", [PRESETS["edge_array"], Config(flow="pull", sync="owned", sorted_lists=True, early_stop=True)], ids=str)
def test_a_search_ends_in_one_task_with_the_same_rows(spark, monkeypatch, config):
    """Three components, one a path; ids far apart, edges that come twice, weights of 0."""
    rng = np.random.default_rng(3)
    pairs = {(int(a), int(b)) for a, b in rng.integers(0, 25, (40, 2)) if a != b} | {(30 + i, 31 + i) for i in range(5)} | {(50, 51)}
    rows = [(a, b, int(rng.integers(0, 5))) for a, b in sorted(pairs)]
    edges, source = edges_of(spark, [*rows, rows[0]]), rows[0][0]
    runs = [lambda: alg.bfs(edges, 60, source, config), lambda: alg.sssp(edges, 60, 30, config), lambda: alg.wcc(edges, 60, config)]
    got = []
    for after in (10**9, 2):
        monkeypatch.setattr(alg.tail, "TAIL_AFTER", after)
        done = [run() for run in runs]
        assert any(r[1] == "tail" for d in done for r in d.log.rows) == (after == 2)
        got.append([sorted((tuple(r) for r in d.result.collect()), key=repr) for d in done])
    assert got[0] == got[1]


def test_a_tail_keeps_the_limit_and_the_range_of_a_long():
    from edgeworks.operators import tail

    src, dst = np.arange(6), np.arange(1, 7)
    one, yes = np.zeros(1, np.int64), np.ones(1, bool)
    assert tail.levels(src, dst, one, one, yes, 7)[1].tolist() == [1, 2, 3, 4, 5, 6]
    with pytest.raises(RuntimeError):
        tail.levels(src, dst, one, one, yes, 3)
    with pytest.raises(OverflowError):
        tail.minima(src, dst, np.full(6, 1 << 62), one, one, yes, 7)
    none = np.zeros(0, np.int64)
    assert [len(c) for c in tail.levels(none, none, none, none, none.astype(bool), 9)] == [0, 0, 0]


def test_interleaved_edges_are_spread_over_the_nodes(spark):
    from edgeworks.operators.engine import prepare

    edges = edges_of(spark, [(0, i) for i in range(1, 401)]).coalesce(1)
    sizes = [len(p) for p in prepare(edges, 401, Config("edge_array", "none", placement="interleaved", nodes=4)).edges.rdd.glom().collect()]
    assert len(sizes) == 4 and sum(sizes) == 400 and max(sizes) < 150
    assert prepare(edges, 401, Config("edge_array", "none")).edges.rdd.getNumPartitions() == 1


def test_grid_size_is_chosen_by_misses(spark):
    from edgeworks.plans import measures

    edges = edges_of(spark, [(i, j) for i in range(24) for j in range(24) if i != j])
    least = {k: measures.miss_ratio(measures.trace(edges, "grid", 24, k), 2, 4).first()["misses"] for k in (1, 3, 12)}
    assert len(set(least.values())) > 1 and measures.tune_grid(edges, 24, (1, 3, 12), 2, 4) == min(least, key=lambda k: (least[k], k))


def test_a_tail_of_many_levels_equals_brute_force(monkeypatch):
    """A ladder with shuffled ids: by arrays and one by one, dense ids and far ones; settled by weight; joined components."""
    import heapq

    from edgeworks.operators import tail

    assert tail.fits(tail.TAIL_AFTER, 13_500_000, 6_000_000) and tail.fits(4, 13_500_000, 6_000_000, 3) and not tail.fits(4, 13_500_000, 6_000_000, 5000)
    rng = np.random.default_rng(4)
    for shift, few in ((0, 200), (0, 0), (10**12, 200)):
        monkeypatch.setattr(tail, "FEW", few)
        ids = rng.permutation(600) + shift
        pairs = [(i, i + 2) for i in range(598)] + [(i, i + 1) for i in range(0, 598, 6)]
        ends = np.array([(ids[a], ids[b]) for a, b in pairs] + [(ids[b], ids[a]) for a, b in pairs])
        w = np.tile(rng.integers(0, 50, len(pairs)), 2)
        out = {}
        for (a, b), x in zip(ends.tolist(), w.tolist(), strict=True):
            out.setdefault(a, []).append((b, x))
        source, one = int(ids[0]), np.array([int(ids[0])])
        depth, level = {source: 0}, [source]
        while level:
            level = sorted({b for a in level for b, _ in out[a] if b not in depth})
            depth |= dict.fromkeys(level, max(depth.values()) + 1)
        want = sorted((v, k, min(a for a, _ in out[v] if depth.get(a) == k - 1)) for v, k in depth.items() if k)
        got = tail.levels(ends[:, 0], ends[:, 1], one, np.zeros(1, np.int64), np.ones(1, bool), 10**6)
        assert sorted(zip(*(c.tolist() for c in got), strict=True)) == want
        dist, heap = {}, [(0, source)]
        while heap:
            x, v = heapq.heappop(heap)
            if v not in dist:
                dist[v] = x
                for b, y in out[v]:
                    heapq.heappush(heap, (x + y, b))
        got = tail.minima(ends[:, 0], ends[:, 1], w, one, np.zeros(1, np.int64), np.ones(1, bool), 1)
        assert dict(zip(*(c.tolist() for c in got), strict=True)) == {v: x for v, x in dist.items() if v != source}
        every = np.sort(ids)
        got = dict(zip(*(c.tolist() for c in tail.components(ends[:, 0], ends[:, 1], every, every)), strict=True))
        assert got == {int(i): int(every[0]) for i in every[1:]}


@pytest.mark.parametrize("config", [Config("edge_array", "none"), Config(), Config(flow="pull", sync="owned"), Config("grid", flow="pull", sync="owned", ranges=2), Config(placement="placed", nodes=2)], ids=str)
def test_steps_in_which_all_send_join_no_edges(spark, monkeypatch, config):
    """Sums by place are exact beyond the range of a double, over several blocks, and equal those of joins; ends outside the graph take no part."""
    from edgeworks.operators import dense, engine

    monkeypatch.setattr(dense, "BLOCK", 3)
    rng = np.random.default_rng(9)
    pairs = [(int(a), int(b)) for a, b in {tuple(x) for x in rng.integers(0, 11, (60, 2))} if a != b]
    values = (1 << 58) + np.arange(11)
    want = np.zeros(11, np.int64)
    np.add.at(want, [b for _, b in pairs], values[[a for a, _ in pairs]] >> 4)
    with engine.fixed_plans(spark):
        p = engine.prepare(edges_of(spark, pairs), 11, config)
        sender = dense.Sender(p, config.flow)
        out = sender.sums(values >> 4)
        assert {r["id"]: r["msg"] for r in out.collect()} == {i: int(x) for i, x in enumerate(want) if x}
        assert "Join" not in out._jdf.queryExecution().executedPlan().toString()
        sender.close()
    dense.add_up(some := np.zeros(3, np.int64), np.ones(3, np.int64), np.array([0, 7, 1, -1]), np.array([2, 1, -1, 0]))
    assert some.tolist() == [0, 0, 1]
