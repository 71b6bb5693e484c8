"""Queries over all rows of their tables, against brute force."""

import duckdb
import numpy as np
import pytest

from edgeworks import queries
from edgeworks.operators import nearest, retrieval
from edgeworks.sources import graphs



def test_lattice_and_hotspot_take_every_user(spark, tmp_path):
    """30 users of 5 events a minute apart; ids of a user follow each other."""
    con = duckdb.connect()
    con.execute(f"COPY (SELECT u * 5 + k AS event_id, TIMESTAMP '2024-01-01' + to_minutes(u * 7 + k) AS ts, u AS user_id FROM range(30) a(u), range(5) b(k)) TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    want = {}
    for u in range(30):
        for k in range(5):
            for v, j, gap in ((u, k + 1, 60_000), (u + 1, k, 420_000)):
                if v < 30 and j < 5 and (v == u or k % 8 == u * 5 % 8):
                    a, b = u * 5 + k, v * 5 + j
                    want[a, b] = want[b, a] = gap
    edges = graphs.lattice(spark, str(tmp_path))
    assert sorted((r["src"], r["dst"], r["w"]) for r in edges.collect()) == sorted((a, b, w) for (a, b), w in want.items())
    reached, level = {}, [graphs.busiest(edges)]
    depth = 0
    while level:
        reached |= dict.fromkeys(level, depth)
        depth += 1
        level = sorted({b for a, b in want if a in set(level) and b not in reached})
    rows = queries.queries()["placement_hotspot"](spark, str(tmp_path)).collect()
    assert sum(r["total"] for r in rows) == sum(1 for a, _ in want if a in reached)
    ours = {r["id"]: r["depth"] for r in queries.queries()["bfs_lattice"](spark, str(tmp_path)).collect()}
    assert ours == reached


def test_no_row_is_left_out(spark):
    tiny = "/root/testdata/sf0.001"
    count = lambda t, what="count(*)": duckdb.sql(f"SELECT CAST({what} AS BIGINT) FROM '{tiny}/{t}.parquet'").fetchall()[0][0]
    assert queries.queries()["rel_range_join_open"](spark, tiny).count() == count("orders")
    assert queries.queries()["udf_table_function_all"](spark, tiny).count() == count("lineitem", "sum(l_linenumber)")


@pytest.mark.parametrize("size", [1, 16, 4096])
def test_nearest_of_all_vectors(spark, size):
    """With copies, ties, zero vectors and a far cluster; in blocks of any size."""
    rng = np.random.default_rng(8)
    x = np.vstack([rng.integers(-9, 9, (60, 5)), np.tile([3, 1, 4, 1, 5], (40, 1)), np.zeros((3, 5), int), 50 + rng.integers(0, 2, (17, 5))])[: 30 if size == 1 else None]
    ids = rng.permutation(1000)[: len(x)]
    score = x @ x.T
    want = sorted((int(ids[i]), int(ids[j]), int(score[i, j])) for i in range(len(x)) for j in sorted((j for j in range(len(x)) if j != i), key=lambda j: (-score[i, j], ids[j]))[:3])
    df = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x, strict=True)], "id long, v array<long>")
    assert sorted(tuple(r) for r in nearest.best_others(df, 3, size).collect()) == want


def test_nearest_of_few_vectors(spark):
    df = spark.createDataFrame([(1, [1, 2]), (2, [3, 4])], "id long, v array<long>")
    assert sorted(tuple(r) for r in nearest.best_others(df, 3).collect()) == [(1, 2, 11), (2, 1, 11)]
    assert nearest.best_others(df.limit(0), 3).count() == 0


def test_best_items_of_every_user(spark, monkeypatch):
    """Copies, ties, a zero user and products below 0; many cells, more than one group of a cell, and fewer items than asked for."""
    monkeypatch.setattr(retrieval, "CELL_USERS", 20)
    monkeypatch.setattr(retrieval, "GROUP_USERS", 15)
    rng = np.random.default_rng(5)
    u = np.vstack([rng.normal(size=(250, 4)), np.zeros((1, 4)), np.tile([1.0, 2.0, 0.0, -1.0], (40, 1))])
    v = np.vstack([rng.normal(size=(300, 4)), np.tile([3.0, 3.0, 0.0, 0.0], (20, 1)), rng.integers(-2, 3, (40, 4))])
    names = rng.permutation(5000)[: len(v)]
    frame = lambda ids, f: spark.createDataFrame([(int(i), x.tolist()) for i, x in zip(ids, f, strict=True)], "id long, f array<double>")
    score = lambda a, b: (((0.0 + a[0] * b[0]) + a[1] * b[1]) + a[2] * b[2]) + a[3] * b[3]
    for items, count in ((slice(None), 3), (slice(0, 2), 2)):
        got = retrieval.top_items(frame(range(len(u)), u), frame(names[items], v[items]), 3).collect()
        want = [(i, int(n), s) for i, a in enumerate(u) for s, n in sorted(((score(a, b), n) for b, n in zip(v[items], names[items], strict=True)), key=lambda x: (-x[0], x[1]))[:3]]
        assert len(got) == count * len(u) and sorted(map(tuple, got)) == sorted(want)
    assert retrieval.top_items(frame([], u[:0]), frame(names, v), 3).count() == 0


def test_few_pairs_are_left_to_meet():
    """Of 2000 users and 4000 items, most are never multiplied."""
    rng = np.random.default_rng(6)
    u, v = 1 + rng.random((2000, 4)) / 2, 1 + rng.random((4000, 4)) / 2
    rows = [np.stack(x[:2]) for x in retrieval.best(u, v, np.arange(4000), 3)]
    assert sum(r.shape[1] for r in rows) == 6000 and len(rows) > 40
