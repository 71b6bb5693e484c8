"""Cost measures, the advisor and the printed arithmetic."""

import pytest

from edgeworks.operators import layouts
from edgeworks.plans import advisor, measures


def test_advisor_reproduces_the_published_choices():
    assert advisor.answers() == [row[:5] for row in advisor.ANSWER_KEY]


def test_advisor_reacts_to_its_inputs():
    road = advisor.GRAPHS["road"]
    assert advisor.recommend(road, "bfs", medium=100)[0].builder == "dynamic"
    assert advisor.recommend(road, "bfs", medium=380)[0].builder == "radix"
    assert advisor.recommend(road, "bfs", directed=False)[0].flow == "push_pull"
    assert advisor.recommend(advisor.GRAPHS["follower"], "pagerank", nodes=4, long_run=True)[0].placement == "placed"
    assert advisor.recommend(advisor.GRAPHS["follower"], "pagerank", grid_degree=30)[0].layout == "edge_array"


def test_printed_totals_add_up_but_for_one():
    odd = [row[0] for row in advisor.ANSWER_KEY if abs(row[5] + row[6] - row[7]) > 0.051]
    assert odd == ["als"]


def test_radix_passes():
    assert [layouts.radix_passes(1 << k) for k in (8, 9, 32, 64)] == [1, 2, 4, 8]


def test_loading_overlaps():
    assert measures.loading_seconds(1000, 100, 4, "dynamic") == 10
    assert measures.loading_seconds(1000, 100, 20, "dynamic") == 20
    assert measures.loading_seconds(1000, 100, 4, "radix") == 12
    with pytest.raises(ValueError):
        measures.loading_seconds(1, 1, 1, "bubble")


def test_break_even():
    assert measures.break_even(0, 10, 9, 7) == 4
    assert measures.break_even(0, 4, 4, 4) is None
    assert measures.break_even(5, 2, 4, 2) == 1


def test_cache_simulator_on_a_toy_trace(spark):
    trace = [0, 0, 64, 128, 0, 64]  # blocks 0,0,1,2,0,1 in two sets: 0 | 1
    rows = spark.createDataFrame(list(enumerate(trace)), "pos long, id long")
    held, misses = {}, 0
    for x in trace:
        b = x // 64
        misses += held.get(b % 2) != b
        held[b % 2] = b
    assert tuple(measures.miss_ratio(rows, 64, 2).first()) == (6, misses)


def test_phase_clock(spark):
    clock = measures.PhaseClock("g", "bfs", {"layout": "grid"})
    with clock.phase("preprocess"):
        pass
    clock.add("algorithm", 2.0)
    assert clock.total() >= 2 and clock.frame(spark).count() == 2
    with pytest.raises(ValueError), clock.phase("lunch"):
        pass


def test_a_layout_is_made_once_and_counts_in_each_run(spark, monkeypatch):
    from edgeworks.plans import workloads

    made = []
    real = workloads.prepare

    def counted(*args):
        made.append(real(*args))
        made[-1].seconds["preprocess"] = 1000.0
        return made[-1]

    monkeypatch.setattr(workloads, "prepare", counted)
    monkeypatch.setattr(workloads.alg, "prepare", None)  # no algorithm makes a layout of its own
    monkeypatch.setattr(workloads, "CANDIDATES", {"bfs": ("edge_array", "list_push"), "spmv": ("edge_array", "list_push")})
    edges = spark.createDataFrame([(0, 1, 1), (1, 2, 1), (0, 2, 1)], "src long, dst long, w long")
    rows = workloads.best_and_regret(spark, lambda: edges, "toy", ("bfs", "spmv")).collect()
    assert len(made) == 2 and [r["algorithm"] for r in rows] == ["bfs", "spmv"]
    assert all(r["best_total"] > 1000 and r["regret"] >= 0 for r in rows)
