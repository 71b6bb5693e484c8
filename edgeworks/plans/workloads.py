"""Workloads run end to end: seconds by phase, the best of several configurations, and the regret of the advisor's choice."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.operators import algorithms as alg
from edgeworks.operators import layouts
from edgeworks.operators.config import PRESETS, Config
from edgeworks.operators.engine import Prepared, prepare
from edgeworks.plans import advisor, measures
from edgeworks.plans.session import discard, stored, write_stored
from edgeworks.sources import graphs

CANDIDATES: dict[str, tuple[str, ...]] = {
    "bfs": ("edge_array", "list_push", "vertex_switching", "grid_push_owned"),
    "wcc": ("edge_array", "list_push", "grid_push_owned"),
    "sssp": ("edge_array", "list_push"),
    "pagerank": ("edge_array", "list_push", "list_pull", "grid_pull_owned"),
    "spmv": ("edge_array", "list_push", "grid_push_owned"),
}


def _config(algorithm: str, name: str) -> Config:
    """Components travel each edge both ways, so their layouts are of their own."""
    return replace(PRESETS[name], undirected=True) if algorithm == "wcc" else PRESETS[name]


def _runs(algorithm: str, edges: DataFrame, n: int, config: Config, prepared: Prepared | None = None) -> alg.Run:
    if algorithm in ("bfs", "sssp"):
        return getattr(alg, algorithm)(edges, n, graphs.busiest(edges), config, prepared=prepared)
    return getattr(alg, algorithm)(edges, n, config, prepared=prepared)


def account(clock: measures.PhaseClock, edges: DataFrame, n: int, algorithm: str, config: Config, prepared: Prepared | None = None) -> measures.PhaseClock:
    """One run on a loaded graph: pre-processing, partitioning, the algorithm, and storing its result.

    What took to make a graph that is ``prepared`` already counts as if it were made here.
    """
    prepared = prepared or prepare(edges, n, config)
    for phase, secs in prepared.seconds.items():
        clock.add(phase, secs)
    with clock.phase("algorithm"):
        held = _runs(algorithm, edges, n, config, prepared).result.persist()
        held.count()
    with clock.phase("store"):
        path = write_stored(held)
    discard(edges.sparkSession, path)
    held.unpersist()
    return clock


def clocks(graph: Callable[[], DataFrame], name: str, algorithm: str, names: tuple[str, ...]) -> list[measures.PhaseClock]:
    """A clock for each configuration; loading is timed once and counts in each."""
    began = time.perf_counter()
    edges = stored(graph())
    n = graphs.size_of(edges)
    load = time.perf_counter() - began
    out = []
    for config in names:
        clock = measures.PhaseClock(name, algorithm, {"config": config})
        clock.add("load", load)
        out.append(account(clock, edges, n, algorithm, _config(algorithm, config)))
    return out


def sweep(spark: SparkSession, graph: Callable[[], DataFrame], name: str, algorithm: str, names: tuple[str, ...]) -> DataFrame:
    """``graph, algorithm, config, phase, secs, total, ratio``: the ratio is the total over the least total."""
    found = clocks(graph, name, algorithm, names)
    least = min(c.total() for c in found)
    rows = [(name, algorithm, c.config["config"], phase, float(s), float(c.total()), float(c.total() / least)) for c in found for phase, s in c.seconds.items()]
    return spark.createDataFrame(rows, "graph string, algorithm string, config string, phase string, secs double, total double, ratio double")


def totals(graph: Callable[[], DataFrame], name: str, algorithms: tuple[str, ...]) -> tuple[DataFrame, dict[str, dict[str, float]]]:
    """The loaded graph, and the end-to-end seconds of each algorithm by configuration.

    The graph is loaded once and each layout is made once; both count whole in every run that uses them.
    """
    began = time.perf_counter()
    edges = stored(graph())
    n = graphs.size_of(edges)
    load = time.perf_counter() - began
    uses: dict[Config, list[tuple[str, str]]] = {}
    for algorithm in algorithms:
        for config in CANDIDATES[algorithm]:
            uses.setdefault(_config(algorithm, config), []).append((algorithm, config))
    out: dict[str, dict[str, float]] = {a: {} for a in algorithms}
    for config, runs in uses.items():
        prepared = prepare(edges, n, config)
        for algorithm, label in runs:
            clock = measures.PhaseClock(name, algorithm, {"config": label})
            clock.add("load", load)
            out[algorithm][label] = account(clock, edges, n, algorithm, config, prepared).total()
    return edges, out


def best_and_regret(spark: SparkSession, graph: Callable[[], DataFrame], name: str, algorithms: tuple[str, ...] = ("bfs", "pagerank", "spmv")) -> DataFrame:
    """``graph, algorithm, best, best_total, advised, advised_total, regret``: regret is how much more the advised layout and flow take than the best."""
    edges, spent = totals(graph, name, algorithms)
    size = measures.profile(edges).first()
    profile = advisor.Profile(float(size["v"]), float(size["e"]))
    rows = []
    for algorithm in algorithms:
        advised, _ = advisor.recommend(profile, algorithm)
        names, found = CANDIDATES[algorithm], spent[algorithm]
        alike = [x for x in names if (PRESETS[x].layout, PRESETS[x].sync) == (advised.layout, advised.sync)] or [x for x in names if PRESETS[x].layout == advised.layout]
        best = min(names, key=found.get)
        rows.append((name, algorithm, best, float(found[best]), alike[0], float(found[alike[0]]), float(found[alike[0]] / found[best] - 1)))
    return spark.createDataFrame(rows, "graph string, algorithm string, best string, best_total double, advised string, advised_total double, regret double")


def build_slope(spark: SparkSession, sizes: tuple[int, ...]) -> DataFrame:
    """``builder, slope``: log-log slope of a builder's seconds over the number of edges of random graphs of 2^size vertices."""
    rows = []
    for size in sizes:
        edges = stored(graphs.rmat(spark, size).withColumn("w", F.lit(1).cast("long")))
        k = edges.count()
        for builder in layouts.BUILD:
            began = time.perf_counter()
            layouts.adjacency(edges, "out", builder).write.format("noop").mode("overwrite").save()
            rows.append((builder, float(k), time.perf_counter() - began))
    points = spark.createDataFrame(rows, "builder string, edges double, secs double")
    out = [(b, measures.slope(points.filter(F.col("builder") == b), "edges", "secs")) for b in layouts.BUILD]
    return spark.createDataFrame(out, "builder string, slope double")
