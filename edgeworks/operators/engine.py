"""Traversal steps: what a configuration stores, and how one step's messages travel.

A program is a state per vertex, a message along an edge, and a reduction. The same program runs over an edge
array, lists or a grid, pushed or pulled, with messages shuffled to their reducer (shared) or reduced where
the edges lie (owned). All give the same rows.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from edgeworks.operators import layouts, placement
from edgeworks.operators.config import Config
from edgeworks.plans.session import reliable, stored

BROADCAST_ROWS = 200_000  # of two longs; longer frontiers and states are delivered by a shuffle
DENSE_TIMES, DENSE_DEGREE = 20, 4  # so many times more senders are broadcast (160 MB) if there are so many edges for each, which then stay where they are
BITMAP_VERTICES = 1 << 26  # a set of vertices as bits takes 8 MB at most; larger graphs pull by joins
PRUNE_ROWS = 4096  # a longer frontier touches most id ranges, so its ranges are not looked up
PRUNE_EDGES = 10_000_000  # fewer edges are read in less time than their ranges are looked up


@contextmanager
def fixed_plans(spark: SparkSession):
    """Known partitionings survive from step to step: no runtime re-planning, and a join on (owner, id) may lie by owner alone."""
    wanted = {"spark.sql.adaptive.enabled": "false", "spark.sql.requireAllClusterKeysForCoPartition": "false"}
    before = {k: spark.conf.get(k) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)


def small(df: DataFrame, rows: int) -> DataFrame:
    """A hint to broadcast, only below the bound."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


@dataclass
class Log:
    """Rows of one run: iteration, flow, frontier, edges touched, found, seconds."""

    rows: list[tuple] = field(default_factory=list)

    def add(self, iteration: int, flow: str, frontier: int, edges: int, found: int, secs: float) -> None:
        self.rows.append((iteration, flow, frontier, edges, found, secs))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "iter int, flow string, frontier long, edges_touched long, found long, secs double")


@dataclass
class Prepared:
    """A graph in the layouts that a configuration needs; tables with an ``owner`` column lie in the partition it names."""

    config: Config
    n: int
    travelled: DataFrame | None = None  # the edges that a search goes along, in no layout
    edges: DataFrame | None = None
    outs: DataFrame | None = None
    ins: DataFrame | None = None
    cells: DataFrame | None = None
    n_edges: int = 0
    max_degree: int = 0  # of out-lists; 0 if it is not known
    parts: int = 1
    own: Callable[[str], Column] | None = None
    routes: dict[str, DataFrame] = field(default_factory=dict)
    bounds: list[tuple[int, int, int]] | None = None
    seconds: dict[str, float] = field(default_factory=dict)

    def block(self, column: str) -> Column:
        return layouts.range_of(column, self.n, self.config.ranges)


def _kept(df: DataFrame) -> DataFrame:
    """A table that keeps its partitioning: checkpointed in the shared folder, with a copy in the executors' memory."""
    return reliable(df).persist(StorageLevel.MEMORY_AND_DISK)


def prepare(edges: DataFrame, n: int, config: Config) -> Prepared:
    """Pre-process, and partition where the configuration asks for it; each phase ends materialised."""
    config.validate()
    spark = edges.sparkSession
    out = Prepared(config, n, parts=int(spark.conf.get("spark.sql.shuffle.partitions")))
    out.own = lambda c: layouts.range_of(c, n, out.parts)
    began = time.time()
    if config.undirected:
        both = layouts.undirect(edges)
        edges = layouts.clean(both) if config.layout == "adjacency" else both
    out.travelled = edges
    if config.placement == "placed":
        edges = reliable(edges)
        out.bounds, out.parts = placement.bounds(edges, n, config.nodes), config.nodes
        out.own = lambda c: placement.node_of(c, out.bounds)
        out.seconds["partition"] = time.time() - began
        began = time.time()
    elif config.placement == "interleaved":
        edges = reliable(placement.interleave(edges, config.nodes).select("src", "dst", "w"))
        out.seconds["partition"] = time.time() - began
        began = time.time()
    placed = config.placement == "placed"
    with fixed_plans(spark):
        if config.layout == "edge_array":
            out.edges = _kept(placement.settle(edges, out.own, out.parts, config.local_first)) if placed else edges if config.placement == "interleaved" else stored(edges.select("src", "dst", "w"))
            out.n_edges = out.edges.count()
        elif config.layout == "grid":
            turned = edges if config.flow == "push" else layouts.reverse(edges)
            take = "dst" if config.flow == "push" else "src"
            held = config.sync == "owned" or placed
            cells = layouts.grid(turned, n, config.ranges, out.own(take) if held else None, parts=out.parts, builder=config.builder)
            out.cells = _kept(cells) if held else stored(cells)
            if held:
                out.routes["cells"] = _routes(out.cells, F.col("row_id" if config.flow == "push" else "col_id"))
            out.n_edges = out.cells.count()
        else:
            both_ways = config.flow == "push_pull" and not config.undirected
            if config.flow in ("push", "push_pull"):
                out.outs = _lists(out, edges, "out", placed, "nbr")
            if config.flow == "pull" or both_ways:
                out.ins = _lists(out, edges, "in", placed or config.sync == "owned", "id")
            if config.flow == "push_pull" and config.undirected:
                out.ins = out.outs  # one set of lists serves both flows
            lists = out.outs if out.outs is not None else out.ins
            sizes = lists.groupBy("id").agg(F.sum("deg").alias("deg")).agg(F.sum("deg"), F.max("deg")).first()
            out.n_edges = sizes[0] or 0
            out.max_degree = (sizes[1] or 0) if out.outs is not None else 0
    out.seconds["preprocess"] = time.time() - began
    return out


def _lists(p: Prepared, edges: DataFrame, direction: str, held: bool, writes: str) -> DataFrame:
    """Lists in their owners' partitions if ``held`` (by the vertex that is written to), else in a directory for each id range."""
    c = p.config
    if held:
        taker = ("dst" if direction == "out" else "src") if writes == "nbr" else "src"
        lists = _kept(layouts.adjacency(edges, direction, c.builder, c.sorted_lists, c.chunk, p.own(taker), p.parts, p.own if c.local_first and c.placement == "placed" else None))
        sender = F.explode(F.transform("nbrs", lambda x: x["nbr"])) if writes == "id" else F.col("id")
        p.routes[direction] = _routes(lists.select("owner", sender.alias("s")), p.block("s"))
        return lists
    lists = layouts.adjacency(edges, direction, c.builder, c.sorted_lists, c.chunk).withColumn("part", layouts.range_of("id", p.n, c.list_ranges))
    return stored(lists if c.builder == "radix" else lists.repartition("part"), "part")


def _routes(table: DataFrame, block: Column) -> DataFrame:
    """``block, owner``: which owners hold edges out of which id range; no more rows than ranges times owners."""
    return stored(table.select(block.alias("block"), "owner").distinct())


def reach(p: Prepared, n_front: int, flow: str) -> int | None:
    """How many vertices a push can reach at most, if that is few enough to broadcast."""
    bound = n_front * p.max_degree
    return bound if flow == "push" and 0 < bound <= BROADCAST_ROWS else None


def pick_flow(config: Config, frontier_edges: int, n_edges: int) -> str:
    """Pull while the frontier's out-edges are more than one in ``alpha`` of all edges; ``mode`` fixes one of the two."""
    if config.flow != "push_pull":
        return config.flow
    if config.mode != "auto":
        return config.mode
    return "pull" if frontier_edges * config.alpha > n_edges else "push"


def deliver(p: Prepared, active: DataFrame, name: str) -> DataFrame:
    """``owner, id, value``: a copy of each state block for every owner that has edges out of it. The edges stay where they are."""
    routes = p.routes[name]
    to = active.withColumn("block", p.block("id")).join(small(routes, p.parts * p.config.ranges), "block")
    return to.select("owner", "id", "value").repartitionById(p.parts, F.col("owner"))


def broadcasts(p: Prepared, n_active: int) -> bool:
    """Whether senders go to all tasks: copying them must cost less than moving blocks of them, or the edges."""
    return n_active <= BROADCAST_ROWS * (DENSE_TIMES if p.n_edges >= DENSE_DEGREE * n_active else 1)


def _sent(p: Prepared, table: DataFrame, name: str, send: str, active: DataFrame, n_active: int) -> DataFrame:
    """``table`` with the ``value`` of its sender ``send``."""
    got = active.select(F.col("id").alias(send), "value")
    if broadcasts(p, n_active):
        return table.join(F.broadcast(got), send)
    if name in p.routes:
        got = deliver(p, active, name).select("owner", F.col("id").alias(send), "value")
        return table.join(got, ["owner", send])
    return table.join(got, send)


def _active_only(p: Prepared, table: DataFrame, column: str, block: Column, active: DataFrame, n_active: int) -> DataFrame:
    """Only the id ranges that hold active vertices: their directories of lists, or their cells."""
    if n_active > PRUNE_ROWS or p.n_edges < PRUNE_EDGES:
        return table
    found = [r[0] for r in active.select(block.alias("b")).distinct().collect()]
    return table.filter(F.col(column).isin(found))


def messages(p: Prepared, active: DataFrame, n_active: int, flow: str, message, reduce, keep_owner: bool = False) -> DataFrame:
    """``id, msg`` of every vertex that a message from ``active`` (``id, value``) reaches.

    ``message(value, w, src)`` is a column along an edge and ``reduce(msg)`` the aggregate.
    """
    value = lambda src: message(F.col("value"), F.col("w"), F.col(src))
    if p.cells is not None:
        # Cells are stored so that src sends and dst (or, transposed, src) receives; the owner's id joins the group key.
        send, take, range_id = ("src", "dst", "row_id") if p.config.flow == "push" else ("dst", "src", "col_id")
        owner = ["owner"] if "cells" in p.routes else []
        cells = _active_only(p, p.cells, range_id, p.block("id"), active, n_active)
        sent = _sent(p, cells.select(*owner, "src", "dst", "w"), "cells", send, active, n_active).select(*owner, F.col(take).alias("to"), value(send).alias("msg"))
    elif p.edges is not None:
        owner = []
        sent = _sent(p, p.edges, "", "src", active, n_active).select(F.col("dst").alias("to"), value("src").alias("msg"))
    elif flow == "push":
        owner = ["owner"] if "out" in p.routes else []
        lists = p.outs if owner else _active_only(p, p.outs, "part", layouts.range_of("id", p.n, p.config.list_ranges), active, n_active)
        reached = _sent(p, lists.select(*owner, "id", "nbrs"), "out", "id", active, n_active)
        sent = reached.select(*owner, F.col("id").alias("src"), "value", F.inline("nbrs")).select(*owner, F.col("nbr").alias("to"), value("src").alias("msg"))
    else:
        owner = ["owner"] if "in" in p.routes else []
        flat = p.ins.select(*owner, F.col("id").alias("to"), F.inline("nbrs"))
        sent = _sent(p, flat, "in", "nbr", active, n_active).select(*owner, "to", value("nbr").alias("msg"))
    keep = owner if keep_owner else []
    return sent.groupBy(*owner, "to").agg(reduce("msg").alias("msg")).select(*keep, F.col("to").alias("id"), "msg")


def bits_of(ids: DataFrame, n: int) -> np.ndarray:
    """A set of vertices as 64-bit words, gathered from one row for each word."""
    words = np.zeros(n // 64 + 1, np.int64)
    word = F.expr("id div 64")
    rows = ids.filter((F.col("id") >= 0) & (F.col("id") < n)).select(word.alias("k"), F.expr("shiftleft(1L, cast(id % 64 as int))").alias("v")).groupBy("k").agg(F.bit_or("v").alias("v")).toArrow()
    words[rows.column("k").to_numpy()] = rows.column("v").to_numpy()
    return words.view(np.uint64)


def has(bits: np.ndarray, ids: np.ndarray) -> np.ndarray:
    return (bits[ids >> 6] >> (ids & 63).astype(np.uint64)) & np.uint64(1) == 1


def first_hits(nbrs: np.ndarray, start: np.ndarray, end: np.ndarray, bits: np.ndarray, early: bool) -> tuple[np.ndarray, np.ndarray]:
    """Of each list nbrs[start:end], the place of its first member that is in the set (or ``end``), and how many were looked at.

    With an early stop a list is read in strides that double, and no further once it has a hit.
    """
    at, found = start.copy(), end.copy()
    live, stride = np.flatnonzero(end > start), 1 if early else max(1, int((end - start).max(initial=1)))
    while len(live):
        size = np.minimum(stride, end[live] - at[live])
        edge = np.concatenate([[0], np.cumsum(size)])
        place = np.repeat(at[live] - edge[:-1], size) + np.arange(edge[-1])
        first = np.minimum.reduceat(np.where(has(bits, nbrs[place]), place, np.iinfo(np.int64).max), edge[:-1])
        hit = first < np.iinfo(np.int64).max
        found[live[hit]] = first[hit]
        at[live] += size
        live = live[~hit & (at[live] < end[live])]
        stride *= 2
    looked = np.minimum(found + 1, end) - start if early else end - start
    return found, looked


def pull_level(p: Prepared, frontier: np.ndarray, visited: np.ndarray, early: bool) -> DataFrame:
    """``id, msg, looked``: the first (in sorted lists the least) in-neighbour of each unvisited vertex that is in the frontier.

    Whole lists are skipped by the bits of visited vertices. One row of each batch, with a null id, has the number of
    edges that were looked at.
    """
    ordered = p.config.sorted_lists

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, lists = batch.column(0).to_numpy(), batch.column(1)
            bound = lists.offsets.to_numpy().astype(np.int64)
            nbrs = lists.values.field(0).to_numpy()
            keep = np.flatnonzero(~has(visited, ids))
            found, looked = first_hits(nbrs, bound[keep], bound[keep + 1], frontier, early)
            hit = found < bound[keep + 1]
            least = nbrs[found[hit]]
            if not ordered and len(least):
                inside = np.where(has(frontier, nbrs), nbrs, np.iinfo(np.int64).max)
                least = np.minimum.reduceat(np.append(inside, np.iinfo(np.int64).max), np.stack([bound[keep[hit]], bound[keep[hit] + 1]], 1).ravel())[::2]
            yield pa.RecordBatch.from_arrays([
                pa.concat_arrays([pa.array(ids[keep[hit]], pa.int64()), pa.nulls(1, pa.int64())]),
                pa.concat_arrays([pa.array(least, pa.int64()), pa.nulls(1, pa.int64())]),
                pa.array(np.append(np.zeros(int(hit.sum()), np.int64), int(looked.sum()))),
            ], names=["id", "msg", "looked"])

    return p.ins.select("id", "nbrs").mapInArrow(run, "id long, msg long, looked long")
