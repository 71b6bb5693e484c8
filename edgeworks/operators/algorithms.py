"""The six algorithms. Each gives the same rows under every legal configuration.

A graph that ``prepare`` made for the same edges and configuration may be handed in as ``prepared``.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from edgeworks.operators import dense, layouts, retrieval, tail
from edgeworks.operators.config import Config
from edgeworks.operators.engine import (
    BITMAP_VERTICES, BROADCAST_ROWS, Log, Prepared, bits_of, broadcasts, fixed_plans, messages, pick_flow, prepare, pull_level, reach, small,
)
from edgeworks.plans.session import discard, read_stored, reliable, stored, write_stored

SCALE = 10**12  # units of the mean rank
FOLD_EVERY = 16


@dataclass
class Run:
    result: DataFrame
    log: Log
    prepared: Prepared


class Steps:
    """The state of a loop as stored steps: each adds its rows, and reading all of them is one scan.

    So the plan of a step has the same size at any depth. Every few steps ``fold`` makes one table of them.
    """

    def __init__(self, start: DataFrame, fold=None):
        self.spark: SparkSession = start.sparkSession
        self.schema: StructType = start.schema
        self.paths, self.fold = [write_stored(start)], fold
        self.rows = self.last.count()

    @property
    def last(self) -> DataFrame:
        return read_stored(self.spark, self.schema, self.paths[-1])

    @property
    def all(self) -> DataFrame:
        return read_stored(self.spark, self.schema, *self.paths)

    def add(self, step: DataFrame) -> int:
        """Store a step; its number of rows."""
        if len(self.paths) >= FOLD_EVERY:
            old, at_most = self.paths, int(self.spark.conf.get("spark.sql.shuffle.partitions"))
            whole = self.fold(self.all) if self.fold else self.all.coalesce(at_most)
            self.paths = [write_stored(whole), write_stored(step)]
            discard(self.spark, *old)
        else:
            self.paths.append(write_stored(step))
        self.rows = self.last.count()
        return self.rows


def _touched(p: Prepared, flow: str, frontier_edges: int, need_edges: int) -> int:
    if p.edges is not None or p.cells is not None:
        return p.n_edges
    return frontier_edges if flow == "push" else need_edges


def _ended(n_front: int, max_iters: int) -> None:
    """A loop that stops with work left has no whole answer."""
    if n_front:
        raise RuntimeError(f"{n_front} vertices are still active after {max_iters} iterations")


def _out_edges(frontier: DataFrame, n_front: int, degree: DataFrame) -> int:
    return degree.join(small(frontier.select("id"), n_front), "id").agg(F.sum("deg")).first()[0] or 0


def _reached(got: DataFrame, bound: int | None) -> tuple[DataFrame, int]:
    """Messages, and how many there are at most: counted, unless a bound is known that is small."""
    if bound is not None:
        return got, bound
    got = got.persist()
    return got, got.count()


def _known(got: DataFrame, n_got: int, state: DataFrame) -> DataFrame:
    """The state of the vertices that messages reached: the state is scanned, and shuffled only if they are many."""
    return state.join(small(got.select("id"), n_got), "id", "left_semi")


def _minimum_loop(p: Prepared, start: DataFrame, weighted: bool, max_iters: int, log: Log, degree: DataFrame | None, in_edges: int) -> DataFrame:
    """Propagate minima of value (``weighted``: value + w) until nothing improves; ``start`` is ``id, value``.

    The state is the least of all values a vertex ever had, so a step adds its improvements.
    """
    least = lambda df: df.groupBy("id").agg(F.min("value").alias("value"))
    message = (lambda v, w, s: v + w) if weighted else (lambda v, w, s: v)
    steps = Steps(start, least)
    for step in range(max_iters):
        n_front = steps.rows
        if not n_front:
            break
        began, frontier = time.time(), steps.last
        if degree is None and tail.fits(step if weighted else 4 * step, p.n_edges, p.n, n_front if weighted else None):
            n_new = steps.add(tail.rest_of_minima(p.travelled, weighted, least(steps.all), frontier, max_iters - step))
            log.add(step + 1, "tail", n_front, p.n_edges, n_new, time.time() - began)
            break
        front_edges = _out_edges(frontier, n_front, degree) if degree is not None else 0
        flow = pick_flow(p.config, front_edges, p.n_edges)
        got, n_got = _reached(messages(p, frontier, n_front, flow, message, F.min), reach(p, n_front, flow))
        old = least(_known(got, n_got, steps.all)).withColumnRenamed("value", "old")
        new = got.join(small(old, n_got), "id", "left").filter("old is null or msg < old").select("id", F.col("msg").alias("value"))
        n_new = steps.add(new)
        got.unpersist()
        log.add(step + 1, flow, n_front, _touched(p, flow, front_edges, in_edges), n_new, time.time() - began)
    else:
        _ended(steps.rows, max_iters)
    return least(steps.all)


def bfs(edges: DataFrame, n: int, source: int, config: Config, max_iters: int = 1_000_000, counted: bool = False, prepared: Prepared | None = None) -> Run:
    """``id, depth, parent``: a breadth-first tree; the parent is the least vertex of the level before.

    A source outside the graph gives its own row alone. ``counted`` logs the edges that each step looks at.
    """
    p = prepared or prepare(edges, n, config)
    log = Log()
    spark = edges.sparkSession
    both = layouts.undirect(edges) if config.undirected else edges
    degree = stored(layouts.degrees(both)) if counted or config.flow == "push_pull" else None
    steps = Steps(spark.createDataFrame([(source, 0, None)], "id long, depth int, parent long"))
    by_bits = p.ins is not None and n <= BITMAP_VERTICES
    visited = bits_of(steps.last.select("id"), n) if by_bits else None
    front = visited
    for step in range(max_iters):
        n_front = steps.rows
        if not n_front:
            break
        began, frontier = time.time(), steps.last
        if degree is None and tail.fits(step, p.n_edges, n, n_front):
            n_new = steps.add(tail.rest_of_tree(p.travelled, steps.all, step, max_iters - step))
            log.add(step + 1, "tail", n_front, p.n_edges, n_new, time.time() - began)
            break
        front_edges = _out_edges(frontier, n_front, degree) if degree is not None else 0
        flow = pick_flow(config, front_edges, p.n_edges)
        looked = p.n_edges
        if flow == "pull" and by_bits:
            early = config.early_stop and config.sorted_lists  # only in sorted lists is the first hit the least
            seen = pull_level(p, front, visited, early).persist()
            looked = seen.filter("id is null").agg(F.sum("looked")).first()[0] or 0
            got = seen.filter("id is not null").groupBy("id").agg(F.min("msg").alias("msg"))
            new = got.select("id", F.lit(step + 1).alias("depth"), F.col("msg").alias("parent"))
        else:
            active = frontier.select("id", F.col("id").alias("value"))
            seen, n_got = _reached(messages(p, active, n_front, flow, lambda v, w, s: v, F.min), reach(p, n_front, flow))
            known = _known(seen, n_got, steps.all.select("id"))
            new = seen.join(small(known, n_got), "id", "left_anti").select("id", F.lit(step + 1).alias("depth"), F.col("msg").alias("parent"))
        n_new = steps.add(new)
        seen.unpersist()
        if by_bits:
            front = bits_of(steps.last.select("id"), n)
            visited = visited | front
        log.add(step + 1, flow, n_front, _touched(p, flow, front_edges, looked), n_new, time.time() - began)
    else:
        _ended(steps.rows, max_iters)
    return Run(steps.all, log, p)


def wcc(edges: DataFrame, n: int, config: Config, max_iters: int = 1_000_000, counted: bool = False, prepared: Prepared | None = None) -> Run:
    """``id, component`` of every vertex that has an edge; the component is its least id.

    Edge arrays and grids use each edge both ways as they go; lists are built with both.
    """
    config = replace(config, undirected=True)
    p = prepared or prepare(edges, n, config)
    log, both = Log(), layouts.undirect(edges)
    start = both.select(F.col("src").alias("id")).distinct().select("id", F.col("id").alias("value"))
    degree = stored(layouts.degrees(both)) if counted or config.flow == "push_pull" else None
    out = _minimum_loop(p, start, False, max_iters, log, degree, p.n_edges)
    return Run(out.select("id", F.col("value").alias("component")), log, p)


def sssp(edges: DataFrame, n: int, source: int, config: Config, max_iters: int = 1_000_000, counted: bool = False, prepared: Prepared | None = None) -> Run:
    """``id, dist`` of every vertex reached; weights are integers of 0 and more."""
    if not edges.filter("w < 0 or w is null").isEmpty():
        raise ValueError("weights must be 0 or more")
    p, log = prepared or prepare(edges, n, config), Log()
    start = edges.sparkSession.createDataFrame([(source, 0)], "id long, value long")
    degree = stored(layouts.degrees(edges)) if counted or config.flow == "push_pull" else None
    out = _minimum_loop(p, start, True, max_iters, log, degree, p.n_edges)
    return Run(out.select("id", F.col("value").alias("dist")), log, p)


def rank_type(n: int) -> str:
    """Ranks are integers of 1/SCALE of the mean rank; their sum over n vertices must fit."""
    return "long" if n * SCALE < 1 << 63 else "decimal(38,0)"


def _div(a: Column, b: Column | int, kind: str) -> Column:
    """a div b, also where a long cannot hold a."""
    b = F.lit(b).cast(kind) if isinstance(b, int) else b.cast(kind)
    if kind == "long":
        return F.call_function("div", a, b)
    return ((a - F.pmod(a, b)) / b).cast(kind)


def _percent(a: Column, percent: int, kind: str) -> Column:
    """percent * a div 100; of a long the hundreds come first, for the whole product may not fit."""
    times = lambda x: (F.lit(percent).cast(kind) * x).cast(kind)
    if kind == "long":
        return times(_div(a, 100, kind)) + _div(times(F.pmod(a, F.lit(100).cast(kind))), 100, kind)
    return _div(times(a), 100, kind)


def pagerank(edges: DataFrame, n: int, config: Config, iters: int = 10, damping_percent: int = 85, dangling: str = "drop", numeric: str = "fixed", kind: str | None = None, prepared: Prepared | None = None) -> Run:
    """``id, rank`` of all n vertices; ``fixed`` counts in integers of 1e-12 of the mean rank (so at any n), and its sums have no order.

    ``dangling='spread'`` gives the rank of vertices without out-edges to all alike. ``double`` ranks add up to 1.
    """
    p, log = prepared or prepare(edges, n, config), Log()
    spark = edges.sparkSession
    fixed = numeric == "fixed"
    kind = (kind or rank_type(n)) if fixed else "double"
    one = SCALE if fixed else 1.0 / max(1, n)
    div = (lambda a, b: _div(a, b, kind)) if fixed else (lambda a, b: a / b)
    base = one * (100 - damping_percent) // 100 if fixed else one * (1 - damping_percent / 100)
    owned = bool(p.routes)
    with fixed_plans(spark):
        ids = spark.range(n).join(layouts.degrees(edges), "id", "left")
        if owned:  # the states lie with their owners too, so sums meet them without an exchange
            ids = ids.withColumn("owner", p.own("id")).repartitionById(p.parts, F.col("owner"))
        # elsewhere they lie by their ids, so only sums are moved to them
        ids = (reliable(ids) if owned else stored(ids).repartition("id").sortWithinPartitions("id")).persist()
        key = ["owner", "id"] if owned else ["id"]
        flow = "pull" if config.flow == "pull" else "push"
        sender = dense.Sender(p, flow) if kind == "long" and not config.undirected and broadcasts(p, n) else None
        state = ids.select("id", "deg", F.lit(one).cast(kind).alias("rank"))
        schema, path = state.schema, None
        for step in range(iters):
            began = time.time()
            active = state.filter("deg is not null").select("id", div(F.col("rank"), F.col("deg")).alias("value"))
            add = (lambda m: F.sum(m).cast(kind)) if fixed else F.sum
            got = sender.sums(dense.values_of(active, n)) if sender else messages(p, active, n, flow, lambda v, w, s: v, add, keep_owner=owned)
            lost = 0
            if dangling == "spread":
                gone = state.filter("deg is null").agg(F.sum("rank")).first()[0] or 0
                lost = int(gone) // n if fixed else float(gone) / n
            total = F.coalesce(F.col("msg"), F.lit(0).cast(kind)) + F.lit(lost).cast(kind)
            rank = F.lit(base).cast(kind) + (_percent(total, damping_percent, kind) if fixed else total * (damping_percent / 100))
            before, path = path, write_stored(ids.join(got, key, "left").select("id", "deg", rank.cast(kind).alias("rank")))
            state = read_stored(spark, schema, path)
            if before:
                discard(spark, before)
            log.add(step + 1, config.flow, n, p.n_edges, n, time.time() - began)
        ids.unpersist()
        if sender:
            sender.close()
    return Run(state.select("id", "rank"), log, p)


def spmv(edges: DataFrame, n: int, config: Config, x: DataFrame | None = None, transpose: bool = False, prepared: Prepared | None = None) -> Run:
    """``id, y``: y[dst] = sum of w * x[src] (transposed: the other way) in one pass."""
    if transpose:
        edges = layouts.reverse(edges)
    p = prepared or prepare(edges, n, config)
    x = edges.sparkSession.range(n).select("id", (1 + F.col("id") % 7).alias("x")) if x is None else x
    got = messages(p, x.select("id", F.col("x").alias("value")), n, "pull" if config.flow == "pull" else "push", lambda v, w, s: v * w, F.sum)
    return Run(got.select("id", F.col("msg").alias("y")), Log(), p)


def als_fixed(ratings: DataFrame, iters: int = 2, reg: int = 1, scale: int = 1_000_000) -> tuple[DataFrame, DataFrame]:
    """Rank 1 in integers of 1/scale: ``id, f`` of users and of items. ``ratings`` are ``src`` (user), ``dst`` (item), ``w``.

    Each half-step solves one side in closed form from the other; both copies of the ratings lie with the side they solve.
    """
    by = {side: reliable(ratings.repartition(side)).persist() for side in ("src", "dst")}
    item = ratings.select(F.col("dst").alias("id")).distinct().select("id", F.lit(scale).cast("long").alias("f"))
    user = None
    for _ in range(iters):
        user = reliable(_half(by["src"], item, "src", "dst", reg, scale))
        item = reliable(_half(by["dst"], user, "dst", "src", reg, scale))
    return user, item


def _half(rows: DataFrame, other: DataFrame, own: str, far: str, reg: int, scale: int) -> DataFrame:
    sums = rows.join(other, F.col(far) == F.col("id")).groupBy(F.col(own).alias("out")).agg(F.sum(F.col("w") * F.col("f")).alias("b"), F.sum(F.col("f") * F.col("f")).alias("a"))
    return sums.select(F.col("out").alias("id"), F.expr(f"(b * {scale}L) div (a div {scale}L + {reg * scale}L)").alias("f"))


def als_rmse(ratings: DataFrame, user: DataFrame, item: DataFrame, scale: int = 1_000_000) -> DataFrame:
    """``n, squared``: number of ratings and the sum of squared errors in 1/scale² units, divided by scale."""
    joined = ratings.join(user.select(F.col("id").alias("src"), F.col("f").alias("u")), "src").join(item.select(F.col("id").alias("dst"), F.col("f").alias("v")), "dst")
    error = joined.select(F.expr(f"w * {scale}L - (u * v) div {scale}L").alias("e"))
    return error.agg(F.count(F.lit(1)).alias("n"), F.sum(F.expr(f"(e * e) div {scale}L")).alias("squared"))


def als(ratings: DataFrame, rank: int = 4, iters: int = 3, reg: float = 0.1) -> tuple[DataFrame, DataFrame]:
    """Factors ``id, f array<double>`` of users and items. Gram sums are native; the small solves run in Arrow batches."""
    by = {side: reliable(ratings.repartition(side)).persist() for side in ("src", "dst")}
    seedling = F.array(*[F.lit(1.0) + F.pmod(F.xxhash64("id", F.lit(k)), F.lit(1000)) / 2000.0 for k in range(rank)])
    item = ratings.select(F.col("dst").alias("id")).distinct().select("id", seedling.alias("f"))
    user = None

    @F.pandas_udf("array<double>")
    def solve(gram: pd.Series, right: pd.Series, n: pd.Series) -> pd.Series:
        if not len(gram):
            return pd.Series([], dtype=object)
        g = np.zeros((len(gram), rank, rank))
        upper = np.triu_indices(rank)
        flat = np.stack(gram.to_numpy())
        g[:, upper[0], upper[1]] = flat
        g[:, upper[1], upper[0]] = flat
        g += reg * n.to_numpy()[:, None, None] * np.eye(rank)
        return pd.Series(list(np.linalg.solve(g, np.stack(right.to_numpy())[:, :, None])[:, :, 0]))

    def half(rows: DataFrame, other: DataFrame, own: str, far: str) -> DataFrame:
        pairs = [(i, j) for i in range(rank) for j in range(i, rank)]
        sums = rows.join(other, F.col(far) == F.col("id")).groupBy(F.col(own).alias("out")).agg(
            F.array(*[F.sum(F.col("f")[i] * F.col("f")[j]) for i, j in pairs]).alias("gram"),
            F.array(*[F.sum(F.col("w") * F.col("f")[i]) for i in range(rank)]).alias("right"), F.count(F.lit(1)).alias("n"))
        return sums.select(F.col("out").alias("id"), solve("gram", "right", "n").alias("f"))

    for _ in range(iters):
        user = reliable(half(by["src"], item, "src", "dst"))
        item = reliable(half(by["dst"], user, "dst", "src"))
    return user, item


def dot(a: str, b: str):
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def rmse(ratings: DataFrame, user: DataFrame, item: DataFrame) -> float:
    joined = ratings.join(user.select(F.col("id").alias("src"), F.col("f").alias("u")), "src").join(item.select(F.col("id").alias("dst"), F.col("f").alias("v")), "dst")
    return joined.agg(F.sqrt(F.avg(F.pow(F.col("w") - dot("u", "v"), 2)))).first()[0]


def recommend(user: DataFrame, item: DataFrame, k: int = 5) -> DataFrame:
    """``user, item, score``: each user's k best items, the lesser item on ties."""
    return retrieval.top_items(user, item, k)


def tree_paths(tree: DataFrame) -> DataFrame:
    """``id, path``: ids from the source, joined by '>', by following parents; each round doubles what a path holds."""
    depth = tree.agg(F.max("depth")).first()[0] or 0
    out = tree.select("id", F.col("parent").alias("up"), F.col("id").cast("string").alias("path"))
    for _ in range(depth.bit_length()):
        ahead = out.select(F.col("id").alias("up"), F.col("up").alias("next"), F.col("path").alias("head"))
        out = reliable(out.join(ahead, "up", "left").select("id", F.col("next").alias("up"), F.concat_ws(">", "head", "path").alias("path")))
    return out.select("id", "path")
