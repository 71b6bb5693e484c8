"""Cost measures: phases, simulated cache misses, conflicts, reallocations, placement, loading, amortisation, profiles."""

from __future__ import annotations

import math
import time
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeworks.operators import layouts, placement
from edgeworks.plans.session import reliable

RUN = "run_id string, graph string, algorithm string, config map<string,string>, iter int, phase string, metric string, value double"
PHASES = ("load", "preprocess", "partition", "algorithm", "store")


class PhaseClock:
    """Seconds by phase. Work done inside a phase must be materialised there, or it counts in a later one."""

    def __init__(self, graph: str, algorithm: str, config: dict[str, str]):
        self.run_id, self.graph, self.algorithm, self.config, self.seconds = uuid.uuid4().hex[:12], graph, algorithm, config, {}

    @contextmanager
    def phase(self, name: str):
        if name not in PHASES:
            raise ValueError(f"{name!r} is none of {PHASES}")
        began = time.perf_counter()
        yield
        self.add(name, time.perf_counter() - began)

    def add(self, name: str, secs: float) -> None:
        self.seconds[name] = self.seconds.get(name, 0.0) + secs

    def total(self) -> float:
        return sum(self.seconds.values())

    def ratio(self, other: PhaseClock) -> float:
        return self.total() / other.total()

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(self.run_id, self.graph, self.algorithm, {k: str(v) for k, v in self.config.items()}, None, p, "secs", float(s)) for p, s in self.seconds.items()]
        return spark.createDataFrame(rows, RUN)


def arrival(edges: DataFrame) -> Column:
    """A total order that stands for the order of arrival, the same in every engine."""
    return F.md5(F.concat_ws("-", F.col("src").cast("string"), F.col("dst").cast("string")).cast("binary"))


def trace(edges: DataFrame, layout: str, n: int, ranges: int = 16) -> DataFrame:
    """``pos, id``: the vertex states that one all-active step touches, in the order of the layout.

    The order comes from a range sort with numbered partitions, not from a global window.
    """
    key = arrival(edges)
    orders = {
        "edge_array": [key, "src", "dst"],
        "adjacency": ["src", key, "dst"],
        "sorted_adjacency": ["src", "dst"],
        "grid": [layouts.range_of("src", n, ranges), layouts.range_of("dst", n, ranges), key, "src", "dst"],
    }
    ranked = edges.select("src", "dst").orderBy(*orders[layout]).select("src", "dst", F.monotonically_increasing_id().alias("p"))
    return ranked.select(F.inline(F.array(F.struct((2 * F.col("p")).alias("pos"), F.col("src").alias("id")), F.struct((2 * F.col("p") + 1).alias("pos"), F.col("dst").alias("id")))))


def miss_ratio(accesses: DataFrame, block: int = 64, sets: int = 64) -> DataFrame:
    """``accesses, misses`` of a direct-mapped cache: an access misses if the one before it in its set had another block."""
    at = accesses.select("pos", F.expr(f"id div {block}L").alias("b")).withColumn("s", F.col("b") % sets)
    before = F.lag("b").over(Window.partitionBy("s").orderBy("pos"))
    return at.withColumn("before", before).agg(F.count(F.lit(1)).alias("accesses"), F.count_if(F.col("before").isNull() | (F.col("before") != F.col("b"))).alias("misses"))


def update_conflicts(sent: DataFrame) -> DataFrame:
    """``messages, targets`` of messages to ``dst``; messages beyond one per target would wait for a lock."""
    per = sent.groupBy("dst").agg(F.count(F.lit(1)).alias("k"))
    return per.agg(F.sum("k").alias("messages"), F.count(F.lit(1)).alias("targets"))


def reallocations(edges: DataFrame, first: int = 1) -> DataFrame:
    """``reallocs`` of lists that start with room for ``first`` and double when full."""
    deg = layouts.degrees(edges)
    need = F.ceil(F.log2(F.greatest(F.col("deg"), F.lit(first)) / F.lit(float(first))))
    return deg.agg(F.sum(need).cast("long").alias("reallocs"))


def loading_seconds(size: float, bandwidth: float, build: float, builder: str, first_pass: float = 0.4, overlap: float = 0.5) -> float:
    """Loading with pre-processing: dynamic overlaps whole, count sort its first pass, radix a part (both parameters)."""
    load = size / bandwidth
    if builder == "dynamic":
        return max(load, build)
    if builder == "count_sort":
        return max(load, build * first_pass) + build * (1 - first_pass)
    if builder == "radix":
        return load + build * (1 - overlap)
    raise ValueError(builder)


def break_even(pre_a: float, run_a: float, pre_b: float, run_b: float) -> int | None:
    """Runs after which b, with more pre-processing and faster runs, is cheaper in all; None if never."""
    if pre_b <= pre_a and run_b <= run_a:
        return 1
    return math.floor((pre_b - pre_a) / (run_a - run_b)) + 1 if run_a > run_b else None


def profile(edges: DataFrame) -> DataFrame:
    """``v, e, max_deg, mean_deg_1000``: vertices with an edge, edges, and out-degrees over vertices."""
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct().agg(F.count(F.lit(1)).alias("v"))
    deg = layouts.degrees(edges).agg(F.sum("deg").alias("e"), F.max("deg").alias("max_deg"))
    return ids.join(deg, how="cross").withColumn("mean_deg_1000", F.expr("(1000 * e) div v"))


def hotspot(tree: DataFrame, edges: DataFrame, bounds: list[tuple[int, int, int]]) -> DataFrame:
    """``iter, top, total``: of each step's frontier edges, those that land on the busiest node, and all."""
    sent = edges.join(tree.select(F.col("id").alias("src"), (F.col("depth") + 1).alias("iter")), "src").select("iter", placement.node_of("dst", bounds).alias("node"))
    return sent.groupBy("iter", "node").agg(F.count(F.lit(1)).alias("k")).groupBy("iter").agg(F.max("k").alias("top"), F.sum("k").alias("total"))


def slope(points: DataFrame, x: str, y: str) -> float:
    """Log-log slope of a cost over a size."""
    return points.agg(F.regr_slope(F.log2(y), F.log2(x))).first()[0]


def tune_grid(edges: DataFrame, n: int, candidates: tuple[int, ...], block: int, sets: int) -> int:
    """The candidate number of ranges whose grid has the fewest misses; the least of equals."""
    misses = {k: miss_ratio(reliable(trace(edges, "grid", n, k)), block, sets).first()["misses"] for k in candidates}
    return min(candidates, key=lambda k: (misses[k], k))
