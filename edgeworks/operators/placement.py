"""Placement of edges beside the vertices they write to, over a few memory nodes (on a cluster: executors or racks)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def bounds(edges: DataFrame, n: int, nodes: int, balance: str = "edges", buckets: int = 4096) -> list[tuple[int, int, int]]:
    """``(node, lo, hi)``: contiguous id ranges of about equal in-edges, vertices, or the sum of both.

    In-edges are counted in at most ``buckets`` equal id ranges; then those few ranges that hold a cut are split
    again, until each cut is at a single id. The driver sees no more than ``buckets`` counts of a range at once.
    """
    def weights(lo: int, hi: int) -> list[tuple[int, int, int]]:
        """``(from, to, weight)`` of the equal parts of the ids [lo, hi)."""
        size = max(1, -(-(hi - lo) // buckets))
        counted = {}
        if balance != "vertices":
            rows = edges.filter((F.col("dst") >= lo) & (F.col("dst") < hi)).groupBy(F.expr(f"(dst - {lo}L) div {size}L").alias("b")).agg(F.count(F.lit(1)).alias("e")).collect()
            counted = {r["b"]: r["e"] for r in rows}
        out = []
        for b, x in enumerate(range(lo, hi, size)):
            y = min(hi, x + size)
            out.append((x, y, {"edges": counted.get(b, 0), "vertices": y - x, "both": counted.get(b, 0) + y - x}[balance]))
        return out

    parts: dict[tuple[int, int], list[tuple[int, int, int]]] = {}

    def cut(lo: int, hi: int, run: int, share: int) -> int:
        """The end of the first id of [lo, hi) at which ``nodes`` times the running weight reaches ``share``; ``run`` lies ahead of lo."""
        if (lo, hi) not in parts:
            parts[lo, hi] = weights(lo, hi)
        for x, y, w in parts[lo, hi]:
            if (run + w) * nodes >= share:
                return y if y - x == 1 else cut(x, y, run, share)
            run += w
        return hi

    parts[0, n] = weights(0, n)
    total = sum(w for *_, w in parts[0, n])
    ends = [cut(0, n, 0, total * (node + 1)) for node in range(nodes - 1)] + [n]
    return [(node, lo, hi) for node, (lo, hi) in enumerate(zip([0, *ends], ends, strict=False))]


def node_of(column: str, ranges: list[tuple[int, int, int]]) -> Column:
    """The node of an id: its place among the bounds, of which there are as many as nodes."""
    out = F.lit(ranges[-1][0])
    for node, _, hi in reversed(ranges[:-1]):
        out = F.when(F.col(column) < hi, F.lit(node)).otherwise(out)
    return out.cast("int")


def settle(edges: DataFrame, own: Callable[[str], Column], nodes: int, local_first: bool = True) -> DataFrame:
    """Edges with ``owner`` and ``remote``: each in the partition of its target's node, local sources first."""
    placed = edges.withColumns({"owner": own("dst"), "remote": own("src") != own("dst")})
    return placed.repartitionById(nodes, F.col("owner")).sortWithinPartitions("owner", *(["remote"] if local_first else []), "src")


def partition(edges: DataFrame, n: int, nodes: int, balance: str = "edges", local_first: bool = True) -> tuple[DataFrame, list[tuple[int, int, int]]]:
    """Edges settled by the bounds that balance the nodes, and those bounds."""
    ranges = bounds(edges, n, nodes, balance)
    return settle(edges, lambda c: node_of(c, ranges), nodes, local_first), ranges


def interleave(edges: DataFrame, nodes: int) -> DataFrame:
    """Edges with ``node``: spread evenly and at random, by a hash of both ends, each node's in one partition."""
    node = F.pmod(F.xxhash64("src", "dst"), F.lit(nodes)).cast("int")
    return edges.withColumn("node", node).repartitionById(nodes, F.col("node"))


def quality(edges: DataFrame, ranges: list[tuple[int, int, int]]) -> DataFrame:
    """``node, edges, remote``: edges of each node and those whose source lies on another."""
    placed = edges.select(node_of("dst", ranges).alias("node"), node_of("src", ranges).alias("from"))
    return placed.groupBy("node").agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("from") != F.col("node")).alias("remote"))


def refine(edges: DataFrame, assigned: DataFrame, nodes: int, slack_percent: int = 10, rounds: int = 3) -> DataFrame:
    """``id, node``: move vertices to the node of most neighbours while it has room; label propagation under a cap.

    Room is given out by a hash order inside (node wished for, bucket), so no node's wishes meet in one task.
    """
    from pyspark.sql import Window

    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    now, buckets = assigned, 16
    total = assigned.count()
    cap = -(-total * (100 + slack_percent) // (100 * nodes))
    for r in range(rounds):
        votes = both.join(now, F.col("dst") == F.col("id")).groupBy("src", "node").agg(F.count(F.lit(1)).alias("k"))
        wish = votes.groupBy(F.col("src").alias("id")).agg(F.max(F.struct("k", -F.col("node"))).alias("m")).select("id", (-F.col("m")["col2"]).cast("int").alias("want"))
        load = {x["node"]: x["n"] for x in now.groupBy("node").agg(F.count(F.lit(1)).alias("n")).collect()}
        room = F.create_map(*[F.lit(x) for v in range(nodes) for x in (v, max(0, cap - load.get(v, 0)) // buckets)])
        moving = now.join(wish, "id", "left").withColumns({"want": F.coalesce("want", "node"), "b": F.pmod(F.xxhash64("id"), F.lit(buckets))})
        turn = Window.partitionBy("want", "b", F.col("want") != F.col("node")).orderBy(F.xxhash64("id", F.lit(r)), "id")
        moving = moving.withColumn("place", F.row_number().over(turn))
        now = moving.select("id", F.when((F.col("want") != F.col("node")) & (F.col("place") <= F.element_at(room, F.col("want"))), F.col("want")).otherwise(F.col("node")).alias("node"))
    return now
