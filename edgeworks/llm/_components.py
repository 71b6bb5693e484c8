"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgeworks.plans.session import stored

AT_ONCE = 500_000  # links of two longs


def _tidy(links: DataFrame) -> DataFrame:
    return links.filter("a <> b").distinct()


def _large(links: DataFrame) -> DataFrame:
    """Every greater neighbour of a node is linked to the node's least neighbour."""
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = F.least(F.min("b").over(Window.partitionBy("a")), F.col("a"))
    return both.withColumn("m", least).filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small(links: DataFrame) -> DataFrame:
    """A node and its lesser neighbours are linked to the least of them."""
    down = links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    moved = down.withColumn("m", F.min("b").over(Window.partitionBy("a")))
    return moved.select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct(F.col("a").alias("a"), F.col("m").alias("b")))).alias("x")).select("x.a", "x.b")


def _at_once(links: DataFrame) -> DataFrame:
    """The components of a table of bounded size, by one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while (y := parent[x]) != x:
                parent[x] = parent[y]
                x = y
            return x

        for batch in batches:
            for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                a, b = root(parent.setdefault(a, a)), root(parent.setdefault(b, b))
                parent[max(a, b)] = min(a, b)
        nodes = list(parent)
        yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([root(x) for x in nodes], pa.int64())], names=["node", "comp"])

    return links.coalesce(1).mapInArrow(run, "node long, comp long")


def components(links: DataFrame, rounds: int = 40, at_once: int = AT_ONCE) -> DataFrame:
    """``node, comp`` of every node in ``links`` (``a, b`` longs); ``comp`` is the smallest node reachable.

    Nodes without links have no row. Up to ``at_once`` links are one task's work. Beyond, every round is written to
    the shared folder; windows stream, so no node's neighbours are held at once.
    """
    now, state = _tidy(links.select("a", "b")), None
    if now.limit(at_once + 1).count() <= at_once:
        return _at_once(now)
    for _ in range(rounds):
        now = stored(_tidy(_small(_tidy(_large(now)))))
        seen = tuple(now.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if seen == state:
            break
        state = seen
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("comp")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("comp"))).distinct()
