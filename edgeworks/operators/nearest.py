"""The k best others of every vector by inner product, over all pairs: an exact join of blocks.

Vectors lie in cells around pivots, cut to blocks of bounded size. Every block meets every other, nearest first;
a row leaves out a block whose centre and radius show that it holds nothing as good as the row's k-th best so far.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.plans.session import reliable

CHUNK = 512  # rows of a block that are multiplied at once
PIVOTS = 256


class _Best:
    """The k best so far of each vector of a block; ties go to the least id."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, k: int):
        self.ids, self.x, self.k = ids, x, k
        self.norm = np.sqrt((x * x).sum(1))
        self.w = np.full((len(ids), k), -np.inf)
        self.of = np.full((len(ids), k), np.iinfo(np.int64).max)

    def meet(self, ids: np.ndarray, y: np.ndarray, center: np.ndarray, radius: float) -> None:
        """``ids`` ascend, so that the first of equal scores is the least id."""
        most = self.x @ center + self.norm * radius
        live = np.flatnonzero(most + 1e-6 * (1 + np.abs(most)) >= self.w[:, -1])
        for s in range(0, len(live), CHUNK):
            rows = live[s : s + CHUNK]
            score = self.x[rows] @ y.T
            score[self.ids[rows][:, None] == ids[None, :]] = -np.inf
            w, of, at = [self.w[rows]], [self.of[rows]], np.arange(len(rows))
            for _ in range(min(self.k, len(ids))):
                j = score.argmax(1)
                w.append(score[at, j][:, None])
                of.append(np.where(np.isinf(w[-1]), np.iinfo(np.int64).max, ids[j][:, None]))
                score[at, j] = -np.inf
            w, of = np.hstack(w), np.hstack(of)
            order = np.lexsort((of, -w), axis=-1)[:, : self.k]
            self.w[rows], self.of[rows] = np.take_along_axis(w, order, 1), np.take_along_axis(of, order, 1)

    def rows(self) -> pa.RecordBatch:
        found = ~np.isinf(self.w)
        src = np.repeat(self.ids, self.k).reshape(-1, self.k)[found]
        return pa.RecordBatch.from_arrays([pa.array(src), pa.array(self.of[found]), pa.array(self.w[found].astype(np.int64))], names=["src", "dst", "w"])


def best_others(vectors: DataFrame, k: int, size: int = 4096) -> DataFrame:
    """``src, dst, w`` from ``id, v``: unique ids and integer vectors of one length; ``size`` vectors make a block."""
    spark = vectors.sparkSession
    vectors = reliable(vectors.select(F.col("id").cast("long").alias("id"), F.col("v").cast("array<int>").alias("v")))
    n = vectors.count()
    pivots = np.array([r["v"] for r in vectors.orderBy(F.xxhash64("id"), "id").limit(min(PIVOTS, max(1, -(-n // size)))).collect()], float)
    if not n:
        return spark.createDataFrame([], "src long, dst long, w long")
    dim = pivots.shape[1]

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(1).flatten().to_numpy().reshape(-1, dim).astype("<i4")
            cell = ((pivots * pivots).sum(1) - 2 * (x.astype(float) @ pivots.T)).argmin(1)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in x], pa.binary()), pa.array(cell.astype(np.int32))], names=["id", "v", "cell"])

    placed = reliable(vectors.mapInArrow(assign, "id long, v binary, cell int"))
    parts = placed.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / size).alias("parts"))  # one row for each pivot at most
    dealt = placed.join(F.broadcast(parts), "cell").withColumn("block", F.col("cell").cast("long") * (1 << 32) + F.pmod(F.xxhash64("id"), "parts"))

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        vs = b"".join(pdf["v"])
        x = np.frombuffer(vs, "<i4").reshape(-1, dim).astype(float)
        center = x.mean(0)
        return pd.DataFrame({"block": pdf["block"].iloc[:1].to_numpy(), "ids": [pdf["id"].to_numpy("<i8").tobytes()], "vs": [vs], "center": [center], "radius": [float(np.sqrt(((x - center) ** 2).sum(1)).max())]})

    blocks = reliable(dealt.select("id", "v", "block").groupBy("block").applyInPandas(pack, "block long, ids binary, vs binary, center array<double>, radius double"))
    heads = blocks.select(F.col("block").alias("a"), F.col("center").alias("from"))
    far = F.aggregate(F.zip_with("from", "center", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x)
    pairs = blocks.crossJoin(heads).select("a", F.when(F.col("a") == F.col("block"), -1.0).otherwise(far).alias("far"), "block", "ids", "vs", "center", "radius")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, best = None, None
        for batch in batches:
            for i in range(batch.num_rows):
                a, _, _, ids, vs, center, radius = (c[i].as_py() for c in batch.columns)
                ids, y = np.frombuffer(ids, "<i8"), np.frombuffer(vs, "<i4").reshape(-1, dim).astype(float)
                if a != at:  # a block's own row comes first
                    if best is not None:
                        yield best.rows()
                    at, best = a, _Best(ids, y, k)
                best.meet(ids, y, np.array(center), radius)
        if best is not None:
            yield best.rows()

    return pairs.repartition("a").sortWithinPartitions("a", "far", "block").mapInArrow(run, "src long, dst long, w long")
