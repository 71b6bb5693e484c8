"""Exact top-k by inner product: a Voronoi join.

Vectors are grouped by their nearest pivot. Summaries of the groups (size, radius) bound every score in a
group from above; scores against the pivots, which are data themselves, bound each query's k-th best from
below. A query goes only to groups whose bound reaches it, in blocks of bounded size, and is solved there.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SCALE = 64


def integer_vectors(vectors: DataFrame, scale: int = SCALE) -> DataFrame:
    """``vec_id, v``: floor(scale * x) of each vector whose components are all present and finite; the rest takes no part."""
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    return vectors.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & finite).select(
        "vec_id", F.transform("embedding", lambda x: F.floor(F.lit(float(scale)) * x.cast("double"))).alias("v"))


def _matrix(blobs) -> np.ndarray:
    n = len(blobs)
    flat = np.frombuffer(b"".join(blobs), np.int64)
    return flat.reshape(n, len(flat) // n if n else 0)


def _scores(q: np.ndarray, d: np.ndarray) -> np.ndarray:
    """Exact integer products; through floating point only where every sum fits."""
    if not q.size or not d.size:
        return np.zeros((len(q), len(d)), np.int64)
    if float(np.abs(q).max()) * float(np.abs(d).max()) * q.shape[1] < 2**52:
        return np.rint(q.astype(float) @ d.T.astype(float)).astype(np.int64)
    return q @ d.T


def _best(scores: np.ndarray, ids: np.ndarray, k: int, floor: float) -> np.ndarray:
    """Places of the k highest scores of at least ``floor``, ties to the smaller id."""
    if len(scores) > k:
        floor = max(floor, np.partition(scores, len(scores) - k)[len(scores) - k])
    at = np.flatnonzero(scores >= floor)
    return at[np.lexsort((ids[at], -scores[at]))][:k]


def voronoi_top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, pivots: int = 128, block: int = 4096, query_block: int = 256) -> DataFrame:
    """``query_id, rank, vec_id, score``: each query's k best other rows, ties to the smaller vec_id.

    ``vectors`` and ``queries`` are ``vec_id, v``; queries are rows of ``vectors``. Only vectors of equal length
    meet. Rows that share a query's vec_id count as its own. The pivots are the only sample: they steer
    pruning, never the result. The driver holds one summary for each pivot and vector length.
    """
    chosen = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(pivots).collect()
    by_dim: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    for dim in {len(r["v"]) for r in chosen}:
        rows = [(g, r) for g, r in enumerate(chosen) if len(r["v"]) == dim]
        by_dim[dim] = (np.array([g for g, _ in rows]), np.array([r["v"] for _, r in rows], np.int64).reshape(len(rows), dim), np.array([r["vec_id"] for _, r in rows]))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, lists = batch.column(0).to_numpy(), batch.column(1)
            length = np.diff(lists.offsets.to_numpy())
            values, first = lists.values.to_numpy(), lists.offsets.to_numpy()
            for dim in np.unique(length):
                at = np.flatnonzero(length == dim)
                v = values[first[at][:, None] + np.arange(dim)].astype(np.int64)
                norm = np.sqrt((v.astype(float) ** 2).sum(1))
                group, radius, low = np.full(len(at), -1 - dim), np.zeros(len(at)), np.full(len(at), -np.inf)
                if int(dim) in by_dim:
                    g, p, pid = by_dim[int(dim)]
                    s = _scores(v, p)
                    d2 = norm[:, None] ** 2 - 2.0 * s + (p.astype(float) ** 2).sum(1)[None]
                    near = d2.argmin(1)
                    group, radius = g[near], np.sqrt(np.maximum(d2[np.arange(len(at)), near], 0))
                    if len(p) > k:
                        s = np.where(pid[None] == ids[at][:, None], np.iinfo(np.int64).min, s)
                        low = np.partition(s, len(p) - k, axis=1)[:, len(p) - k].astype(float)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids[at]), pa.array([x.tobytes() for x in v], pa.binary()), pa.array(group.astype(np.int64)), pa.array(radius), pa.array(norm), pa.array(low)],
                    names=["vec_id", "v", "g", "radius", "norm", "low"])

    placed_as = "vec_id long, v binary, g long, radius double, norm double, low double"
    placed = vectors.select(F.col("vec_id").cast("long"), "v").mapInArrow(assign, placed_as)
    summary = {r["g"]: (r["n"], r["far"]) for r in placed.groupBy("g").agg(F.count(F.lit(1)).alias("n"), F.max("radius").alias("far")).collect()}
    if not summary:
        return vectors.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    blocks = F.create_map(*[F.lit(x) for g, (n, _) in summary.items() for x in (g, -(-n // block))])
    far = {g: f for g, (_, f) in summary.items()}

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, blobs, group, norm, low = batch.column(0).to_numpy(), batch.column(1).to_pylist(), *(batch.column(i).to_numpy() for i in (2, 4, 5))
            sizes = np.array([len(b) for b in blobs], np.int64) // 8
            for dim in np.unique(sizes):
                at = np.flatnonzero(sizes == dim)
                lone = -1 - int(dim)
                if int(dim) in by_dim:
                    g, p, _ = by_dim[int(dim)]
                    here = np.array([x in far for x in g.tolist()])
                    g, p = g[here], p[here]
                    reach = np.array([far[x] for x in g.tolist()])
                    upper = _scores(_matrix([blobs[i] for i in at]), p) + norm[at][:, None] * reach[None]
                    need = upper * (1 + 1e-9) + 1 >= low[at][:, None]
                    row, col = np.nonzero(need)
                    target = g[col]
                else:
                    row, target = np.arange(len(at)), np.full(len(at), lone)
                who = at[row]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids[who]), pa.array([blobs[i] for i in who], pa.binary()), pa.array(target.astype(np.int64)), pa.array(low[who])], names=["query_id", "q", "g", "low"])

    asked = queries.select(F.col("vec_id").cast("long"), "v").mapInArrow(assign, placed_as)
    sent = asked.mapInArrow(route, "query_id long, q binary, g long, low double")
    sent = sent.withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.element_at(blocks, F.col("g")).cast("long") - 1)))
    data = placed.select("vec_id", "v", "g", F.pmod(F.xxhash64("vec_id"), F.element_at(blocks, F.col("g")).cast("long")).alias("b"))

    def solve(q: pd.DataFrame, d: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(q) and len(d):
            dm, ids = _matrix(list(d["v"])), d["vec_id"].to_numpy()
            for s in range(0, len(q), query_block):
                part = q.iloc[s : s + query_block]
                scores = _scores(_matrix(list(part["q"])), dm)
                for row, qid, low in zip(scores, part["query_id"].to_numpy(), part["low"].to_numpy(), strict=True):
                    other = ids != qid
                    best = _best(row[other], ids[other], k, low)
                    out.append(pd.DataFrame({"query_id": qid, "vec_id": ids[other][best], "score": row[other][best]}))
        return pd.concat(out) if out else pd.DataFrame({"query_id": [], "vec_id": [], "score": []}, dtype="int64")

    near = sent.groupBy("g", "b").cogroup(data.groupBy("g", "b")).applyInPandas(solve, "query_id long, vec_id long, score long")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return near.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def top_k_of_every(vectors: DataFrame, every: int = 20, k: int = 20) -> DataFrame:
    """The stated query set: rows whose vec_id is divisible by ``every``."""
    v = integer_vectors(vectors)
    return voronoi_top_k(v, v.filter(F.col("vec_id") % every == 0), k)


ORACLE = """
    WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
      WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
    s AS (SELECT q.vec_id AS query_id, d.vec_id, CAST(list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * d.e[i])) AS BIGINT) AS score
      FROM v q JOIN v d ON q.vec_id <> d.vec_id AND len(q.e) = len(d.e) WHERE q.vec_id % 20 = 0),
    r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
    SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 20"""
