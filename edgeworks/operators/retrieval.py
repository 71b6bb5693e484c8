"""Each user's items of the highest inner products, exactly and without meeting all items.

A user's order of items depends on the direction of its factors alone. Users are dealt to cells of like directions; the
box around a cell bounds the product with every item from both sides, so an item whose upper bound is below k lower
bounds is no answer for any user of the cell. What is left meets the users of the cell, which are split on in the same way.
Cells come from a bounded sample of users; they decide how much is pruned, never the rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.plans.session import stored

SAMPLE = 20_000  # users whose directions place the cells
CELL_USERS, CELLS = 512, 512
GROUP_USERS = 20_000  # of a cell at once
FEW = 32  # users that meet their items without a further split
ROUNDING = 1e-9  # of the longest item; products of directions are off by some 1e-15


def _matrix(column: pa.Array, rank: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), rank)


def directions(u: np.ndarray) -> np.ndarray:
    size = np.sqrt((u * u).sum(1, keepdims=True))
    return u / np.where(size > 0, size, 1)


def splits(d: np.ndarray, depth: int) -> list[tuple[int, float]]:
    """``axis, value`` of the inner nodes of a tree of medians over the widest axes, as a heap."""
    out: list[tuple[int, float]] = [(0, 0.0)] * ((1 << depth) - 1)
    parts = [d]
    for level in range(depth):
        below = []
        for i, x in enumerate(parts):
            axis = int(np.ptp(x, axis=0).argmax()) if len(x) else 0
            cut = float(np.median(x[:, axis])) if len(x) else 0.0
            out[(1 << level) - 1 + i] = axis, cut
            below += [x[x[:, axis] < cut], x[x[:, axis] >= cut]]
        parts = below
    return out


def cell_of(d: np.ndarray, tree: list[tuple[int, float]]) -> np.ndarray:
    node, axis, cut = np.zeros(len(d), np.int64), np.array([a for a, _ in tree], np.int64), np.array([c for _, c in tree])
    for _ in range((len(tree) + 1).bit_length() - 1):
        node = 2 * node + 1 + (d[np.arange(len(d)), axis[node]] >= cut[node])
    return node - len(tree)


def bounds(v: np.ndarray, lo: np.ndarray, hi: np.ndarray, upper: bool) -> np.ndarray:
    """Of each item with each box, the greatest or the least product."""
    out = np.zeros((len(v), len(lo)))
    pick = np.maximum if upper else np.minimum
    for i in range(v.shape[1]):
        out += pick(v[:, i, None] * lo[None, :, i], v[:, i, None] * hi[None, :, i])
    return out


def best(u: np.ndarray, v: np.ndarray, items: np.ndarray, k: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """``row, item, score``: the k best items of each row of u, the lesser item on ties."""
    d, margin = directions(u), ROUNDING * float(np.sqrt((v * v).sum(1)).max(initial=0.0))
    todo = [(np.arange(len(u)), np.arange(len(v)))]
    while todo:
        rows, left = todo.pop()
        if len(left) > k:
            lo, hi = d[rows].min(0)[None], d[rows].max(0)[None]
            least = bounds(v[left], lo, hi, False)[:, 0]
            floor = np.partition(least, len(left) - k)[len(left) - k]
            left = left[bounds(v[left], lo, hi, True)[:, 0] >= floor - margin]
        if len(rows) > FEW and len(left) > 4 * k:
            axis = int(np.ptp(d[rows], axis=0).argmax())
            order = rows[np.argsort(d[rows, axis], kind="stable")]
            todo += [(order[: len(order) // 2], left), (order[len(order) // 2 :], left)]
            continue
        step = max(1, (1 << 22) // max(1, len(left)))
        for at in range(0, len(rows), step):
            part = rows[at : at + step]
            score = np.zeros((len(part), len(left)))
            for i in range(v.shape[1]):  # the order of the sum is that of the factors
                score += u[part, i, None] * v[None, left, i]
            limit = np.partition(score, len(left) - k, axis=1)[:, len(left) - k, None] if len(left) > k else -np.inf
            r, c = np.nonzero(score >= limit)
            order = np.lexsort((items[left[c]], -score[r, c], r))
            r, c = r[order], c[order]
            turn = np.arange(len(r)) - np.searchsorted(r, r)
            r, c = r[turn < k], c[turn < k]
            yield part[r], items[left[c]], score[r, c]


def top_items(user: DataFrame, item: DataFrame, k: int) -> DataFrame:
    """``user, item, score`` of ``id, f array<double>`` each; k items of every user (all, if fewer)."""
    user, item = stored(user.select("id", "f")), stored(item.select("id", "f"))
    n_users, one = user.count(), item.select(F.size("f").alias("r")).first()
    schema = "user long, item long, score double"
    if not n_users or one is None:
        return user.sparkSession.createDataFrame([], schema)
    rank, depth = one["r"], min(CELLS, n_users // CELL_USERS).bit_length() - 1 if n_users >= CELL_USERS else 0
    sample = user.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).select("f").toArrow().column("f").combine_chunks()
    tree = splits(directions(_matrix(sample, rank)), depth)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            d = directions(_matrix(b.column(1), rank))
            flat = pa.FixedSizeListArray.from_arrays(pa.array(d.ravel()), rank).cast(pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([pa.array(cell_of(d, tree), pa.int32()), *b.columns, flat], names=["cell", "id", "f", "d"])

    dealt = stored(user.mapInArrow(deal, "cell int, id long, f array<double>, d array<double>"))
    ends = [g(F.col("d")[i]).alias(f"{n}{i}") for n, g in (("lo", F.min), ("hi", F.max)) for i in range(rank)]
    boxes = dealt.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), *ends).orderBy("cell").collect()
    cells = np.array([b["cell"] for b in boxes])
    lo, hi = (np.array([[b[f"{n}{i}"] for i in range(rank)] for b in boxes]) for n in ("lo", "hi"))
    longest = item.select(F.max(F.aggregate("f", F.lit(0.0), lambda s, x: s + x * x)).alias("m")).first()["m"] ** 0.5

    def chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
        for b in batches:
            for at in range(0, b.num_rows, 2048):
                part = b.slice(at, 2048)
                yield part, _matrix(part.column(1), rank)

    def lowest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top = np.full((k, len(cells)), -np.inf)
        for _, v in chunks(batches):
            top = np.partition(np.concatenate([top, bounds(v, lo, hi, False)]), -k, axis=0)[-k:]
        yield pa.RecordBatch.from_arrays([pa.array(np.tile(cells, k), pa.int32()), pa.array(top.ravel())], names=["cell", "bound"])

    kth = item.mapInArrow(lowest, "cell int, bound double").groupBy("cell").agg(F.slice(F.sort_array(F.collect_list("bound"), asc=False), k, 1)[0].alias("floor"))
    found = {r["cell"]: r["floor"] for r in kth.collect()}
    floor = np.array([found[c] for c in cells.tolist()]) - ROUNDING * longest

    def able(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b, v in chunks(batches):
            row, at = np.nonzero(bounds(v, lo, hi, True) >= floor)
            yield pa.RecordBatch.from_arrays([pa.array(cells[at], pa.int32()), *(c.take(pa.array(row)) for c in b.columns)], names=["cell", "id", "f"])

    salts = -(-max(b["n"] for b in boxes) // GROUP_USERS)
    salt = F.pmod(F.xxhash64("id"), F.lit(salts)).cast("int").alias("salt")
    left = dealt.select("cell", salt, "id", "f")
    right = item.mapInArrow(able, "cell int, id long, f array<double>").select("cell", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), "id", "f")

    def meet(users: pa.Table, items: pa.Table) -> pa.Table:
        users, items = users.combine_chunks(), items.sort_by("id").combine_chunks()
        u, v = (_matrix(t.column("f").combine_chunks(), rank) if t.num_rows else np.zeros((0, rank)) for t in (users, items))
        ids, names = users.column("id").to_numpy(), items.column("id").to_numpy()
        got = list(best(u, v, names, k)) if len(u) and len(v) else []
        row, what, score = (np.concatenate(c) for c in zip(*got, strict=True)) if got else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0))
        return pa.table({"user": pa.array(ids[row], pa.int64()), "item": pa.array(what, pa.int64()), "score": pa.array(score, pa.float64())})

    return left.groupBy("cell", "salt").cogroup(right.groupBy("cell", "salt")).applyInArrow(meet, schema)
