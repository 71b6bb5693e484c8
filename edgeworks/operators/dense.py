"""Steps in which every vertex sends a long: values go to the tasks as one array, and each task sums by place, without a join.

Sums of longs have no order, so the rows are those of ``engine.messages``. Where edges lie with the vertex they write to,
a task's sums are whole; elsewhere they travel to their reducer as blocks of ids.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.operators.engine import Prepared
from edgeworks.plans.session import discard, read_stored, write_stored

BLOCK = 4096  # ids


def values_of(active: DataFrame, n: int) -> np.ndarray:
    """``value`` by ``id``; 0 where a vertex sends nothing."""
    rows = active.select("id", F.col("value").cast("long").alias("value")).toArrow()
    out = np.zeros(n, np.int64)
    out[rows.column("id").to_numpy()] = rows.column("value").to_numpy()
    return out


def add_up(sums: np.ndarray, values: np.ndarray, send: np.ndarray, take: np.ndarray) -> None:
    """sums[take] += values[send] for each edge; ends outside the graph neither send nor take."""
    n = np.uint64(len(sums))
    outside = (send.view(np.uint64) >= n) | (take.view(np.uint64) >= n)
    if outside.any():
        send, take = send[~outside], take[~outside]
    np.add.at(sums, take, values[send])


def _pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if len(batch):
            columns = [pa.ListArray.from_arrays(pa.array([0, len(batch)], pa.int32()), c) for c in batch.columns]
            yield pa.RecordBatch.from_arrays(columns, names=["send", "take"])


class Sender:
    """The edges of a configuration as the steps read them: lists as they are, flat edges as arrays of a batch each.

    A flat edge costs a worker as much as a whole list, so flat edges are packed once, where they lie.
    """

    def __init__(self, p: Prepared, flow: str):
        self.p, self.pull, self.path = p, flow == "pull", None
        self.flat = p.cells is not None or p.edges is not None
        if self.flat:
            table = p.edges if p.cells is None else p.cells
            ends = ("dst", "src") if p.cells is not None and self.pull else ("src", "dst")
            packed = table.select(*ends).mapInArrow(_pack, "send array<long>, take array<long>")
            self.path = write_stored(packed)
            self.table = read_stored(packed.sparkSession, packed.schema, self.path)
        else:
            self.table = (p.ins if self.pull else p.outs).select("id", "nbrs.nbr")

    def sums(self, values: np.ndarray) -> DataFrame:
        return _sums(self.p, self.table, self.flat, self.pull, values)

    def close(self) -> None:
        if self.path:
            discard(self.table.sparkSession, self.path)


def _sums(p: Prepared, table: DataFrame, flat: bool, pull: bool, values: np.ndarray) -> DataFrame:
    """``id, msg`` (``owner, id, msg`` in their owners' partitions if edges are held there) of vertices whose sum is not 0."""
    n = p.n

    def of_task(batches: Iterator[pa.RecordBatch]) -> np.ndarray:
        out = np.zeros(n, np.int64)
        for batch in batches:
            send, take = batch.column(0), batch.column(1)
            if flat:
                send, take = send.flatten().to_numpy(), take.flatten().to_numpy()
            else:
                size = np.diff(take.offsets.to_numpy())
                own, far = np.repeat(send.to_numpy(), size), take.flatten().to_numpy()
                send, take = (far, own) if pull else (own, far)
            add_up(out, values, send, take)
        return out

    def rows(first: int, out: np.ndarray) -> Iterator[pa.RecordBatch]:
        at = np.flatnonzero(out)
        for k in range(0, len(at), 1 << 16):
            part = at[k : k + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(part + first), pa.array(out[part])], names=["id", "msg"])

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from rows(0, of_task(batches))

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = of_task(batches)
        for first in range(0, n, BLOCK):
            part = out[first : first + BLOCK]
            if part.any():
                yield pa.RecordBatch.from_arrays([pa.array([first // BLOCK], pa.int64()), pa.array([part.tobytes()], pa.binary())], names=["block", "sums"])

    def reduced(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, part in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                part = np.frombuffer(part, np.int64)
                found[block] = found[block] + part if block in found else part
        for block, part in found.items():
            yield from rows(block * BLOCK, part)

    if p.routes:
        got = table.mapInArrow(whole, "id long, msg long").withColumn("owner", p.own("id"))
        return got.repartitionById(p.parts, F.col("owner")).groupBy("owner", "id").agg(F.sum("msg").alias("msg"))
    return table.mapInArrow(blocks, "block long, sums binary").repartition("block").mapInArrow(reduced, "id long, msg long")
