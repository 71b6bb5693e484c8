"""Routing for repeated passages: which stretches of which documents must meet, whatever judges them there.

Every window of W symbols picks its least-hashed inner gram as anchor, so equal windows pick equal anchors.
Anchors seen once drop out. The stretch around each other anchor goes to the shard of the anchor's hash, and
a kernel judges all windows there. Frequent anchors, known from a sketch of fixed size, are dealt over
several shards, and a group that outgrows a task's memory is judged in parts; from each shard or part of these,
one representative of each distinct window goes on, and representatives meet by the digest of the window's text.
No step holds a group of unbounded size.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.llm._text import BYTE_CODES, U64, Fingerprints, mix, released, slices, texts_of, word_codes, words_of
from edgeworks.plans.session import reliable

SKETCH_BITS = 18
SLICE = 1 << 18  # bytes of text worked on at once; arrays of 8 bytes for each fit a core's cache
SHARD_ROWS = 1000  # a frequent anchor gets a shard for each so many expected stretches


@dataclass(frozen=True)
class Unit:
    """``words`` or bytes; windows of ``window`` symbols, anchored on grams of ``gram``."""

    words: bool
    window: int
    gram: int
    first_stays: bool  # the earliest occurrence is not removed

    def symbols(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Codes, text of each symbol, bytes of all texts, start and end of each symbol in them."""
        if self.words:
            buf, _, start, end, doc = words_of(texts)
            return word_codes(buf, start, end), doc, buf, start, end
        buf = np.frombuffer(b"".join(texts), np.uint8)
        doc = np.repeat(np.arange(len(texts), dtype=np.int32), [len(t) for t in texts])
        at = np.arange(len(buf))
        return BYTE_CODES[buf], doc, buf, at, at + 1


def _sliding_least(x: np.ndarray, m: int) -> np.ndarray:
    """Least of each m neighbours, by running minima inside blocks of m."""
    n = len(x)
    pad = np.full(-(-n // m) * m, np.iinfo(U64).max, U64)
    pad[:n] = x
    block = pad.reshape(-1, m)
    ahead = np.minimum.accumulate(block, axis=1).ravel()
    behind = np.minimum.accumulate(block[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - m + 1], ahead[m - 1 : n])


def anchors(texts: list[bytes], unit: Unit) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash, text, first and last window start (inside the text) of each anchor."""
    codes, doc, *_ = unit.symbols(texts)
    n, m = len(codes), unit.window - unit.gram + 1
    if n < unit.window:
        return (np.zeros(0, np.int64),) * 4
    grams = Fingerprints(codes).every(unit.gram)
    place = U64(40)  # whatever the slice's size, so that equal windows pick alike; ties go to the left
    key = grams >> place
    key <<= place
    key |= np.arange(len(grams), dtype=U64)
    own = _sliding_least(key, m)
    own &= (U64(1) << place) - U64(1)
    start = np.flatnonzero(doc[: len(own)] == doc[unit.window - 1 : unit.window - 1 + len(own)])
    own = own.view(np.int64)[start]
    if not len(start):
        return (np.zeros(0, np.int64),) * 4
    run = np.flatnonzero(np.concatenate([[True], (own[1:] != own[:-1]) | (start[1:] != start[:-1] + 1)]))
    last = np.append(run[1:], len(start)) - 1
    d = doc[start[run]]
    base = np.searchsorted(doc, d)
    return grams[own[run]].view(np.int64), d.astype(np.int64), start[run] - base, start[last] - base


def _bucket(h: np.ndarray) -> np.ndarray:
    """Anchors are least hashes, so they crowd near zero: their bucket comes from mixed bits."""
    return (mix(h.view(U64)) >> U64(64 - SKETCH_BITS)).astype(np.int64)


def shard_counts(rows: DataFrame, unit: Unit) -> np.ndarray:
    """For each bucket of anchor hashes, the number of shards that its anchors are dealt over; mostly 1."""
    step = 1 << 12

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << SKETCH_BITS, np.int64)
        for batch in batches:
            texts = texts_of(batch)
            found = [_bucket(anchors(texts[s:e], unit)[0]) for s, e in slices(texts, SLICE)]
            if found:
                total += np.bincount(np.concatenate(found), minlength=len(total))
        parts = total.reshape(-1, step)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(parts))), pa.array([p.astype("<i4").tobytes() for p in parts], pa.binary())], names=["part", "blob"])

    def add(pdf):
        return pdf.iloc[:1].assign(blob=[sum(np.frombuffer(b, dtype=f"<i{len(b) // step}").astype(np.int64) for b in pdf["blob"]).tobytes()])

    out = np.zeros(1 << SKETCH_BITS, np.int64)
    for r in rows.select("text").mapInArrow(released(count), "part long, blob binary").groupBy("part").applyInPandas(add, "part long, blob binary").collect():
        out[r["part"] * step : (r["part"] + 1) * step] = np.frombuffer(r["blob"], np.int64)
    usual = 4 * out.mean()
    return np.where(out > usual + SHARD_ROWS, -(-out // SHARD_ROWS), 1).astype(np.int32)


def _places(rows: DataFrame, unit: Unit, shards: np.ndarray) -> DataFrame:
    """``h, key, p0`` of every anchor that is not frequent; frequent ones are known to repeat."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, keys = texts_of(batch), batch.column(0).to_numpy()
            for s, e in slices(texts, SLICE):
                h, d, p0, _ = anchors(texts[s:e], unit)
                rare = shards[_bucket(h)] == 1
                yield pa.RecordBatch.from_arrays([pa.array(h[rare]), pa.array(keys[s:e][d[rare]]), pa.array(p0[rare].astype(np.int32))], names=["h", "key", "p0"])

    return rows.mapInArrow(released(run), "h long, key long, p0 int")


def _repeated(places: DataFrame) -> DataFrame:
    """``key, p0`` of the anchors seen twice or more. Groups stream by in order; none is held."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, None  # the previous row's hash; that row, while it may be alone
        for batch in batches:
            if not batch.num_rows:
                continue
            h, rest = batch.column(0).to_numpy(), batch.select(["key", "p0"])
            keep = np.zeros(len(h), bool)
            same = h[1:] == h[:-1]
            keep[1:] |= same
            keep[:-1] |= same
            if last is not None and h[0] == last:
                keep[0] = True
                if held is not None:
                    yield held
            held = None if keep[-1] else rest.slice(batch.num_rows - 1, 1)
            last = h[-1]
            yield rest.filter(pa.array(keep))

    return places.repartition("h").sortWithinPartitions("h").mapInArrow(released(run), "key long, p0 int")


def _stretches(rows: DataFrame, repeated: DataFrame, unit: Unit, shards: np.ndarray) -> DataFrame:
    """``h, salt, key, lo, starts, body``: the text around each repeated anchor; overlapping ones of a document are one.

    Anchors are found again in the text, so only their places travel.
    """
    w = unit.window
    of_doc = repeated.repartition("key").groupBy("key").agg(F.collect_list("p0").alias("found"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, keys = texts_of(batch), batch.column(0).to_numpy()
            listed = batch.column(2)
            count = listed.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
            bound = np.concatenate([[0], np.cumsum(count)])
            known = np.sort(np.repeat(np.arange(len(texts)), count) << 40 | listed.flatten().to_numpy().astype(np.int64))
            for s, e in slices(texts, SLICE):
                hs, own, x, y = anchors(texts[s:e], unit)
                mine = known[bound[s] : bound[e]]
                code = (own + s) << 40 | x
                at = np.searchsorted(mine, code)
                seen = np.zeros(len(code), bool) if not len(mine) else mine[np.minimum(at, len(mine) - 1)] == code
                keep = seen | (shards[_bucket(hs)] > 1)
                if not keep.any():
                    continue
                hs, own, x, y = (v[keep] for v in (hs, own, x, y))
                order = np.lexsort((x, hs, own))
                hs, own, x, y = (v[order] for v in (hs, own, x, y))
                new = np.concatenate([[True], (own[1:] != own[:-1]) | (hs[1:] != hs[:-1]) | (x[1:] > y[:-1] + w)])
                at = np.flatnonzero(new)
                lo, hi, own, hs = x[at], y[np.append(at[1:], len(x)) - 1], own[at], hs[at]
                key = keys[s:e][own]
                salt = (mix(key.view(U64)) % shards[_bucket(hs)].astype(U64)).astype(np.int32)
                _, doc, buf, start, end = unit.symbols(texts[s:e])
                base = np.searchsorted(doc, own)
                from_, to = start[base + lo], end[base + hi + w - 1]
                data = buf.tobytes()
                body = [data[i:j] for i, j in zip(from_.tolist(), to.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(hs), pa.array(salt), pa.array(key), pa.array(lo.astype(np.int32)), pa.array((hi - lo + 1).astype(np.int32)), pa.array(body, pa.binary())],
                    names=["h", "salt", "key", "lo", "starts", "body"])

    joined = rows.join(of_doc, "key", "left").select("key", "text", "found")
    return joined.mapInArrow(released(run), "h long, salt int, key long, lo int, starts int, body binary")


Kernel = Callable[[np.ndarray, np.ndarray, np.ndarray, list[bytes], Unit], tuple[np.ndarray, np.ndarray, list[bytes]]]


def _digests(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of each text's cryptographic digest."""
    both = np.frombuffer(b"".join(hashlib.blake2b(t, digest_size=16).digest() for t in texts), np.int64).reshape(-1, 2)
    return both[:, 0], both[:, 1]


def _judged(stretches: DataFrame, unit: Unit, shards: np.ndarray, kernel: Kernel, chunk: int = 2 << 20) -> DataFrame:
    """``w, v, key, p, n, left``: runs of n removed window starts from p on (``left`` 0), or a representative of a window (1, or 2 if it is removed already).

    The kernel gives, of each window start, whether it is removed; those that stand for their equals elsewhere, where
    groups are split; and their texts. A group beyond ``chunk`` bytes is judged in parts, each a shard of its own.
    """
    names = ["w", "v", "key", "p", "n", "left"]

    def solve(parts: list[pa.RecordBatch], cut: list[tuple[int, int]]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(parts).combine_chunks()
        h, salt, key = (t.column(i).to_numpy() for i in range(3))
        lo, starts, body = t.column(3).to_numpy().astype(np.int64), t.column(4).to_numpy().astype(np.int64), t.column(5).to_pylist()
        group = np.cumsum(np.concatenate([[0], (h[1:] != h[:-1]) | (salt[1:] != salt[:-1])]))
        split = shards[_bucket(h)] > 1
        for x, y in cut:
            split |= (h == x) & (salt == y)
        hit, spare, texts = kernel(group, starts, split, body, unit)
        own = np.repeat(np.arange(len(starts)), starts)
        p = np.arange(len(own)) - np.repeat(np.cumsum(starts) - starts, starts) + lo[own]
        at = np.flatnonzero(hit)
        if len(at):
            new = np.concatenate([[True], (own[at][1:] != own[at][:-1]) | (at[1:] != at[:-1] + 1)])
            first = at[new]
            n = np.diff(np.append(np.flatnonzero(new), len(at)))
            k = key[own[first]]
            some = pa.array(mix(k.view(U64)).view(np.int64))
            yield pa.RecordBatch.from_arrays([some, some, pa.array(k), pa.array(p[first].astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(np.zeros(len(first), np.int32))], names=names)
        if len(spare):
            w, v = _digests(texts)
            yield pa.RecordBatch.from_arrays([
                pa.array(w), pa.array(v), pa.array(key[own[spare]]), pa.array(p[spare].astype(np.int32)), pa.array(np.ones(len(spare), np.int32)), pa.array((1 + hit[spare]).astype(np.int32))], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size, open_ = 0, []  # the group that an earlier part was cut in
        for batch in batches:
            step = max(1, int(batch.num_rows * chunk / max(1, 4 * batch.nbytes)))
            for s in range(0, batch.num_rows, step):
                part = batch.slice(s, step)
                if size >= chunk:  # cut where a group ends, or inside a group that does not
                    h, salt = part.column(0).to_numpy(), part.column(1).to_numpy()
                    last = (held[-1].column(0)[-1].as_py(), held[-1].column(1)[-1].as_py())
                    other = (h != last[0]) | (salt != last[1])
                    cut = int(np.argmax(other)) if other.any() else 0
                    if cut:
                        held.append(part.slice(0, cut))
                    inside = [] if other.any() else [last]
                    yield from solve(held, open_ + inside)
                    held, size, open_, part = [], 0, inside, part.slice(cut)
                if part.num_rows:
                    held.append(part)
                    size += int(part.nbytes)
        if held:
            yield from solve(held, open_)

    rows = stretches.repartition("h", "salt").sortWithinPartitions("h", "salt", "key", "lo")
    return rows.mapInArrow(released(run), "w long, v long, key long, p int, n int, left int")


def _settled(judged: DataFrame, first_stays: bool) -> DataFrame:
    """``key, p, n``: the removed runs, with what representatives of the same window settle among themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, None  # window and place of the previous row, if it is a representative; that row, while it may be alone
        for batch in batches:
            w, v, key, p, left = (batch.column(i).to_numpy() for i in (0, 1, 2, 3, 5))
            spare = left > 0
            # Overlapping stretches of two anchors can both stand for a window in one place, which is no twin of itself.
            same = (w[1:] == w[:-1]) & (v[1:] == v[:-1]) & (key[1:] == key[:-1]) & (p[1:] == p[:-1]) & spare[1:] & spare[:-1]
            once = ~np.concatenate([spare[:1] & (last is not None and last == (w[0], v[0], key[0], p[0])), same]) if len(w) else spare
            batch, w, v, key, p, left, spare = batch.filter(pa.array(once)), w[once], v[once], key[once], p[once], left[once], spare[once]
            if not batch.num_rows:
                continue
            # Removed runs sort before representatives of the same w; they never count as one.
            twin = np.concatenate([[last is not None and left[0] > 0 and (w[0], v[0]) == last[:2]], (w[1:] == w[:-1]) & (v[1:] == v[:-1]) & spare[1:] & spare[:-1]])
            keep = ~spare | (twin & (left == 1))
            if not first_stays:
                also = np.concatenate([twin[1:], [False]]) & (left == 1)
                keep |= also
                if twin[0] and held is not None:
                    yield held
                held = batch.slice(batch.num_rows - 1, 1).select(["key", "p", "n"]) if left[-1] == 1 and not keep[-1] else None
            last = (w[-1], v[-1], key[-1], p[-1]) if spare[-1] else None
            yield batch.filter(pa.array(keep)).select(["key", "p", "n"])

    order = judged.withColumn("rep", F.col("left") > 0)
    rows = order.repartition("w").sortWithinPartitions("w", "v", "rep", "key", "p").drop("rep")
    return rows.mapInArrow(released(run), "key long, p int, n int")


def numbered(docs: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """``key, text`` with a key that is unique and ascends with doc_id: the doc_id itself where it is unique.

    Elsewhere rows that repeat a doc_id with the same text are one document; the second table says which
    ``doc_id`` and how many ``copies`` a key stands for. A null doc_id comes last.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    if rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1 or doc_id is null").isEmpty():
        return rows.filter("doc_id is not null").select(F.col("doc_id").alias("key"), "text"), None
    once = rows.groupBy("doc_id", "text").agg(F.count(F.lit(1)).cast("int").alias("copies")).orderBy(F.col("doc_id").asc_nulls_last(), "text")
    once = reliable(once.select(F.monotonically_increasing_id().alias("key"), "doc_id", "text", "copies"))
    return once.select("key", "text"), once.select("key", "doc_id", "copies")


def renamed(out: DataFrame, names: DataFrame | None) -> DataFrame:
    """``key`` turned back into doc_id, each row as often as its document stands."""
    if names is None:
        return out.withColumnRenamed("key", "doc_id")
    many = out.join(names, "key").withColumn("__i", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    return many.select("doc_id", *[c for c in out.columns if c != "key"])


def removals(rows: DataFrame, unit: Unit, kernel: Kernel) -> DataFrame:
    """``key, text, runs``: every document with its removed windows, their starts as (p, n).

    Both joins read the documents' text dealt by key, so that it is shuffled once.
    """
    shards = shard_counts(rows, unit)
    judged = _judged(_stretches(rows, _repeated(_places(rows, unit, shards)), unit, shards), unit, shards, kernel)
    found = _settled(judged, unit.first_stays).repartition("key").groupBy("key").agg(F.collect_list(F.struct("p", "n")).alias("runs"))
    return rows.join(found, "key", "left").select("key", "text", "runs")


def covered(n: int, runs: list[dict] | None, window: int) -> np.ndarray:
    """True for each of n symbols that a removed window covers."""
    edge = np.zeros(n + 1, np.int64)
    for r in runs or ():
        edge[r["p"]] += 1
        edge[r["p"] + r["n"] - 1 + window] -= 1
    return np.cumsum(edge)[:n] > 0
