"""N-gram Jaccard join: size-banded tiles, hashed bitmap signatures, exact sorted-array intersection.

Documents with the same shingle set are one node. A node's prefix (its rarest shingles under one global order)
must share a shingle with the prefix of each partner, so the nodes of each prefix shingle are the groups in
which links are looked for; groups of the same nodes are looked at once. A group is a tile, or, if it is large,
is cut by size band and hash into blocks, and each two blocks whose sizes fit make a tile. In a tile the bits in
which two signatures differ bound the overlap from above. A tile first hands on a forest of its likeliest pairs,
which are decided by intersecting their sorted shingle arrays; where that leaves pairs open, the tile gets the
arrays of the nodes concerned and decides the rest. No tile hands on more rows than it has.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.llm._components import components
from edgeworks.llm._text import U64, mix, pieces, ranges, released, slices, texts_of, window_hashes, word_hashes
from edgeworks.plans.session import small_batches, stored

SHINGLE = 5
PERCENT = 75
SKETCH_BITS = 18  # counters of the frequency sketch; its size never grows with the data
SIGNATURE_BITS = 2  # for each shingle, rounded up to a power of two
TILE = 1024  # most members of a block
TILE_SHINGLES = 1 << 21  # most shingles of a block, so that their arrays fit in a task
PAIRS = 1 << 19  # pairs compared at once
BATCH_ROWS = 1000  # in a batch for a Python worker; a row may hold two arrays of a long document
BROADCAST_ROWS = 500_000  # of 8 bytes; a longer list is joined by a shuffle


def shingle_sets(texts: list[bytes], size: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text, A-Z lower-cased; a shorter text is one shingle."""
    out = [np.zeros(0, U64)] * len(texts)
    for s, e in slices(texts):
        h, doc = word_hashes([t.lower() for t in texts[s:e]])
        w = window_hashes(h, size)
        bound = np.searchsorted(doc, np.arange(e - s + 1)).tolist()
        for i in range(e - s):
            a, b = bound[i], bound[i + 1]
            if b - a >= size:
                x = np.sort(w[a : b - size + 1])
                new = np.empty(len(x), bool)
                new[0] = True
                np.not_equal(x[1:], x[:-1], out=new[1:])
                out[s + i] = x[new]
            elif b > a:
                out[s + i] = window_hashes(h[a:b], b - a)
    return out


def identity(x: np.ndarray) -> tuple[int, int]:
    """Two 64-bit names of a shingle set, as signed numbers; sets are the same if both are."""
    with np.errstate(over="ignore"):
        mixed = mix(x)
        pair = mix(np.array([mixed.sum() + U64(len(x)), (mixed * (mixed >> U64(7) | U64(1))).sum()], U64))
    a, b = pair.view(np.int64).tolist()
    return a, b


def signature(x: np.ndarray) -> bytes:
    """Bit i is the parity of the number of shingles that hash to i; a power of two of bits, 64 at least."""
    bits = max(64, 1 << int(SIGNATURE_BITS * max(1, len(x)) - 1).bit_length())
    flags = np.bincount((mix(x) & U64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(flags.astype(np.uint8), bitorder="little").tobytes()


def folded(x: np.ndarray, words: int) -> np.ndarray:
    """The signature with fewer bits: parities of the same low hash bits add up."""
    while x.shape[-1] > words:
        half = x.shape[-1] // 2
        x = x[..., :half] ^ x[..., half:]
    return x


def differing(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Bits in which signatures differ, at the smaller width: a lower bound of shingles that only one set has."""
    words = min(x.shape[-1], y.shape[-1])
    return np.bitwise_count(folded(x, words) ^ folded(y, words)).sum(-1).astype(np.int64)


def _reach(n: np.ndarray) -> np.ndarray:
    """Length of the prefix that must meet a partner's: n - ceil(PERCENT n / 100) + 1."""
    return n - -(-PERCENT * n // 100) + 1


def _sizes_fit(a, b):
    return (100 * np.minimum(a, b) >= PERCENT * np.maximum(a, b))


def _bits_fit(differ: np.ndarray, na, nb) -> np.ndarray:
    """True unless the differing bits rule the pair out: each takes a shingle that only one of the two has."""
    overlap = (na + nb - differ) // 2
    return 100 * overlap >= PERCENT * (na + nb - overlap)


def _sets(rows: DataFrame) -> DataFrame:
    """``kind, doc_id, node, also, n, blob``: kind 0 is a document with its set's names and signature, kind 1 a part of the frequency sketch."""
    step = 1 << 12
    names = ["kind", "doc_id", "node", "also", "n", "blob"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << SKETCH_BITS, np.int64)
        for batch in pieces(batches):
            sets = shingle_sets(texts_of(batch))
            every = np.concatenate([np.zeros(0, U64), *sets])
            counts += np.bincount((every >> U64(64 - SKETCH_BITS)).astype(np.int64), minlength=len(counts))
            who = [identity(x) if len(x) else (None, None) for x in sets]
            yield pa.RecordBatch.from_arrays([
                pa.array(np.zeros(len(sets), np.int32)), batch.column(0),
                pa.array([w[0] for w in who], pa.int64()), pa.array([w[1] for w in who], pa.int64()),
                pa.array([len(x) for x in sets], pa.int64()), pa.array([signature(x) if len(x) else None for x in sets], pa.binary()),
            ], names=names)
        k = len(counts) // step
        yield pa.RecordBatch.from_arrays([
            pa.array(np.ones(k, np.int32)), pa.nulls(k, pa.int64()), pa.array(np.arange(k)), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()),
            pa.array([c.astype("<i8").tobytes() for c in counts.reshape(k, step)], pa.binary()),
        ], names=names)

    return rows.mapInArrow(released(run), "kind int, doc_id long, node long, also long, n long, blob binary")


def _sketch(parts: DataFrame) -> np.ndarray:
    """Class of each counter: how many times (powers of two) it exceeds the mean. Of fixed size."""

    def add(pdf):
        total = sum(np.frombuffer(b, "<i8") for b in pdf["blob"])
        return pdf.iloc[:1].assign(blob=[total.tobytes()])[["node", "blob"]]

    out = np.zeros(1 << SKETCH_BITS, np.int64)
    step = 1 << 12
    for r in parts.select("node", "blob").groupBy("node").applyInPandas(add, "node long, blob binary").collect():
        out[r["node"] * step : (r["node"] + 1) * step] = np.frombuffer(r["blob"], "<i8")
    mean = max(1.0, out.mean())
    return np.clip(np.floor(np.log2(np.maximum(out / mean, 1))), 0, 60).astype(np.uint8)


def _shared_names(marks: DataFrame, most: int = 100_000) -> dict[tuple[int, int], int]:
    """New first names for the sets that share theirs with another set: at 64 bits, some hundred in 10^11."""
    twice = marks.groupBy("node").agg(F.min("also").alias("lo"), F.max("also").alias("hi")).filter("lo < hi")
    rows = marks.join(twice.select("node"), "node").filter("also is not null").select("node", "also").distinct().limit(most + 1).collect()
    if len(rows) > most:
        raise RuntimeError("the names of shingle sets collide")
    return {(r["node"], r["also"]): int(mix(np.array([r["node"] ^ (r["also"] << 1 & (1 << 63) - 1)], np.int64).view(U64)).view(np.int64)[0]) for r in rows}


def _renamed(table: DataFrame, other: dict[tuple[int, int], int]) -> DataFrame:
    if not other:
        return table
    found = table.sparkSession.createDataFrame([(*k, v) for k, v in other.items()], "node long, also long, other long")
    return table.join(F.broadcast(found), ["node", "also"], "left").withColumn("node", F.coalesce("other", "node")).drop("other")


def _prefixes(rows: DataFrame, classes: np.ndarray, other: dict[tuple[int, int], int]) -> DataFrame:
    """``h, n, node``: the prefix shingles of every node, copies inside a task taken once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in pieces(batches):
            parts, sizes, nodes, lengths = [], [], [], []
            for x in shingle_sets(texts_of(batch)):
                if not len(x):
                    continue
                who = identity(x)
                node = other.get(who, who[0])
                if node in seen:
                    continue
                seen.add(node)
                k = int(_reach(np.int64(len(x))))
                c = classes[(x >> U64(64 - SKETCH_BITS)).astype(np.int64)]
                parts.append(x[:k] if not c.any() else x[np.lexsort((x, c))[:k]])
                sizes.append(len(x))
                nodes.append(node)
                lengths.append(k)
            if len(seen) > 1 << 20:
                seen.clear()
            if parts:
                yield pa.RecordBatch.from_arrays([
                    pa.array(np.concatenate(parts).view(np.int64)), pa.array(np.repeat(np.array(sizes, np.int32), lengths)),
                    pa.array(np.repeat(np.array(nodes, np.int64), lengths))], names=["h", "n", "node"])

    return rows.mapInArrow(released(run), "h long, n int, node long")


def _groups(prefixes: DataFrame) -> DataFrame:
    """Of each shingle with two nodes or more, either one row ``s, t, members`` (two names of the group, its nodes by size),
    or, if they are more than a tile, a row ``h, node, n`` of each.

    The rows come sorted by (h, n, node) and stream through: no more than a tile is held.
    """

    def small(h: np.ndarray, n: np.ndarray, node: np.ndarray, seen: set[tuple[int, int]]) -> pa.RecordBatch:
        at = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        size = np.diff(np.append(at, len(h)))
        last = at + size - 1
        use = (size > 2) | ((size == 2) & _sizes_fit(n[at].astype(np.int64), n[last].astype(np.int64)))
        at, size = at[use], size[use]
        rows = ranges(at, size)
        n, node = n[rows], node[rows]
        start = np.cumsum(size) - size
        mixed = mix(node.view(U64))
        s, t = (np.add.reduceat(x, start).view(np.int64) if len(start) else np.zeros(0, np.int64) for x in (mixed, mix(mixed + U64(1))))
        new = np.zeros(len(s), bool)
        for i, who in enumerate(zip(s.tolist(), t.tolist(), strict=True)):
            if who not in seen:
                seen.add(who)
                new[i] = True
        rows = ranges(start[new], size[new])
        bound = np.concatenate([[0], np.cumsum(size[new])]).astype(np.int32)
        members = pa.ListArray.from_arrays(pa.array(bound), pa.StructArray.from_arrays([pa.array(node[rows]), pa.array(n[rows])], names=["node", "n"]))
        k = int(new.sum())
        return pa.RecordBatch.from_arrays([pa.array(s[new]), pa.array(t[new]), members, *[pa.nulls(k, kind) for kind in (pa.int64(), pa.int64(), pa.int32())]], names=names)

    def large(h: np.ndarray, n: np.ndarray, node: np.ndarray) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.nulls(len(h), pa.int64()), pa.nulls(len(h), pa.int64()), pa.nulls(len(h), members_type), pa.array(h), pa.array(node), pa.array(n)], names=names)

    names = ["s", "t", "members", "h", "node", "n"]
    members_type = pa.list_(pa.struct([("node", pa.int64()), ("n", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = (np.zeros(0, np.int64), np.zeros(0, np.int32), np.zeros(0, np.int64))
        flowing, before = None, None  # the large group that is passing, and its last row
        seen: set[tuple[int, int]] = set()
        for batch in batches:
            h, n, node = (np.concatenate([r, batch.column(i).to_numpy()]) for i, r in enumerate(rest))
            fresh = np.ones(len(h), bool)
            fresh[1:] = (h[1:] != h[:-1]) | (node[1:] != node[:-1])
            if before is not None and len(h):
                fresh[0] = (h[0], node[0]) != before
            h, n, node = h[fresh], n[fresh], node[fresh]
            if flowing is not None:
                k = int(np.searchsorted(h, flowing, "right"))
                if k:
                    yield large(h[:k], n[:k], node[:k])
                    before = (h[k - 1], node[k - 1])
                if k == len(h):
                    rest = tuple(x[:0] for x in (h, n, node))
                    continue
                h, n, node, flowing, before = h[k:], n[k:], node[k:], None, None
            if not len(h):
                rest = (h, n, node)
                continue
            cut = int(np.searchsorted(h, h[-1]))
            at = np.flatnonzero(np.concatenate([[True], h[1:cut] != h[: max(0, cut - 1)]])) if cut else np.zeros(0, np.int64)
            size = np.diff(np.append(at, cut))
            weight = np.add.reduceat(n[:cut].astype(np.int64), at) if len(at) else np.zeros(0, np.int64)
            big = np.repeat((size > TILE) | (weight > TILE_SHINGLES) & (size > 1), size)
            if big.any():
                yield large(*(x[:cut][big] for x in (h, n, node)))
            if not big.all():
                yield small(*(x[:cut][~big] for x in (h, n, node)), seen)
            if len(seen) > 1 << 18:
                seen.clear()
            rest = tuple(x[cut:] for x in (h, n, node))
            if len(rest[0]) > TILE or int(rest[1].sum(dtype=np.int64)) > TILE_SHINGLES and len(rest[0]) > 1:
                yield large(*rest)
                flowing, before = h[-1], (h[-1], node[-1])
                rest = tuple(x[:0] for x in rest)
        if len(rest[0]):
            yield small(*rest, seen)

    rows = prefixes.repartition("h").sortWithinPartitions("h", "n", "node")
    return rows.mapInArrow(released(run), "s long, t long, members array<struct<node:long,n:int>>, h long, node long, n int")


def _tiles(groups: DataFrame) -> DataFrame:
    """``tile, side, node``: pairs to look at are those of side 2 and those between sides 0 and 1."""
    once = groups.filter("members is not null").dropDuplicates(["s", "t"]).select(F.col("s").alias("tile"), F.lit(2).alias("side"), F.inline("members"))
    band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100.0 / PERCENT))).cast("int")
    big = groups.filter("h is not null").select("h", "node", "n", band.alias("band"))
    need = F.ceil(F.greatest(F.count(F.lit(1)) / F.lit(TILE), F.sum(F.col("n").cast("long")) / F.lit(TILE_SHINGLES)))
    sizes = stored(big.groupBy("h", "band").agg(need.cast("int").alias("blocks")))
    count = sizes.limit(BROADCAST_ROWS + 1).count()
    own = big.join(F.broadcast(sizes) if count <= BROADCAST_ROWS else sizes, ["h", "band"]).withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias(c)
    # Sets whose sizes fit are in one band or in two that follow each other.
    two = sizes.select("h", "band", every("block")).join(sizes.select("h", F.col("band").alias("to"), every("at")), "h")
    two = two.filter("to = band + 1 or (to = band and at >= block)").withColumn("tile", F.xxhash64("h", "band", "block", "to", "at"))
    same = (F.col("band") == F.col("to")) & (F.col("block") == F.col("at"))
    end = lambda band, block, side: F.struct(F.col(band).alias("band"), F.col(block).alias("block"), F.lit(side).alias("side"))
    ends = F.when(same, F.array(end("band", "block", 2))).otherwise(F.array(end("band", "block", 0), end("to", "at", 1)))
    cut = own.join(two.select("h", "tile", F.inline(ends)), ["h", "band", "block"])
    return once.select("tile", "side", "node").unionByName(cut.select("tile", "side", "node"))


def _by_tile(rows: DataFrame, work: Callable[[pa.Table], pa.RecordBatch], schema: str, keys: list[str], limit: int = 16 << 20) -> DataFrame:
    """``work`` on whole tiles, several at once; rows come sorted by their keys, then by size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0
        for batch in pieces(batches, "blob", limit):
            if held and size >= limit:
                cols = [batch.column(i).to_numpy() for i in range(len(keys))]
                last = [held[-1].column(i)[-1].as_py() for i in range(len(keys))]
                other = np.flatnonzero(np.any([c != v for c, v in zip(cols, last, strict=True)], axis=0))
                cut = int(other[0]) if len(other) else batch.num_rows
                held.append(batch.slice(0, cut))
                if cut == batch.num_rows:
                    continue
                yield work(pa.Table.from_batches(held))
                held, size, batch = [], 0, batch.slice(cut)
            held.append(batch)
            size += batch.nbytes
        if sum(b.num_rows for b in held):
            yield work(pa.Table.from_batches(held))

    return rows.repartition(*keys).sortWithinPartitions(*keys, "n", "node").mapInArrow(released(run), schema)


def _numbered(*columns: np.ndarray) -> np.ndarray:
    """A number for each run of equal rows."""
    new = np.zeros(len(columns[0]), bool)
    for c in columns:
        new[1:] |= c[1:] != c[:-1]
    return np.cumsum(new)


class Signatures:
    """The signatures of many rows, those of a width in one array."""

    def __init__(self, blobs: list[bytes]):
        self.width = np.array([len(x) // 8 for x in blobs], np.int64)
        self.slot, self.rows = np.zeros(len(blobs), np.int64), {}
        for w in np.unique(self.width).tolist():
            at = np.flatnonzero(self.width == w)
            self.slot[at] = np.arange(len(at))
            self.rows[w] = np.frombuffer(b"".join([blobs[x] for x in at]), U64).reshape(len(at), w)

    def differences(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Differing bits of the pairs (i, j), those of the same two widths at once."""
        out = np.empty(len(i), np.int64)
        key = self.width[i] << 32 | self.width[j]
        order = np.argsort(key, kind="stable")
        edges = np.append(np.flatnonzero(np.diff(key[order], prepend=-1)), len(order))
        for s, e in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
            wi, wj = int(self.width[i[order[s]]]), int(self.width[j[order[s]]])
            step = max(1, PAIRS // max(wi, wj))
            for c in range(s, e, step):
                at = order[c : min(e, c + step)]
                out[at] = differing(self.rows[wi][self.slot[i[at]]], self.rows[wj][self.slot[j[at]]])
        return out


def plausible(tile: np.ndarray, side: np.ndarray, n: np.ndarray, blobs: list[bytes], apart: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (i, j) of rows of one tile that sides, sizes and signatures do not rule out, and their differing bits.

    Rows are in the order of tile and size. With ``apart``, a component for each row, only pairs of two components.
    """
    marks = Signatures(blobs)
    scale = int(n.max(initial=0)) + 1
    place = tile * scale + n
    last = np.searchsorted(place, tile * scale + np.minimum(100 * n // PERCENT, scale - 1), "right")
    count = last - np.arange(len(n)) - 1
    ends = np.cumsum(count)
    out, at = [], 0
    while at < len(n):
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + PAIRS, "right")))
        i = np.repeat(np.arange(at, stop), count[at:stop])
        j = ranges(np.arange(at, stop) + 1, count[at:stop])
        ok = np.where(side[i] == 2, side[j] == 2, side[i] + side[j] == 1)
        if apart is not None:
            ok &= apart[i] != apart[j]
        i, j = i[ok], j[ok]
        bits = marks.differences(i, j)
        ok = _bits_fit(bits, n[i], n[j])
        out.append((i[ok], j[ok], bits[ok]))
        at = stop
    return tuple(np.concatenate([o[k] for o in out]) if out else np.zeros(0, np.int64) for k in range(3))


def forest(size: int, i: np.ndarray, j: np.ndarray, cost: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the least cost over the edges (i, j): which edges are in it, and each row's tree.

    Each round every tree takes its cheapest edge out, so there are few rounds.
    """
    label = np.arange(size)
    rank = np.lexsort((j, i, cost))
    inside = np.zeros(len(i), bool)
    while len(rank):
        u, v = label[i[rank]], label[j[rank]]
        live = u != v
        rank, u, v = rank[live], u[live], v[live]
        if not len(rank):
            break
        best = np.full(size, len(rank))
        np.minimum.at(best, u, np.arange(len(rank)))
        np.minimum.at(best, v, np.arange(len(rank)))
        chosen = np.unique(best[best < len(rank)])
        inside[rank[chosen]] = True
        parent = {}

        def root(x: int) -> int:
            while (y := parent.get(x, x)) != x:
                parent[x] = parent.get(y, y)
                x = y
            return x

        for a, b in zip(u[chosen].tolist(), v[chosen].tolist(), strict=True):
            a, b = root(a), root(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
        move = np.arange(size)
        for x in list(parent):
            move[x] = root(x)
        label = move[label]
    return inside, label


def _first_look(t: pa.Table) -> pa.RecordBatch:
    """``a, b`` of a tile's forest of plausible pairs, and ``tile, tree, node, side`` of the nodes whose tree leaves pairs out."""
    tile, side, node, n = (t.column(c).to_numpy() for c in ("tile", "side", "node", "n"))
    i, j, bits = plausible(_numbered(tile), side, n, t.column("blob").to_pylist())
    inside, tree = forest(len(node), i, j, bits / (n[i] + n[j]) if len(i) else bits)
    pairs = np.flatnonzero(inside)
    a, b = np.minimum(node[i[pairs]], node[j[pairs]]), np.maximum(node[i[pairs]], node[j[pairs]])
    more = np.zeros(len(node), bool)
    more[tree[i[~inside]]] = True
    rows = np.flatnonzero(more[tree])
    k, m = len(pairs), len(rows)
    null = lambda x: pa.nulls(x, pa.int64())
    return pa.RecordBatch.from_arrays([
        pa.concat_arrays([pa.array(a, pa.int64()), null(m)]), pa.concat_arrays([pa.array(b, pa.int64()), null(m)]),
        pa.concat_arrays([null(k), pa.array(tile[rows], pa.int64())]), pa.concat_arrays([null(k), pa.array(node[tree[rows]], pa.int64())]),
        pa.concat_arrays([null(k), pa.array(node[rows], pa.int64())]), pa.concat_arrays([null(k), pa.array(side[rows].astype(np.int64))]),
    ], names=["a", "b", "tile", "tree", "node", "side"])


def overlaps(sets: list[np.ndarray], i: np.ndarray, j: np.ndarray, dense: int = 1 << 24) -> np.ndarray:
    """Sizes of the intersections of sorted arrays i and j.

    Many pairs of few arrays are counted by products of their incidence with blocks of shingles, others one by one.
    """
    if not len(i):
        return np.zeros(0, np.int64)
    used, place = np.unique(np.concatenate([i, j]), return_inverse=True)
    own = np.repeat(np.arange(len(used)), [len(sets[x]) for x in used])
    names, column, times = np.unique(np.concatenate([sets[x] for x in used]), return_inverse=True, return_counts=True)
    shared = times[column] > 1
    own, column = own[shared], column[shared]
    _, column = np.unique(column, return_inverse=True)
    width = int(column.max(initial=-1)) + 1
    if len(used) * len(used) * width > 64 * sum(len(sets[a]) + len(sets[b]) for a, b in zip(i[:1000].tolist(), j[:1000].tolist(), strict=True)) / min(len(i), 1000) * len(i):
        return np.array([len(sets[a]) + len(sets[b]) - len(np.union1d(sets[a], sets[b])) for a, b in zip(i.tolist(), j.tolist(), strict=True)], np.int64)
    total = np.zeros((len(used), len(used)), np.float32)
    step = max(1, dense // len(used))
    order = np.argsort(column, kind="stable")
    own, column = own[order], column[order]
    for c in range(0, width, step):
        s, e = np.searchsorted(column, [c, c + step])
        block = np.zeros((len(used), min(step, width - c)), np.float32)
        block[own[s:e], column[s:e] - c] = 1
        total += block @ block.T
    return np.rint(total[place[: len(i)], place[len(i) :]]).astype(np.int64)


def _last_look(t: pa.Table) -> pa.RecordBatch:
    """``a, b``: links, by their arrays, between components of a tree, as few as join them."""
    tile, tree, side, node, n, comp = (t.column(c).to_numpy() for c in ("tile", "tree", "side", "node", "n", "comp"))
    sets = [np.frombuffer(x, U64) for x in t.column("blob").to_pylist()]
    group = _numbered(tile, tree)
    i, j, bits = plausible(group, side, n, [signature(x) for x in sets], comp)
    links, edge = np.zeros(len(i), bool), np.append(np.flatnonzero(np.diff(group[i], prepend=-1)), len(i))
    for s, e in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
        both = overlaps(sets, i[s:e], j[s:e])
        links[s:e] = 100 * both >= PERCENT * (n[i[s:e]] + n[j[s:e]] - both)
    i, j, bits = i[links], j[links], bits[links]
    _, start = np.unique(np.stack([group, comp]), axis=1, return_inverse=True)  # rows of one component are joined already
    start = start.ravel()
    inside, _ = forest(len(node), start[i], start[j], bits)
    i, j = i[inside], j[inside]
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(node[i], node[j]), pa.int64()), pa.array(np.maximum(node[i], node[j]), pa.int64())], names=["a", "b"])


def _some(table: DataFrame, need: DataFrame, column: str) -> DataFrame:
    """The rows of ``table`` whose ``column`` is in ``need``."""
    if need.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        need = F.broadcast(need)
    return table.join(need, column, "left_semi")


def _arrays(rows: DataFrame, first: DataFrame, need: DataFrame) -> DataFrame:
    """``node, blob``: the sorted shingle array of each node in ``need``, from the one document that ``first`` names for it."""

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches):
            sets = shingle_sets(texts_of(batch))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.tobytes() for x in sets], pa.binary())], names=["node", "blob"])

    where = stored(_some(first, need, "node"))
    if where.count() <= BROADCAST_ROWS:
        where = F.broadcast(where)
    return rows.join(where, rows["key"] == where["at"]).select("node", "text").mapInArrow(released(build), "node long, blob binary")


def _decided(pairs: DataFrame, arrays: DataFrame) -> DataFrame:
    """The pairs ``a, b`` whose arrays reach the similarity."""

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in pieces(batches, "xa"):
            keep = []
            for xa, xb in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                u, v = np.frombuffer(xa, U64), np.frombuffer(xb, U64)
                both = len(u) + len(v) - len(np.union1d(u, v))
                keep.append(100 * both >= PERCENT * (len(u) + len(v) - both))
            yield batch.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

    left = arrays.select(F.col("node").alias("a"), F.col("blob").alias("xa"))
    right = arrays.select(F.col("node").alias("b"), F.col("blob").alias("xb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "xa", "xb").mapInArrow(released(decide), "a long, b long")


def _links(rows: DataFrame, marks: DataFrame, first: DataFrame, prefixes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``a, b``: links that join all nodes that links can join, and ``node, comp`` of their components."""
    tiles = _tiles(stored(_groups(prefixes)))
    looked = stored(_by_tile(
        tiles.join(marks, "node").select("tile", "side", "node", "n", "blob"), _first_look,
        "a long, b long, tile long, tree long, node long, side long", ["tile"]))
    pairs = stored(looked.filter("a is not null").select("a", "b").distinct())
    arrays = stored(_arrays(rows, first, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()))
    links = stored(_decided(pairs, arrays))
    comps = stored(components(links))
    left = looked.filter("tile is not null").select("tile", "tree", "node", "side").join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    left = stored(left)
    apart = left.groupBy("tile", "tree").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.sum(F.xxhash64("node", "side").cast("decimal(38,0)")).alias("s"), F.sum(F.xxhash64("node", "side", F.lit(1)).cast("decimal(38,0)")).alias("t"))
    apart = apart.filter("lo <> hi").groupBy("s", "t").agg(F.min(F.struct("tile", "tree")).alias("x")).select("x.tile", "x.tree")
    open_ = stored(left.join(apart, ["tile", "tree"], "left_semi"))
    if open_.isEmpty():
        return links, comps
    sized = open_.join(marks.select("node", "n"), "node").join(arrays, "node")
    more = stored(_by_tile(sized.select("tile", "tree", "side", "node", "n", "comp", "blob"), _last_look, "a long, b long", ["tile", "tree"]).distinct())
    if more.isEmpty():
        return links, comps
    label = lambda c: comps.select(F.col("node").alias(c), F.col("comp").alias(f"c{c}"))
    between = more.join(label("a"), "a", "left").join(label("b"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
    joined = stored(components(between))
    moved = comps.join(joined.select(F.col("node").alias("comp"), F.col("comp").alias("to")), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp"))
    fresh = joined.join(comps, "node", "left_anti").select("node", "comp")
    return links.unionByName(more), stored(moved.unionByName(fresh))


def near_duplicates(docs: DataFrame) -> DataFrame:
    """``doc_id, n_shingles, component_id, n_links``: one row per input row, whatever other columns there are.

    ``n_links`` counts the links between different shingle sets that were needed to join the component's
    nodes. Null or wordless text has an empty set and is linked with nothing; a null doc_id keeps a null
    component and joins others as any row does. Repeated rows, and rows that share a doc_id, are rows of their own;
    ties of size are broken by the sets' names. Texts of any length are taken whole. An empty table gives no rows.
    """
    with small_batches(docs.sparkSession, BATCH_ROWS):
        return _near_duplicates(docs)


def _near_duplicates(docs: DataFrame) -> DataFrame:
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows, at = _keyed(rows)
    found = stored(_sets(rows.select(F.col("key").alias("doc_id"), "text")))
    every = found.filter("kind = 0").select(F.col("doc_id").alias("key"), "node", "also", "n", "blob")
    other = _shared_names(every.filter("node is not null"))
    every = _renamed(every, other)
    named = every.filter("node is not null")
    marks = named.groupBy("node").agg(F.min("n").cast("long").alias("n"), F.min("blob").alias("blob"), F.min("key").alias("at"))
    marks = stored(marks)
    prefixes = _prefixes(rows.select("key", "text"), _sketch(found.filter("kind = 1")), other)
    links, comps = _links(rows, marks.select("node", "n", "blob"), marks.select("node", "at"), prefixes)
    degree = links.select(F.explode(F.array("a", "b")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n_links"))
    labelled = every.select("key", "node", "n")
    if at is not None:
        labelled = labelled.join(at, "key")
    else:
        labelled = labelled.withColumn("doc_id", F.col("key"))
    labelled = labelled.join(comps.join(degree, "node", "left"), "node", "left").withColumn("label", F.coalesce("comp", "node"))
    least = labelled.filter("label is not null").groupBy("label").agg(F.min("doc_id").alias("least"))
    return labelled.join(least, "label", "left").select(
        "doc_id", F.col("n").alias("n_shingles"),
        F.when(F.col("doc_id").isNotNull(), F.coalesce("least", "doc_id")).alias("component_id"),
        F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"),
    )


def _keyed(rows: DataFrame, number: bool = True) -> tuple[DataFrame, DataFrame | None]:
    """``key, text`` with a key for each row: the doc_id where it is unique and not null, else a number; then also ``key, doc_id``."""
    if rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k")).filter("k > 1 or doc_id is null").isEmpty():
        return rows.select(F.col("doc_id").alias("key"), "text"), None
    kept = rows.select(F.monotonically_increasing_id().alias("key"), "doc_id", "text")
    kept = stored(kept) if number else kept
    return kept.select("key", "text"), kept.select("key", "doc_id")


def stage(docs: DataFrame) -> DataFrame:
    """``docs`` with one row of each component: of those with its smallest doc_id, the one whose columns hash least.

    Rows of different texts under one doc_id are apart unless they are linked. Rows without a doc_id all stay; other
    columns, whatever their names, come through. An empty table stays empty.
    """
    if _keyed(docs.select("doc_id", "text"), number=False)[1] is None:
        found = near_duplicates(docs.select("doc_id", "text"))
        gone = stored(found.filter("doc_id <> component_id").select("doc_id"))
        return docs.join(F.broadcast(gone) if gone.count() <= BROADCAST_ROWS else gone, "doc_id", "left_anti").select(*docs.columns)
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    kept = stored(docs.select(whole, F.monotonically_increasing_id().alias("doc_id"), F.col("doc_id").alias("own"), "text"))
    found = near_duplicates(kept.select("doc_id", "text")).select("doc_id", "component_id")
    placed = kept.select("doc_id", "own", F.xxhash64("row").alias("order")).join(found, "doc_id")
    first = placed.filter("own is not null").groupBy("component_id").agg(F.min(F.struct("own", "order", "doc_id"))["doc_id"].alias("doc_id")).select("doc_id")
    keep = first.unionByName(placed.filter("own is null").select("doc_id"))
    return kept.join(keep, "doc_id", "left_semi").select("row.*")


ORACLE = r"""
    WITH RECURSIVE t AS (SELECT row_number() OVER () AS rn, doc_id,
        list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
    g AS (SELECT DISTINCT rn, array_to_string(w[i:i + 4], ' ') AS s FROM (SELECT rn, w, unnest(range(1, greatest(len(w) - 3, CASE WHEN len(w) > 0 THEN 2 ELSE 1 END))) AS i FROM t)),
    c AS (SELECT rn, count(*) AS n FROM g GROUP BY rn),
    p AS (SELECT x.rn AS a, y.rn AS b, count(*) AS m FROM g x JOIN g y ON x.s = y.s AND x.rn <> y.rn GROUP BY 1, 2),
    e AS (SELECT a, b FROM p JOIN c ca ON ca.rn = a JOIN c cb ON cb.rn = b WHERE 100 * m >= 75 * (ca.n + cb.n - m)),
    r AS (SELECT rn AS a, rn AS b FROM t UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
    k AS (SELECT r.a AS rn, min(doc_id) AS component_id FROM r JOIN t ON t.rn = r.b GROUP BY r.a)
    SELECT t.doc_id, coalesce(c.n, 0) AS n_shingles, k.component_id FROM t JOIN k USING (rn) LEFT JOIN c USING (rn)"""
