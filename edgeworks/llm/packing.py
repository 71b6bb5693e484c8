"""Best-fit packing of token sequences, certified by dual-feasible lower bounds.

Documents are tokenised once. Pieces are dealt to partitions of bounded size, each packed best-fit
decreasing. A partition whose bin count exceeds its lower bound releases its emptiest bins; released
pieces of neighbouring partitions meet in larger groups and are packed again, until one group is left.
"""

from __future__ import annotations

import itertools
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.llm._text import CACHES, U64, Fingerprints, ranges, released, same_ranges
from edgeworks.plans.session import reliable, small_batches

CAPACITY = 2048
BATCH_ROWS = 1000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
_loaded: dict[str, PieceEncoder] = {}
CACHES.append(_loaded.clear)


def default_tokenizer() -> str:
    """Path of the public byte-level vocabulary on this machine."""
    from edgeworks import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Pool:
    """Arrays of numbers, one after another in one that grows."""

    def __init__(self):
        self.flat, self.used, self.count = np.zeros(1 << 16, np.uint32), 0, 0
        self.at, self.n = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64)

    def add(self, values: np.ndarray, lengths: np.ndarray) -> None:
        """Append arrays of these lengths, given one after another."""
        m, k = len(values), len(lengths)
        while self.used + m > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros(max(m, len(self.flat)), np.uint32)])
        while self.count + k > len(self.at):
            self.at, self.n = (np.concatenate([x, np.zeros(len(x), np.int64)]) for x in (self.at, self.n))
        self.flat[self.used : self.used + m] = values
        ends = np.cumsum(lengths)
        self.at[self.count : self.count + k], self.n[self.count : self.count + k] = self.used + ends - lengths, lengths
        self.used += m
        self.count += k

    def only(self, which: np.ndarray) -> None:
        """Keep the arrays ``which``, in that order."""
        values, lengths = self.flat[ranges(self.at[which], self.n[which])], self.n[which]
        self.used = self.count = 0
        self.add(values, lengths)


class PieceEncoder:
    """Encodes whole batches; a distinct pre-token goes through the tokenizer once while it is known.

    Beyond ``keep`` known ones those that came again stay, the most used of them if they are too many.

    Pre-tokens of the byte-level pattern are runs of one character class, found on the code point array. A hash finds
    the ids of one that is known, and its code points are compared with the known ones.
    Texts with an ASCII apostrophe or a special token's string take the tokenizer's own path.
    """

    def __init__(self, path: str, keep: int = 300_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        import regex
        from tokenizers import Tokenizer

        self.tokenizer, self.keep = Tokenizer.from_file(path), keep
        special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.aside = regex.compile("|".join(["'", *map(regex.escape, special)]))
        every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
        self.kind = np.full(0x110000, 3, np.uint8)
        for k, pattern in ((0, r"\s+"), (1, r"\p{L}+"), (2, r"\p{N}+")):
            for m in regex.finditer(pattern, every):
                a, b = m.span()
                self.kind[[ord(c) for c in every[a:b]]] = k
        self._clear()

    def _clear(self) -> None:
        self.known: dict[int, int] = {}
        self.slots = 0
        self.ids, self.chars = Pool(), Pool()
        self.uses = np.zeros(1 << 14, np.int32)  # later batches that a slot served, halved at each clearance

    def _thin(self) -> None:
        """Forget slots that no later batch asked for, and the least used beyond half of ``keep``."""
        hashes = np.fromiter(self.known.keys(), U64, len(self.known))
        slot = np.fromiter(self.known.values(), np.int64, len(self.known))
        uses = self.uses[slot]
        stay = np.flatnonzero(uses)
        stay = stay[np.argsort(-uses[stay], kind="stable")[: self.keep // 2]]
        for pool in (self.ids, self.chars):
            pool.only(slot[stay])
        self.slots = len(stay)
        self.known = dict(zip(hashes[stay].tolist(), range(self.slots), strict=True))
        self.uses[: self.slots] = uses[stay] >> 1
        self.uses[self.slots :] = 0

    def _batch(self, texts: list[str]) -> list[list[int]]:
        call = getattr(self.tokenizer, "encode_batch_fast", self.tokenizer.encode_batch)
        return [x.ids for x in call(texts, add_special_tokens=False)]

    def _learn(self, joined: str, cp: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """New slots for the ids and code points of the pre-tokens joined[start:end]."""
        if not len(start):
            return start
        found = self._batch([joined[a:b] for a, b in zip(start.tolist(), end.tolist(), strict=True)])
        lengths = np.fromiter(map(len, found), np.int64, len(found))
        self.ids.add(np.fromiter(itertools.chain.from_iterable(found), np.uint32, int(lengths.sum())), lengths)
        self.chars.add(cp[ranges(start, end - start)], end - start)
        self.slots += len(found)
        if self.slots > len(self.uses):
            self.uses = np.concatenate([self.uses, np.zeros(self.slots, np.int32)])
        return np.arange(self.slots - len(found), self.slots)

    def _slots(self, joined: str, cp: np.ndarray, t0: np.ndarray, t1: np.ndarray) -> np.ndarray:
        """The slot of each pre-token cp[t0:t1]."""
        if self.slots > self.keep:
            self._thin()
        size = t1 - t0
        hashes, one, inv = np.unique(Fingerprints(cp.astype(U64) + U64(1))(t0, t1), return_index=True, return_inverse=True)
        like = one[inv]
        fine = size == size[like]
        at = np.flatnonzero(fine)
        fine[at] = same_ranges(cp, t0[at], t0[like[at]], size[at])
        slot = np.array([self.known.get(h, -1) for h in hashes.tolist()], np.int64)
        at = np.flatnonzero(slot >= 0)
        mine, theirs = one[at], slot[at]
        same = size[mine] == self.chars.n[theirs]
        at, mine, theirs, other = at[same], mine[same], theirs[same], at[~same]
        same = same_ranges(cp, t0[mine], self.chars.at[theirs], size[mine], self.chars.flat)
        slot[other] = slot[at[~same]] = -1
        self.uses[slot[slot >= 0]] += 1
        new = np.flatnonzero(slot < 0)
        slot[new] = self._learn(joined, cp, t0[one[new]], t1[one[new]])
        for h, k in zip(hashes[new].tolist(), slot[new].tolist(), strict=True):
            self.known.setdefault(h, k)
        out = slot[inv]
        odd = np.flatnonzero(~fine)  # pre-tokens of this batch whose hash deceives
        out[odd] = self._learn(joined, cp, t0[odd], t1[odd])
        return out

    def encode(self, texts: list[str]) -> Iterator[np.ndarray]:
        """The ids of each text."""
        odd = {i: t for i, t in enumerate(texts) if self.aside.search(t)}
        theirs = dict(zip(odd, self._batch(list(odd.values())), strict=True)) if odd else {}
        plain = ["" if i in odd else t for i, t in enumerate(texts)]
        joined, sizes = "".join(plain), np.array([len(t) for t in plain], np.int64)
        bound = np.concatenate([[0], np.cumsum(sizes)])
        if joined:
            ids, per_doc = self._joined(joined, bound)
        else:
            ids, per_doc = np.zeros(0, np.uint32), np.zeros(len(texts) + 1, np.int64)
        for i in range(len(texts)):
            yield np.array(theirs[i], np.uint32) if i in theirs else ids[per_doc[i] : per_doc[i + 1]]

    def _joined(self, joined: str, bound: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        cp = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        kind, n = self.kind[cp], len(cp)
        run = np.empty(n + 1, bool)
        run[0] = run[n] = True
        np.not_equal(kind[1:], kind[:-1], out=run[1:n])
        head = np.zeros(n + 1, bool)
        head[bound] = True
        run |= head
        starts = np.flatnonzero(run[:n])
        ends = np.append(starts[1:], n)
        space = kind[starts] == 0
        # A white-space run before other text of the same document gives up its last character.
        gives = space & ~head[ends] & (ends < n)
        last = ends[gives] - 1
        mark = run[:n].copy()
        mark[last] = True
        mark[last[cp[last] == 0x20] + 1] = False
        t0 = np.flatnonzero(mark)
        t1 = np.append(t0[1:], n)
        slot = self._slots(joined, cp, t0, t1)
        length = self.ids.n[slot]
        ids = self.ids.flat[ranges(self.ids.at[slot], length)]
        total = np.concatenate([[0], np.cumsum(length)])
        return ids, total[np.searchsorted(t0, bound)]


def encoder(path: str) -> PieceEncoder:
    if path not in _loaded:
        _loaded[path] = PieceEncoder(path)
    return _loaded[path]


def token_pieces(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, slice_chars: int = 500_000) -> DataFrame:
    """A row per piece of each document: its ids, then id 0, cut only beyond ``capacity``; the first piece takes the remainder.

    Null text is empty and gives the one id 0. Repeated rows give repeated pieces.
    """
    path = path or default_tokenizer()

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), [x or "" for x in batch.column(1).to_pylist()]
            at = 0
            while at < len(texts):
                stop, size = at, 0
                while stop < len(texts) and (stop == at or size + len(texts[stop]) <= slice_chars):
                    size += len(texts[stop])
                    stop += 1
                rows: list[tuple] = []
                for doc, t in zip(ids[at:stop], enc.encode(texts[at:stop]), strict=True):
                    t = np.append(t, np.uint32(0)).astype("<u4")
                    first = len(t) % capacity or capacity
                    start, k = 0, 0
                    while start < len(t):
                        end = start + (first if k == 0 else capacity)
                        rows.append((doc, k, start, end - start, zlib.crc32(t[start:end].tobytes())))
                        start, k = end, k + 1
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)],
                    names=["doc_id", "piece", "start", "length", "ids_crc32"],
                )
                at = stop

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(released(cut, True), PIECES)


def lower_bound(counts: np.ndarray, capacity: int) -> int:
    """Least number of bins for ``counts[x]`` pieces of length x, by two families of dual-feasible functions."""
    x = np.arange(capacity + 1)
    best = -(-int((counts * x).sum()) // capacity)
    c, cx = np.concatenate([[0], np.cumsum(counts)]), np.concatenate([[0], np.cumsum(counts * x)])
    for t in range(1, capacity // 2 + 1):  # over capacity - t: whole; under t: nothing
        large = c[-1] - c[capacity - t + 1]
        middle = cx[capacity - t + 1] - cx[t]
        best = max(best, -(-int(large * capacity + middle) // capacity))
    for k in range(1, 21):  # rounded down to k-ths, except where (k + 1) x is a multiple of the capacity
        y = np.where((k + 1) * x % capacity == 0, x * k, (k + 1) * x // capacity * capacity)
        best = max(best, -(-int((counts * y).sum()) // (capacity * k)))
    return best


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Bin and offset of each piece, and the number of bins."""
    order = np.argsort(-lengths, kind="stable")
    bins, offsets, used = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    by_free: list[list[int]] = [[] for _ in range(capacity + 1)]
    filled = 0  # bit f: some bin has exactly f free
    for i in order.tolist():
        size = int(lengths[i])
        above = filled >> size
        if above:
            free = size + (above & -above).bit_length() - 1
            b = by_free[free].pop()
            if not by_free[free]:
                filled &= ~(1 << free)
        else:
            free, b, used = capacity, used, used + 1
        bins[i], offsets[i] = b, capacity - free
        by_free[free - size].append(b)
        filled |= 1 << (free - size)
    return bins, offsets, used


def _packer(level: int, capacity: int, last: bool):
    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["length", "doc_id", "piece"], ascending=[False, True, True], kind="stable").reset_index(drop=True)
        lengths = pdf["length"].to_numpy()
        bins, offsets, used = best_fit_decreasing(lengths, capacity)
        bound = lower_bound(np.bincount(lengths, minlength=capacity + 1), capacity)
        gap = used - bound
        loose = np.zeros(len(pdf), bool)
        if not last:  # the bound is rounded up to whole bins, so the emptiest bin is never certified among partitions
            fill = np.bincount(bins, weights=lengths, minlength=used)
            emptiest = np.argsort(fill, kind="stable")[: 8 * gap + 8 if gap else 1]
            emptiest = emptiest[fill[emptiest] < capacity]
            loose = np.isin(bins, emptiest)
        part = int(pdf["part"].iloc[0])
        return pdf.assign(sequence_id=(level << 56) | (part << 24) | bins, offset=offsets, bins=used, bound=bound, loose=loose)

    return pack


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, part_pieces: int = 4096, fan: int = 8) -> DataFrame:
    """``doc_id, piece, start, length, ids_crc32, sequence_id, offset`` of each piece.

    ``part_pieces`` bounds a partition, ``fan`` the number of partitions that exchange. An empty table gives no rows.
    """
    with small_batches(docs.sparkSession, BATCH_ROWS):
        pieces = reliable(token_pieces(docs, path, capacity))
    whole = pieces.filter(F.col("length") == capacity).withColumns({
        "sequence_id": F.monotonically_increasing_id() + F.lit(1 << 62), "offset": F.lit(0).cast("long")})
    open_pieces = pieces.filter(F.col("length") < capacity)
    parts = max(1, -(-open_pieces.count() // part_pieces))
    pool = open_pieces.withColumn("part", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(parts)))
    out, level = [whole], 0
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    while True:
        last = parts == 1 or level == 60
        packed = reliable(pool.groupBy("part").applyInPandas(
            _packer(level, capacity, last), f"{PIECES}, part long, sequence_id long, offset long, bins long, bound long, loose boolean"))
        out.append(packed.filter(~F.col("loose")))
        pool = packed.filter("loose").select(*names[:5], F.floor(F.col("part") / fan).alias("part"))
        parts, level = -(-parts // fan), level + 1
        if last or pool.isEmpty():
            break
    result = out[0].select(*names)
    for df in out[1:]:
        result = result.unionByName(df.select(*names))
    return result
