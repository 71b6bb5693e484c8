"""Vectorised text kernels for Arrow batches: words, fingerprints of ranges, slices of bounded size."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
CACHES: list[Callable[[], None]] = []  # how to empty what an operator keeps in a worker between its tasks


def released(run: Callable[[Iterator], Iterator], keeps: bool = False) -> Callable[[Iterator], Iterator]:
    """``run`` for a worker that serves several operators: others' caches go first (unless it ``keeps`` them), and freed memory goes back to the system."""

    def whole(batches: Iterator) -> Iterator:
        if not keeps:
            for clear in CACHES:
                clear()
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim:
                trim(0)

    return whole


_MULTIPLIER = 0x9E3779B97F4A7C15  # odd, so it has an inverse modulo 2**64
SPACES = np.zeros(256, bool)
SPACES[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    return _mix_here(x.astype(U64, copy=True))


def _mix_here(x: np.ndarray) -> np.ndarray:
    part = x >> U64(30)
    x ^= part
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= np.right_shift(x, U64(27), out=part)
    x *= U64(0x94D049BB133111EB)
    x ^= np.right_shift(x, U64(31), out=part)
    return x


BYTE_CODES = mix(np.arange(1, 257, dtype=U64)) | U64(1)
_PLACED = mix(np.arange(1, (64 << 8) + 1, dtype=U64) * U64(_MULTIPLIER))  # by place below 64 and byte


_kept_powers: list[tuple[np.ndarray, np.ndarray]] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, n at least; the longest so far are kept."""
    if not _kept_powers or len(_kept_powers[0][0]) < n:
        out = []
        for base in (_MULTIPLIER, pow(_MULTIPLIER, -1, 1 << 64)):
            p = np.full(1 << max(18, int(n).bit_length()), base, U64)
            p[0] = 1
            out.append(np.multiply.accumulate(p))
        _kept_powers[:] = [(out[0], out[1])]
    return _kept_powers[0]


class Fingerprints:
    """64-bit fingerprints of any ranges of one symbol array, in constant time each."""

    def __init__(self, codes: np.ndarray):
        up, self.down = powers(len(codes) + 1)
        self.sums = np.empty(len(codes) + 1, U64)
        self.sums[0] = 0
        np.cumsum(codes * up[: len(codes)], out=self.sums[1:])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return _mix_here((self.sums[end] - self.sums[start]) * self.down[start] + (end - start).astype(U64))

    def every(self, size: int) -> np.ndarray:
        """The fingerprints of all ranges of ``size`` symbols, as by a call."""
        x = self.sums[size:] - self.sums[:-size]
        x *= self.down[: len(x)]
        x += U64(size)
        return _mix_here(x)


def texts_of(batch: pa.RecordBatch, name: str = "text") -> list[bytes]:
    """UTF-8 bytes of a string column; null gives empty."""
    return [x or b"" for x in batch.column(batch.schema.get_field_index(name)).cast(pa.binary()).to_pylist()]


def slices(texts: list[bytes], limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Runs of texts of about ``limit`` bytes; a longer text stands alone and stays whole."""
    start = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t) > limit:
            yield start, i
            start, size = i, 0
        size += len(t) + 1
    if start < len(texts):
        yield start, len(texts)


def pieces(batches: Iterator[pa.RecordBatch], name: str = "text", limit: int = 1 << 21) -> Iterator[pa.RecordBatch]:
    """The batches in slices of about ``limit`` bytes of one column; a longer value stands alone and stays whole."""
    for batch in batches:
        column = batch.column(batch.schema.get_field_index(name)).cast(pa.binary())
        ends = np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 1)
        start = 0
        while start < len(ends):
            before = ends[start - 1] if start else 0
            end = max(start + 1, int(np.searchsorted(ends, before + limit, "right")))
            yield batch.slice(start, end - start)
            start = end


def words_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Joined bytes, place of each text in them, and of each word its start, end and text."""
    buf = np.frombuffer(b" ".join(texts) + b" ", np.uint8)
    first = np.zeros(len(texts), np.int64)
    np.cumsum([len(t) + 1 for t in texts[:-1]], out=first[1:])
    ink = np.zeros(len(buf) + 2, np.int8)
    ink[1:-1] = ~SPACES[buf]
    edge = np.diff(ink)
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    return buf, first, start, end, np.searchsorted(first, start, "right") - 1


def word_codes(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of each word buf[start:end]: a sum of random values, one for each (place in the word, byte).

    No polynomial, so words of regular structure do not collide; callers that decide by it compare bytes.
    """
    kind = np.int32 if len(buf) < 1 << 22 else np.int64
    base = np.zeros(len(buf), kind)
    base[start] = start
    place = np.arange(len(buf), dtype=kind) - np.maximum.accumulate(base, out=base)
    codes = _PLACED[(place & 63) << 8 | buf]
    if len(start) and int((end - start).max()) > 64:
        far = np.flatnonzero(place > 63)
        codes[far] = mix(codes[far] + (place[far] >> 6).astype(U64) * U64(_MULTIPLIER))
    sums = np.zeros(len(buf) + 1, U64)
    np.cumsum(codes, out=sums[1:])
    return mix(sums[end] - sums[start] + (end - start).astype(U64))


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of each word and the text that it is in."""
    buf, _, start, end, doc = words_of(texts)
    return word_codes(buf, start, end), doc


def same_ranges(buf: np.ndarray, a: np.ndarray, b: np.ndarray, length: np.ndarray, other: np.ndarray | None = None, short: int = 24, limit: int = 1 << 21) -> np.ndarray:
    """Whether buf[a:a+length] equals other[b:b+length], for each of many ranges; short ones of a length are compared as rows.

    ``other`` is ``buf`` itself if none is given.
    """
    out = np.ones(len(a), bool)
    todo = a != b if other is None else np.ones(len(a), bool)
    other = buf if other is None else other
    for size in np.flatnonzero(np.bincount(np.minimum(length[todo], short + 1), minlength=short + 2)[: short + 1]).tolist():
        if not size:
            continue
        rows, theirs = (np.lib.stride_tricks.sliding_window_view(x, size) for x in (buf, other))
        every = np.flatnonzero(todo & (length == size))
        for c in range(0, len(every), limit // size):
            at = every[c : c + limit // size]
            out[at] = (rows[a[at]] == theirs[b[at]]).all(1)
    long = np.flatnonzero(todo & (length > short))
    ends = np.cumsum(length[long])
    at = 0
    while at < len(long):
        before = ends[at - 1] if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, before + limit, "right")))
        part = long[at:stop]
        off = np.flatnonzero(buf[ranges(a[part], length[part])] != other[ranges(b[part], length[part])])
        if len(off):
            out[part[np.unique(np.searchsorted(ends[at:stop] - before, off, "right"))]] = False
        at = stop
    return out


def exact_ids(codes: np.ndarray, buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Dense numbers of the words buf[start:end], equal where and only where their bytes are; ``codes`` are their hashes."""
    _, first, inv = np.unique(codes, return_index=True, return_inverse=True)
    size = end - start
    one = first[inv]
    fine = size == size[one]
    at = np.flatnonzero(fine)
    fine[at] = same_ranges(buf, start[at], start[one[at]], size[at])
    if fine.all():
        return inv
    known: dict[bytes, int] = {}  # two words share a hash: by their bytes alone
    data = buf.tobytes()
    return np.array([known.setdefault(data[s:e], len(known)) for s, e in zip(start.tolist(), end.tolist(), strict=True)])


def window_hashes(h: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` symbols (across texts too; callers drop those)."""
    if len(h) < size:
        return np.zeros(0, U64)
    out = np.zeros(len(h) - size + 1, U64)
    for i in range(size):
        out *= U64(_MULTIPLIER)
        out += h[i : len(h) - size + 1 + i]
    return mix(out)


def ranges(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """start[0], start[0]+1, ... for each range, one after another."""
    total = int(length.sum())
    if not total:
        return np.zeros(0, np.int64)
    before = np.cumsum(length) - length
    return np.repeat(start - before, length) + np.arange(total)
