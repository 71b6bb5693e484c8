"""Substring deduplication with a compressed FM-index per shard.

In a shard, only runs of windows whose fingerprint comes twice can repeat. They are indexed by the
Burrows-Wheeler transform of their words (numbered by their bytes) in a wavelet matrix. Backward
search runs over all stretches at once and gives matching statistics: the longest stretch ending at each
place that the shard holds at least twice. Intervals of the threshold's length and more are reported.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.llm._repeats import Unit, covered, numbered, removals, renamed
from edgeworks.llm._text import U64, exact_ids, mix, ranges, texts_of, window_hashes, word_codes, words_of

WINDOW = 35
LANE = 96
UNIT = Unit(words=True, window=WINDOW, gram=8, first_stays=False)


def suffix_order(symbols: np.ndarray, depth: int) -> np.ndarray:
    """Places in the order of their suffixes, by ranks of doubling length; exact beyond ``depth`` symbols or to the end."""
    n = len(symbols)
    rank = symbols.astype(np.int64)
    length = 1
    while True:
        ahead = np.zeros(n, np.int64)
        if length < n:
            ahead[: n - length] = rank[length:] + 1
        key = rank.astype(U64) << U64(32) | ahead.astype(U64)
        order = np.argsort(key, kind="stable")
        ranked = key[order]
        change = np.concatenate([[False], ranked[1:] != ranked[:-1]])
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(change)
        length *= 2
        if length >= depth or rank[order[-1]] == n - 1:
            return order


_BELOW = (U64(1) << np.arange(64, dtype=U64)) - U64(1)  # the bits below each place of a word


class WaveletMatrix:
    """Rank over a sequence of symbols: one bit row per level, packed in words with counts before each word."""

    def __init__(self, symbols: np.ndarray, alphabet: int):
        self.n = len(symbols)
        self.levels: list[tuple[np.ndarray, np.ndarray, int]] = []
        now = symbols.astype(np.uint32)
        for level in range(max(1, int(alphabet - 1).bit_length()) - 1, -1, -1):
            bit = (now >> np.uint32(level)) & np.uint32(1)
            words = np.zeros(self.n // 64 + 1, U64)
            packed = np.packbits(bit.astype(np.uint8), bitorder="little")
            words.view(np.uint8)[: len(packed)] = packed
            before = np.zeros(len(words), np.int64)
            before[1:] = np.cumsum(np.bitwise_count(words[:-1]))
            ones = bit.astype(bool)
            self.levels.append((words, before, self.n - int(ones.sum())))
            now = np.concatenate([now[~ones], now[ones]])

    def ranks(self, symbol: np.ndarray, places: np.ndarray) -> np.ndarray:
        """How often each symbol stands before each place, counted from a base that depends on the symbol alone.

        ``places`` may have several rows for the symbols.
        """
        depth = len(self.levels)
        for i, (words, before, zeros) in enumerate(self.levels):
            block = places >> 6
            ones = before[block] + np.bitwise_count(words[block] & _BELOW[places & 63])
            places = np.where((symbol >> (depth - 1 - i)) & 1 == 1, ones + zeros, places - ones)
        return places


class FMIndex:
    """Backward search over a sequence whose symbol 0 separates stretches."""

    def __init__(self, symbols: np.ndarray, alphabet: int, depth: int):
        order = suffix_order(symbols, depth)
        self.n = len(symbols)
        self.tree = WaveletMatrix(symbols[order - 1], alphabet)
        self.before = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=alphabet))])[:alphabet]
        every = np.arange(alphabet)
        self.base = self.tree.ranks(every, np.zeros(alphabet, np.int64))

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        a, b = self.tree.ranks(symbol, np.stack([lo, hi])) + (self.before[symbol] - self.base[symbol])
        return a, b


def matching_intervals(index: FMIndex, symbols: np.ndarray, first: np.ndarray, last: np.ndarray, threshold: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of the maximal stretches of ``threshold`` symbols and more that the index holds twice.

    One lane per stretch [first, last), right to left. A lane grows its match while two occurrences are left,
    reports it if long enough, and resumes with the longest end that the report has not settled.
    """
    end, lane = last.copy(), np.flatnonzero(last - first >= threshold)
    at, lo, hi = last.copy(), np.zeros(len(first), np.int64), np.full(len(first), index.n, np.int64)
    starts, ends = [], []
    while len(lane):
        can = at[lane] > first[lane]
        grow = lane[can]
        a, b = index.extend(symbols[at[grow] - 1], lo[grow], hi[grow])
        twice = b - a >= 2
        more = grow[twice]
        at[more] -= 1
        lo[more], hi[more] = a[twice], b[twice]
        stop = np.concatenate([lane[~can], grow[~twice]])
        found = stop[end[stop] - at[stop] >= threshold]
        starts.append(at[found].copy())
        ends.append(end[found].copy())
        # Ends down to at + threshold are settled by a report; without one only the next end is untried.
        settled = end[stop] - at[stop] >= threshold
        end[stop] = np.where(settled, at[stop] + threshold - 1, end[stop] - 1)
        at[stop] = end[stop]
        lo[stop], hi[stop] = 0, index.n
        done = np.zeros(len(first), bool)
        done[stop[end[stop] - first[stop] < threshold]] = True
        lane = lane[~done[lane]]
    return np.concatenate([np.zeros(0, np.int64), *starts]), np.concatenate([np.zeros(0, np.int64), *ends])


def fm_kernel(group: np.ndarray, starts: np.ndarray, split: np.ndarray, body: list[bytes], unit: Unit) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """Of each window of a shard's stretches: seen twice; and those that stand for their equals elsewhere, with their text."""
    w = unit.window
    buf, _, start, end, _ = words_of(body)
    h = word_codes(buf, start, end)
    own = np.repeat(np.arange(len(starts)), starts)
    length = starts + w - 1
    begin = np.cumsum(length) - length  # a stretch's first word
    offset = np.arange(len(own)) - np.repeat(np.cumsum(starts) - starts, starts)
    word = begin[own] + offset  # a window's first word; windows never leave their stretch
    name = mix(window_hashes(h, w)[word] ^ mix(group[own].astype(U64)))
    hit = np.zeros(len(own), bool)
    _, one, kind, times = np.unique(name, return_index=True, return_inverse=True, return_counts=True)
    twice = np.flatnonzero(times[kind] > 1)
    if len(twice):
        new = np.concatenate([[True], (own[twice][1:] != own[twice][:-1]) | (twice[1:] != twice[:-1] + 1)])
        run = twice[new]
        size = np.diff(np.append(np.flatnonzero(new), len(twice)))
        hit[twice] = _repeating(group[own[run]], word[run], size, (buf, start, end, h), w)
    at = np.flatnonzero(split[own])
    spare = at[np.unique(kind[at], return_index=True)[1]] if len(at) else at
    data = buf.tobytes()
    texts = [b" ".join(data[start[word[i]] : end[word[i] + w - 1]].split()) for i in spare.tolist()]
    return hit, spare, texts


def lanes(first: np.ndarray, last: np.ndarray, threshold: int, step: int = LANE) -> tuple[np.ndarray, np.ndarray]:
    """Stretches [first, last) cut into ones of ``step`` window starts, so that all are searched side by side and none for long."""
    count = np.maximum(1, -(-(last - first - threshold + 1) // step))
    begin = ranges(np.zeros(len(first), np.int64), count) * step + np.repeat(first, count)
    return begin, np.minimum(begin + step + threshold - 1, np.repeat(last, count))


def _repeating(group: np.ndarray, first: np.ndarray, starts: np.ndarray, words: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray], w: int) -> np.ndarray:
    """Of each window of the runs (``starts`` windows from word ``first`` on): whether its group has it twice, by the index."""
    buf, begin, end, h = words
    length = starts + w - 1
    flat = ranges(first, length)
    ids = exact_ids(h[flat], buf, begin[flat], end[flat])
    edge = np.cumsum(length) - length
    # Runs of one group with the same words are indexed once, and all their windows are seen twice.
    data = ids.astype(np.int32).tobytes()
    kinds: dict[tuple[int, bytes], int] = {}
    kind = np.array([kinds.setdefault((g, data[4 * a : 4 * (a + n)]), len(kinds)) for g, a, n in zip(group.tolist(), edge.tolist(), length.tolist(), strict=True)])
    _, pick = np.unique(kind, return_index=True)
    many = np.bincount(kind) > 1
    size, place = length[pick], ranges(edge[pick], length[pick])
    # Symbols of one anchor's group never match another's, so a place counts once.
    _, inv = np.unique(np.repeat(group[pick], size) * (int(ids.max()) + 1) + ids[place], return_inverse=True)
    from_ = np.cumsum(size + 1) - size
    symbols = np.zeros(int((size + 1).sum()), np.int64)
    symbols[ranges(from_, size)] = inv + 1
    mark = np.zeros(len(symbols) + 1, np.int64)
    if not many.all():
        index = FMIndex(symbols, int(inv.max()) + 2, int(size.max()) + 1)
        s, e = matching_intervals(index, symbols, *lanes(from_[~many], (from_ + size)[~many], w), w)
        np.add.at(mark, s, 1)
        np.add.at(mark, e - w + 1, -1)
    own = np.repeat(np.arange(len(starts)), starts)
    offset = np.arange(len(own)) - np.repeat(np.cumsum(starts) - starts, starts)
    return many[kind[own]] | (np.cumsum(mark)[offset + from_[kind[own]]] > 0)


def remove_repeats(docs: DataFrame, unit: Unit = UNIT) -> DataFrame:
    """``doc_id, n_words, kept``: the words that no repeated window covers, joined by spaces.

    Null text has no words. Rows that repeat a doc_id and its text are one document, given as often as they
    stand, so they do not repeat each other. An empty table gives no rows.
    """
    rows, names = numbered(docs)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, kept = [], []
            for text, runs in zip(texts_of(batch), batch.column(2).to_pylist(), strict=True):
                words = text.split()
                gone = covered(len(words), runs, unit.window) if runs else ()
                total.append(len(words))
                kept.append([w.decode() for w, g in zip(words, gone, strict=True) if not g] if runs else [w.decode() for w in words])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(total, pa.int64()), pa.array([len(k) for k in kept], pa.int64()), pa.array([" ".join(k) for k in kept])], names=["key", "n_words", "n_kept", "kept"])

    return renamed(removals(rows, unit, fm_kernel).mapInArrow(cut, "key long, n_words long, n_kept long, kept string"), names)


def digest(docs: DataFrame) -> DataFrame:
    return remove_repeats(docs).select("doc_id", "n_words", (F.col("n_words") - F.col("n_kept")).alias("n_removed"), F.sha2(F.col("kept").cast("binary"), 256).alias("kept_sha256"))


ORACLE = r"""
    WITH t AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
    g AS (SELECT doc_id, i, md5(array_to_string(w[i:i + 34], ' ')) AS s FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS i FROM t)),
    r AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY s) AS c FROM g) WHERE c > 1),
    x AS (SELECT DISTINCT doc_id, unnest(range(i, i + 35)) AS i FROM r),
    y AS (SELECT doc_id, list(i) AS gone FROM x GROUP BY doc_id),
    z AS (SELECT doc_id, w, CASE WHEN gone IS NULL THEN w ELSE list_transform(list_filter(list_zip(w, range(1, len(w) + 1)), lambda p: NOT list_contains(gone, p[2])), lambda p: p[1]) END AS k FROM t LEFT JOIN y USING (doc_id))
    SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - len(k) AS BIGINT) AS n_removed, sha256(array_to_string(k, ' ')) AS kept_sha256 FROM z"""
