"""Exact substring deduplication by prefix doubling of (position, rank) pairs.

Spark's shuffle and sort deal the positions by their anchor, the first rank. Later rounds only split groups
of equal rank, so they run inside the partition: at growing offsets the pairs (rank, rank ahead) are sorted
and ranked anew, positions that become unique drop out, and the rounds end at the threshold.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgeworks.llm._repeats import Unit, covered, numbered, removals, renamed
from edgeworks.llm._text import BYTE_CODES, U64, Fingerprints, mix, same_ranges, texts_of

THRESHOLD = 100
UNIT = Unit(words=False, window=THRESHOLD, gram=20, first_stays=True)


def doubling_kernel(group: np.ndarray, starts: np.ndarray, split: np.ndarray, body: list[bytes], unit: Unit) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """Of each window start: whether an earlier one has the same bytes; and those that stand for their equals elsewhere, with their bytes.

    Stretches come in the order of documents and places, and sorts are stable, so the first of a rank is the earliest.
    """
    w = unit.window
    buf = np.frombuffer(b"".join(body), np.uint8)
    names = Fingerprints(BYTE_CODES[buf])
    length = starts + w - 1
    own = np.repeat(np.arange(len(starts)), starts)
    place = np.arange(len(own)) - np.repeat(np.cumsum(starts) - starts, starts) + (np.cumsum(length) - length)[own]
    hit, stands = np.zeros(len(own), bool), np.zeros(len(own), bool)
    always = split[own]
    live, rank, reach = np.arange(len(own)), group[own].astype(U64), 0
    step = -(-w // 4)
    while len(live):
        grown = min(w, max(step, 2 * reach))
        ahead = place[live] + max(0, grown - max(step, reach))
        key = mix(rank * U64(0x9E3779B97F4A7C15) ^ names(ahead, ahead + max(step, reach)))
        order = np.argsort(key, kind="stable")
        ranked = key[order]
        new = np.flatnonzero(np.concatenate([[True], ranked[1:] != ranked[:-1]]))
        size = np.diff(np.append(new, len(live)))
        reach = grown
        if reach == w:
            earliest = np.empty(len(live), np.int64)
            earliest[order] = np.repeat(order[new], size)
            earliest = _same_bytes(buf, place[live], group[own[live]], earliest, w)
            first = earliest == np.arange(len(live))
            hit[live[~first]] = True
            stands[live[first & always[live]]] = True
            break
        rank = np.empty(len(live), U64)
        rank[order] = np.repeat(np.arange(len(new), dtype=U64), size)
        alone = np.zeros(len(live), bool)
        alone[order] = np.repeat(size == 1, size)
        keep = ~alone | always[live]
        live, rank = live[keep], rank[keep]
    spare = np.flatnonzero(stands)
    data = buf.tobytes() if len(spare) else b""
    return hit, spare, [data[i : i + w] for i in place[spare].tolist()]


def _same_bytes(buf: np.ndarray, place: np.ndarray, group: np.ndarray, earliest: np.ndarray, w: int) -> np.ndarray:
    """``earliest``, the earliest window that each is ranked with, after a comparison of bytes.

    Windows that follow each other, and are ranked with ones that do, are compared as one range.
    """
    gap = place - place[earliest]
    new = np.ones(len(place), bool)
    new[1:] = (place[1:] != place[:-1] + 1) | (gap[1:] != gap[:-1])
    run = np.flatnonzero(new)
    size = np.diff(np.append(run, len(place))) + w - 1
    fine = same_ranges(buf, place[run], place[run] - gap[run], size)
    if fine.all():
        return earliest
    out = earliest.copy()
    doubt = np.isin(earliest, np.unique(earliest[np.repeat(~fine, size - w + 1)]))  # every window of a rank that is not sure
    data, known = buf.tobytes(), {}
    for i in np.flatnonzero(doubt).tolist():
        out[i] = known.setdefault((int(group[i]), data[place[i] : place[i] + w]), i)
    return out


def remove_repeats(docs: DataFrame, unit: Unit = UNIT) -> DataFrame:
    """``doc_id, n_bytes, n_removed, n_spans, kept``: the bytes (``kept``) outside every window that starts earlier too.

    Null text has no bytes. Rows that repeat a doc_id and its text are one document, given as often as they
    stand; a null doc_id comes after all others. An empty table gives no rows.
    """
    rows, names = numbered(docs)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, runs in zip(texts_of(batch), batch.column(2).to_pylist(), strict=True):
                if not runs:
                    out.append((len(text), 0, 0, text))
                    continue
                gone = covered(len(text), runs, unit.window)
                spans = int(gone[0]) + int((gone[1:] & ~gone[:-1]).sum())
                out.append((len(text), int(gone.sum()), spans, np.frombuffer(text, np.uint8)[~gone].tobytes()))
            n, removed, spans, kept = zip(*out, strict=True) if out else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], names=["key", "n_bytes", "n_removed", "n_spans", "kept"])

    return renamed(removals(rows, unit, doubling_kernel).mapInArrow(cut, "key long, n_bytes long, n_removed long, n_spans long, kept binary"), names)


def digest(docs: DataFrame) -> DataFrame:
    return remove_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
