"""Language identification by rank-order n-gram profiles and out-of-place distance."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from edgeworks.llm._text import U64, slices, texts_of

UNKNOWN = "und"
_tables: list[np.ndarray] = []


def _letters() -> np.ndarray:
    """Lower-case code point of each letter, 0 for other characters."""
    if not _tables:
        t = np.zeros(0x110000, np.uint32)
        for i in range(0x110000):
            c = chr(i)
            if c.isalpha():
                low = c.lower()
                t[i] = ord(low) if len(low) == 1 else i
        _tables.append(t)
    return _tables[0]


def grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the 1-, 2- and 3-grams of each text's padded words, and the text of each.

    21 bits hold a character and 0 is the pad, so a code is the n-gram itself, not a hash.
    """
    strings = [t.decode("utf-8", "replace") for t in texts]
    cp = np.frombuffer("".join([" ", *(s + " " for s in strings)]).encode("utf-32-le"), np.uint32)
    owner = np.repeat(np.arange(len(texts), dtype=np.int64), [len(s) + 1 + (i == 0) for i, s in enumerate(strings)])
    z = _letters()[cp]
    keep = z != 0
    keep[1:] |= z[:-1] != 0
    keep[:-1] |= z[1:] != 0
    z, owner = z[keep].astype(U64), owner[keep]
    # Between words stand one or two pads; a pair needs a letter, a triple one in its middle.
    a, b = z[:-1], z[1:]
    single, pair, mid = z != 0, (a != 0) | (b != 0), z[1:-1] != 0
    one = z[single] | U64(1 << 63)
    two = (a[pair] << U64(42)) | (b[pair] << U64(21)) | U64(0x1FFFFF)  # a third place that no character has
    three = (z[:-2][mid] << U64(42)) | (z[1:-1][mid] << U64(21)) | z[2:][mid]
    two_owner = np.where(a[pair] != 0, owner[:-1][pair], owner[1:][pair])
    return np.concatenate([one, two, three]), np.concatenate([owner[single], two_owner, owner[1:-1][mid]])


def _runs(sorted_keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at = np.flatnonzero(np.concatenate([[True], sorted_keys[1:] != sorted_keys[:-1]])) if len(sorted_keys) else np.zeros(0, np.int64)
    return sorted_keys[at], np.diff(np.append(at, len(sorted_keys)))


def gram_counts(docs: DataFrame, label: str = "lang") -> DataFrame:
    """``label, gram, n`` over all documents, added up inside each task before the shuffle."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[tuple[np.ndarray, np.ndarray]]] = {}

        def merged(parts):
            codes, n = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
            u, inv = np.unique(codes, return_inverse=True)
            return u, np.bincount(inv, weights=n).astype(np.int64)

        for batch in batches:
            texts, labels = texts_of(batch), np.array(batch.column(batch.schema.get_field_index("label")).to_pylist(), object)
            for s, e in slices(texts):
                codes, owner = grams(texts[s:e])
                for lang in set(labels[s:e]):
                    own = np.flatnonzero(labels[s:e] == lang)
                    mine = np.zeros(e - s, bool)
                    mine[own] = True
                    parts = held.setdefault(lang, [])
                    parts.append(_runs(np.sort(codes[mine[owner]])))
                    if len(parts) > 16:
                        held[lang] = [merged(parts)]
        for lang, parts in held.items():
            u, n = merged(parts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(u)), pa.array(u.view(np.int64)), pa.array(n)], names=["label", "gram", "n"])

    rows = docs.select(F.col("text").cast("string").alias("text"), F.col(label).cast("string").alias("label")).filter("label is not null and text is not null")
    return rows.mapInArrow(count, "label string, gram long, n long").groupBy("label", "gram").agg(F.sum("n").alias("n"))


def learn_profiles(docs: DataFrame, size: int = 300, label: str = "lang", salts: int = 64) -> dict[str, np.ndarray]:
    """The ``size`` most frequent n-grams of each language, most frequent first, ties to the smaller code.

    Counts are taken over all rows. What reaches the driver is at most languages x salts x size rows.
    """
    salted = gram_counts(docs, label).withColumn("salt", F.pmod(F.xxhash64("gram"), F.lit(salts)))
    best = Window.partitionBy("label", "salt").orderBy(F.desc("n"), "gram")
    rows = salted.withColumn("r", F.row_number().over(best)).filter(F.col("r") <= size).select("label", "gram", "n").collect()
    by: dict[str, list[tuple[int, int]]] = {}
    for r in rows:
        by.setdefault(r["label"], []).append((-r["n"], r["gram"]))
    return {k: np.array([g for _, g in sorted(v)[:size]], np.int64).view(U64) for k, v in sorted(by.items())}


def out_of_place(texts: list[bytes], langs: list[str], known: np.ndarray, ranks: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Index of the nearest profile (ties to the first), score, and whether the text has a letter."""
    codes, owner = grams(texts)
    n = len(texts)
    has = np.zeros(n, bool)
    has[owner] = True
    if not len(codes) or not langs:
        return np.zeros(n, np.int64), np.zeros(n), has
    # A 40-bit fold of the code under the document's number sorts in one pass.
    fold = (codes * U64(0x9E3779B97F4A7C15)) >> U64(24)
    key, count = _runs(np.sort((owner.astype(U64) << U64(40)) | fold))
    doc, gram = (key >> U64(40)).astype(np.int64), key & U64((1 << 40) - 1)
    order = np.lexsort((gram, -count, doc))
    doc, gram = doc[order], gram[order]
    rank = np.arange(len(doc)) - np.searchsorted(doc, doc)
    top = rank < size
    doc, gram, rank = doc[top], gram[top], rank[top]
    at = np.minimum(np.searchsorted(known, gram), len(known) - 1)
    found = known[at] == gram
    dist = np.stack([np.bincount(doc, np.where(found & (r[at] < size), np.abs(rank - r[at]), size), n) for r in ranks])
    best = dist.argmin(0)
    most = np.bincount(doc, minlength=n) * float(size)
    return best, np.clip(1 - dist.min(0) / np.maximum(most, 1), 0, 1), has


def predict(docs: DataFrame, profiles: dict[str, np.ndarray], size: int = 300, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keep`` columns with ``lang_pred`` and ``score``; ``und`` for null texts, texts without a letter, or no profile."""
    langs = list(profiles)
    folds = [(p * U64(0x9E3779B97F4A7C15)) >> U64(24) for p in profiles.values()]
    known = np.unique(np.concatenate(folds)) if folds else np.zeros(0, U64)
    ranks = np.full((len(langs), len(known)), size, np.int64)
    for r, f in zip(ranks, folds, strict=True):
        r[np.searchsorted(known, f[::-1])] = np.arange(len(f))[::-1]

    def guess(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = texts_of(batch)
            for s, e in slices(texts):
                best, score, has = out_of_place(texts[s:e], langs, known, ranks, size)
                part = batch.slice(s, e - s)
                named = [langs[b] if h and langs else UNKNOWN for b, h in zip(best, has, strict=True)]
                cols = [part.column(part.schema.get_field_index(k)) for k in keep]
                yield pa.RecordBatch.from_arrays([*cols, pa.array(named), pa.array(np.where(has, score, 0.0))], names=[*keep, "lang_pred", "score"])

    rows = docs.select(*keep, F.col("text").cast("string").alias("text"))
    schema = ", ".join(f"{k} {rows.schema[k].dataType.simpleString()}" for k in keep)
    return rows.mapInArrow(guess, f"{schema}, lang_pred string, score double")


def held_out(column: str = "doc_id", folds: int = 5):
    """True for the fold that is never learnt from."""
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % folds == 0, F.lit(False))


def identify(docs: DataFrame, size: int = 300) -> DataFrame:
    """Learn from the documents outside the held-out fold, predict all.

    Null text or text without a letter: ``und`` with score 0. A null doc_id is in no fold and is learnt from.
    """
    rows = docs.select("doc_id", "text", "lang")
    profiles = learn_profiles(rows.filter(~held_out()), size)
    out = predict(rows.select("doc_id", held_out().alias("held_out"), "text"), profiles, size, ("doc_id", "held_out"))
    return out.select("doc_id", "held_out", "lang_pred", "score")
