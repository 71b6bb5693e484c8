"""Repeated passages against brute force."""

import hashlib
import random
from collections import defaultdict

import numpy as np
import pytest

from edgeworks.llm import _repeats, substrings, suffixes
from edgeworks.llm._text import BYTE_CODES, Fingerprints

TINY = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string"


def brute_words(docs, w=35):
    seen = defaultdict(int)
    words = [(d, (t or "").encode().split()) for d, t in docs]
    for _, ws in words:
        for i in range(len(ws) - w + 1):
            seen[tuple(ws[i : i + w])] += 1
    out = []
    for d, ws in words:
        gone = [False] * len(ws)
        for i in range(len(ws) - w + 1):
            if seen[tuple(ws[i : i + w])] > 1:
                gone[i : i + w] = [True] * w
        kept = b" ".join(x for x, g in zip(ws, gone, strict=True) if not g)
        out.append((d, len(ws), sum(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def brute_bytes(docs, w=100):
    seen, out = set(), []
    for d, t in sorted(docs, key=lambda x: x[0]):
        b = (t or "").encode()
        gone = bytearray(len(b) + 1)
        for i in range(len(b) - w + 1):
            s = hashlib.blake2b(b[i : i + w], digest_size=12).digest()
            if s in seen:
                gone[i : i + w] = b"\1" * w
            seen.add(s)
        kept = bytes(x for x, g in zip(b, gone, strict=False) if not g)
        spans = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        out.append((d, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def made(seed=7):
    """Periodic texts, passages that many share, copies, near copies, long and empty texts, ties."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6)))
    prose = lambda n: " ".join(word() for _ in range(n))
    shared = [prose(60), prose(36), prose(35), prose(34)]
    docs = [(0, None), (1, ""), (2, "a " * 300), (3, "ab " * 120 + "c"), (4, "x" * 99), (5, "x" * 100), (6, "x" * 450)]
    base = prose(200)
    for i in range(7, 60):
        parts = [prose(rng.randint(0, 80))]
        for s in shared:
            if rng.random() < 0.5:
                parts += [s, prose(rng.randint(0, 30))]
        if rng.random() < 0.2:
            parts.append(base[: rng.randint(50, len(base))])
        docs.append((i, " \n".join(parts)))
    docs += [(60, base), (61, base), (62, base.replace("a", "b", 3)), (63, prose(4000)), (64, " ".join([prose(40)] * 3))]
    return docs


@pytest.fixture(params=["whole", "shards", "parts"])
def splitting(request, monkeypatch):
    """Also with every anchor dealt over several shards, as frequent ones are, and with groups cut in parts of some stretches."""
    if request.param == "parts":
        monkeypatch.setattr(_repeats._judged, "__defaults__", (400,))
    if request.param == "shards":
        monkeypatch.setattr(_repeats, "shard_counts", lambda rows, unit: np.full(1 << _repeats.SKETCH_BITS, 3, np.int32))


def test_word_windows(spark, splitting):
    docs = made()
    got = sorted(tuple(r) for r in substrings.digest(spark.createDataFrame(docs, DOCS).repartition(5)).collect())
    assert got == brute_words(docs)


def test_byte_windows(spark, splitting):
    docs = made(11)
    got = sorted(tuple(r) for r in suffixes.digest(spark.createDataFrame(docs, DOCS).repartition(5)).collect())
    assert got == brute_bytes(docs)


def least_grams(codes, size, k=2):
    """Starts of the k least-hashed grams, which win every window that holds one of them; apart from each other."""
    at = np.arange(len(codes) - size + 1)
    order = np.argsort(Fingerprints(codes)(at, at + size))
    first = int(order[0])
    return first, next(int(x) for x in order[1:] if abs(int(x) - first) >= size)


def test_interleaved_anchors_keep_unique_bytes(spark, splitting):
    """Two frequent grams in turn: the windows between two places of one are anchored by the other."""
    rng = np.random.default_rng(3)
    letters = lambda n: bytes(rng.integers(97, 123, n, dtype=np.uint8))
    source = letters(50_000)
    one, two = (source[i : i + 20] for i in least_grams(BYTE_CODES[np.frombuffer(source, np.uint8)], 20))
    docs = [(i, (letters(30) + one + letters(40) + two + letters(40) + one + letters(40) + two + letters(60)).decode()) for i in range(12)]
    docs += [(20, docs[3][1]), (21, docs[4][1][10:190])]
    got = sorted(tuple(r) for r in suffixes.digest(spark.createDataFrame(docs, DOCS).repartition(5)).collect())
    assert got == brute_bytes(docs)


def test_interleaved_anchors_keep_unique_words(spark, splitting):
    rng = np.random.default_rng(4)
    words = lambda n: ["".join(map(chr, rng.integers(97, 123, 6))) for _ in range(n)]
    source = words(20_000)
    codes, *_ = substrings.UNIT.symbols([" ".join(source).encode()])
    one, two = (source[i : i + 8] for i in least_grams(codes, 8))
    docs = [(i, " ".join(words(10) + one + words(12) + two + words(12) + one + words(12) + two + words(20))) for i in range(12)]
    docs += [(20, docs[3][1]), (21, " ".join(docs[4][1].split()[3:60]))]
    got = sorted(tuple(r) for r in substrings.digest(spark.createDataFrame(docs, DOCS).repartition(5)).collect())
    assert got == brute_words(docs)


def test_anchor_choice_ignores_the_size_of_the_slice():
    """Two grams of one window share the hash's top 24 bits; the window picks alike in a short and in a long slice."""
    rng = np.random.default_rng(6)
    source = rng.integers(97, 123, 600_000, dtype=np.uint8).tobytes()
    at = np.arange(len(source) - 19)
    h = Fingerprints(BYTE_CODES[np.frombuffer(source, np.uint8)])(at, at + 20)
    order = np.argsort(h)
    twins = np.flatnonzero(h[order][1:] >> np.uint64(40) == h[order][:-1] >> np.uint64(40))
    one, two = (source[i : i + 20] for i in order[twins[0] : twins[0] + 2].tolist())
    text = two + source[:60] + one  # the greater of both lies to the left
    (short, *_), (long, owner, *_) = _repeats.anchors([text], suffixes.UNIT), _repeats.anchors([text, b"x" * (1 << 24)], suffixes.UNIT)
    assert short.tolist() == long[owner == 0].tolist()


def test_byte_windows_of_the_smallest_table(spark):
    df = spark.read.parquet(f"{TINY}/documents.parquet").select("doc_id", "text")
    docs = [tuple(r) for r in df.collect()]
    assert sorted(tuple(r) for r in suffixes.digest(df).collect()) == brute_bytes(docs)


def test_repeated_rows_null_ids_and_empty_tables(spark):
    text = " ".join(f"w{i}" for i in range(50))
    df = spark.createDataFrame([(1, text), (1, text), (2, "other"), (None, text), (None, None)], DOCS)
    words = sorted(((r["doc_id"], r["n_removed"]) for r in substrings.digest(df).collect()), key=repr)
    assert words == [(1, 50), (1, 50), (2, 0), (None, 0), (None, 50)]
    found = sorted(((r["doc_id"], r["n_removed"]) for r in suffixes.digest(df).collect()), key=repr)
    assert found == [(1, 0), (1, 0), (2, 0), (None, 0), (None, len(text))]
    assert substrings.digest(df.limit(0)).count() == suffixes.digest(df.limit(0)).count() == 0


def test_fm_index_counts():
    rng = np.random.default_rng(1)
    symbols = np.concatenate([[0], rng.integers(1, 4, 200), [0], rng.integers(1, 4, 100)])
    index = substrings.FMIndex(symbols, 4, 400)
    text = symbols.tolist()
    for _ in range(100):
        k = int(rng.integers(1, 7))
        pattern = rng.integers(1, 4, k)
        lo, hi = np.array([0]), np.array([index.n])
        for c in pattern[::-1]:
            lo, hi = index.extend(np.array([c]), lo, hi)
        assert hi[0] - lo[0] == sum(text[i : i + k] == pattern.tolist() for i in range(len(text)))


def test_equal_hashes_of_different_bytes(monkeypatch):
    """With hashes that are all alike, the bytes decide."""
    rng = np.random.default_rng(9)
    body = [rng.integers(97, 99, n, dtype=np.uint8).tobytes() for n in (130, 150, 260)]
    body += [body[1], body[2][20:200], body[0][:100]]
    starts = np.array([len(b) - 99 for b in body])
    group, split = np.array([0, 0, 0, 0, 0, 0]), np.zeros(6, bool)
    want = suffixes.doubling_kernel(group, starts, split, body, suffixes.UNIT)[0]
    monkeypatch.setattr(Fingerprints, "__call__", lambda self, a, b: np.zeros(len(a), np.uint64))
    got = suffixes.doubling_kernel(group, starts, split, body, suffixes.UNIT)[0]
    assert want.any() and got.tolist() == want.tolist()
