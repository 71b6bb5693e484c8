"""Mixing and the pipeline's stages against brute force."""

import math
from collections import Counter, defaultdict

import pytest

import corpus_pipeline
from edgeworks.llm import _components, jaccard, mixing, secrets

TINY = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_exponent_meets_its_target():
    shares = {"a": 0.6, "b": 0.3, "c": 0.1}
    x = mixing.solve_exponent(shares, mixing.Target(entropy=1.0, repetition=None))
    assert abs(mixing.entropy(mixing.weights(shares, x)) - 1.0) < 1e-9
    x = mixing.solve_exponent(shares, mixing.Target(repetition=2.0))
    assert abs(max(mixing._epochs(shares, x, None).values()) - 2) < 1e-6
    assert min(mixing._epochs(shares, x, None).values()) == pytest.approx(1)
    assert mixing.solve_exponent(shares, mixing.Target(entropy=math.log(3) + 1, repetition=None)) == 0


def test_schedule_spends_each_budget(spark):
    rows = [(i, "w " * (1 + i % 9), "en", None if i % 11 == 0 else f"s{min(i % 10, 4)}", 0) for i in range(3000)] + [(None, "x y", "en", "s1", 0), (7, None, "en", "s9", 0)]
    df = spark.createDataFrame(rows, DOCS)
    out = mixing.schedule(df).collect()
    tokens = Counter()
    for _, t, _, s, _ in rows:
        tokens[s] += len((t or "").split())
    total = sum(tokens.values())
    shares = {("=" + s if s else "null"): n / total for s, n in tokens.items() if n}
    epochs = mixing._epochs(shares, mixing.solve_exponent(shares, mixing.Target()), None)
    read, seen = Counter(), defaultdict(list)
    for r in out:
        read[r["source"]] += r["tokens"]
        seen[r["source"], r["epoch"]].append((r["before"], r["tokens"], r["doc_id"]))
    for s, n in tokens.items():
        want = epochs.get("=" + s if s else "null", 1) * n
        assert want - 1e-6 <= read[s] + 1 and read[s] <= want + 10
    for (s, e), places in seen.items():
        at = 0
        for before, n, _ in sorted(places, key=lambda x: (x[0], x[1])):
            assert before == at
            at += n
        if e == 0:
            assert sorted(map(repr, (d for _, _, d in places))) == sorted(repr(d) for d, _, _, x, _ in rows if x == s)
    assert mixing.schedule(df.limit(0)).count() == 0 and mixing.mix(df.limit(0)).count() == 0
    mixed = Counter((r["doc_id"], r["source"]) for r in mixing.mix(df).collect())
    assert mixed == Counter((r["doc_id"], r["source"]) for r in out)


def brute_components(docs):
    def shingles(t):
        w = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "").encode().split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())

    sets = [(d, shingles(t)) for d, t in docs]
    head = {d: d for d, _ in sets}

    def find(x):
        while head[x] != x:
            x = head[x]
        return x

    by = defaultdict(list)
    for i, (_, s) in enumerate(sets):
        for x in s:
            by[x].append(i)
    for i, j in {(i, j) for v in by.values() for i in v for j in v if i < j}:
        a, b = sets[i][1], sets[j][1]
        m = len(a & b)
        if 100 * m >= 75 * (len(a) + len(b) - m):
            x, y = sorted((find(sets[i][0]), find(sets[j][0])))
            head[y] = x
    return sorted((d, len(s), find(d)) for d, s in sets)


def test_jaccard_join_on_chains_and_shared_passages(spark, monkeypatch):
    import random

    rng = random.Random(2)
    prose = lambda n: [f"w{rng.randint(0, 4000)}" for _ in range(n)]
    docs, base, passage = [], prose(60), prose(30)
    for i in range(60):  # a chain: each a few edits from the last
        base = list(base)
        base[rng.randrange(60)] = f"n{i}"
        docs.append((i, " ".join(base)))
    for i in range(60, 140):
        docs.append((i, " ".join(prose(rng.randint(0, 12)) + passage + prose(rng.randint(0, 25)))))
    docs += [(140, None), (141, ""), (142, "one two"), (143, "ONE two"), (144, "three"), (145, docs[5][1].upper()), (146, docs[5][1])]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    monkeypatch.setattr(jaccard, "TILE", 7)
    got = sorted(tuple(r) for r in jaccard.near_duplicates(df).drop("n_links").collect())
    assert got == brute_components(docs)
    odd = spark.createDataFrame([(None, "a b c d e f"), (3, "a b c d e f"), (3, "a b c d e f")], "doc_id long, text string")
    assert sorted(map(repr, (tuple(r)[:3] for r in jaccard.near_duplicates(odd).collect()))) == ["(3, 2, 3)", "(3, 2, 3)", "(None, 2, None)"]
    assert jaccard.near_duplicates(df.limit(0)).count() == 0


@pytest.mark.parametrize(("tile", "at_once"), [(1024, 500_000), (9, 0)])
def test_jaccard_join_around_the_threshold(spark, monkeypatch, tile, at_once):
    """Many copies whose pairs lie on both sides of the similarity, so that a forest of likely pairs is not enough."""
    import random

    rng = random.Random(4)
    base = [f"b{i}" for i in range(60)]
    docs = []
    for i in range(90):
        words = list(base)
        for _ in range(rng.randint(0, 3)):
            words[rng.randrange(60)] = f"x{rng.randrange(50)}"
        docs.append((i, " ".join(words[: rng.randint(50, 60)])))
    monkeypatch.setattr(jaccard, "TILE", tile)
    monkeypatch.setattr(_components, "AT_ONCE", at_once)
    monkeypatch.setattr(_components.components, "__defaults__", (40, at_once))
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in docs], "doc_id long, text string, node string, n int").repartition(3)
    got = sorted(tuple(r) for r in jaccard.near_duplicates(df).drop("n_links").collect())
    want = brute_components(docs)
    assert got == want and len({c for _, _, c in want}) > 1
    kept = jaccard.stage(df)
    assert kept.columns == df.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted({c for _, _, c in want})


def test_near_duplicate_stage_keeps_different_texts_of_one_id(spark):
    rows = [(1, "a b c d e f g", "p"), (1, "a b c d e f g", "q"), (1, "other words that share nothing here", "p"), (None, "a b c d e f g", "p"), (2, "A b c d e f g", "p"), (3, None, "p"), (4, "", "p")]
    df = spark.createDataFrame(rows, "doc_id long, text string, `row` string")
    out = sorted(((r["doc_id"], r["text"]) for r in jaccard.stage(df).collect()), key=repr)
    assert out == sorted([(1, "a b c d e f g"), (1, rows[2][1]), (None, "a b c d e f g"), (3, None), (4, "")], key=repr)
    assert jaccard.stage(df.limit(0)).count() == 0


def test_forest_and_overlaps():
    import numpy as np

    rng = np.random.default_rng(0)
    i, j = rng.integers(0, 60, 200), rng.integers(0, 60, 200)
    i, j = np.minimum(i, j)[i != j], np.maximum(i, j)[i != j]
    cost = rng.integers(0, 5, len(i))
    inside, tree = jaccard.forest(60, i, j, cost)
    head = list(range(60))
    find = lambda x: x if head[x] == x else find(head[x])
    least = 0
    for e in np.argsort(cost, kind="stable"):
        a, b = find(int(i[e])), find(int(j[e]))
        if a != b:
            head[a], least = b, least + cost[e]
    assert cost[inside].sum() == least and inside.sum() == 60 - len({find(x) for x in range(60)})
    assert len(set(tree.tolist())) == len({find(x) for x in range(60)}) and (tree[i] == tree[j]).all()
    sets = [np.unique(rng.integers(0, 300, rng.integers(0, 120))).astype(np.uint64) for _ in range(30)]
    a, b = np.triu_indices(30, 1)
    want = [len(np.intersect1d(sets[x], sets[y])) for x, y in zip(a, b, strict=True)]
    assert jaccard.overlaps(sets, a, b).tolist() == jaccard.overlaps(sets, a, b, 64).tolist() == want
    assert jaccard.overlaps(sets, a[:3], b[:3]).tolist() == want[:3]


def test_regular_words_are_told_apart(spark):
    """A word over two letters and its complement have one value under every polynomial modulo a power of two."""
    from edgeworks.llm import packing, substrings

    one = "a"
    for _ in range(10):
        one += one.translate(str.maketrans("ab", "ba"))
    two = one.translate(str.maketrans("ab", "ba"))
    tail = " ".join(f"w{i}" for i in range(40))
    df = spark.createDataFrame([(0, f"{one} p q r s"), (1, f"{two} p q r s"), (2, f"{one} {tail[:100]}"), (3, f"{two} {tail[:100]}")], "doc_id long, text string").coalesce(1)
    assert [r["component_id"] for r in jaccard.near_duplicates(df).orderBy("doc_id").collect()] == [0, 1, 2, 2]  # the last two share all shingles but one
    pieces = {r["doc_id"]: r["ids_crc32"] for r in packing.token_pieces(df).collect()}
    assert pieces[0] != pieces[1] and pieces[2] != pieces[3]
    twin = spark.createDataFrame([(i, " ".join([w, *[f"v{k}" for k in range(34)]])) for i, w in enumerate((one, two))], "doc_id long, text string").coalesce(1)
    assert [r["n_removed"] for r in substrings.digest(twin).collect()] == [0, 0]


def test_each_stage_on_its_own_input(spark):
    docs = spark.read.parquet(f"{TINY}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    out = {}
    for name, stage in corpus_pipeline.STAGES:
        before = docs.collect()
        docs = stage(spark, docs, TINY).checkpoint()
        out[name] = (before, docs.collect())
        if name != names[-1]:
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    before, after = out["near_duplicates"]
    groups = brute_components([(r["doc_id"], r["text"]) for r in before])
    assert sorted(r["doc_id"] for r in after) == sorted({c for _, _, c in groups})
    before, after = out["secret_scans"]
    assert len(before) == len(after)
    assert secrets.scan(spark.createDataFrame(after, DOCS)).filter("spans <> ''").count() == 0
    before, after = out["source_mixing"]
    assert {r["doc_id"] for r in before} == {r["doc_id"] for r in after} and len(after) > len(before)
    before, after = out["best_fit_packing"]
    assert Counter(r["doc_id"] for r in before) == Counter(r["doc_id"] for r in after if r["piece"] == 0)
