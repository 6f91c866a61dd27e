import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from boundsketch.llm import near_dedup as n

WORDS = [f"w{i}" for i in range(3000)]


def brute(rows, size, hundredths):
    sets = {}
    for i, t in rows:
        if i is not None:
            sets[i] = n.shingles_of(n.words_of(t), size)
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[:k]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= hundredths * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def corpus(seed=1):
    """Families of copies with few and many changed words, exact copies, a chain, short and empty texts."""
    r = random.Random(seed)
    rows = []
    for f in range(6):
        base = [r.choice(WORDS) for _ in range(120)]
        for _ in range(40):
            w = list(base)
            for _ in range(r.choice([0, 0, 1, 2, 3, 5, 8])):
                w[r.randrange(len(w))] = r.choice(WORDS)
            rows.append(" ".join(w))
    w = [r.choice(WORDS) for _ in range(150)]
    for k in range(12):
        w = w[3:] + [r.choice(WORDS) for _ in range(3)]
        rows.append(" ".join(w))
    rows += ["a b", "A  B", "a b c", "", None, " \n", "a b", "b a"] + [" ".join(r.choice(WORDS) for _ in range(60)) for _ in range(50)]
    r.shuffle(rows)
    return [(i * 3 + 5, t) for i, t in enumerate(rows)]


def frame(spark, rows):
    return spark.createDataFrame([(*x, 9, "c") for x in rows], "doc_id long, text string, n int, comp string")


@pytest.mark.parametrize(("size", "hundredths"), [(3, 85), (5, 80)])
def test_components_agree_with_brute_force(spark, size, hundredths):
    rows = corpus(size)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in n.near_duplicates(frame(spark, rows), shingle=size, threshold=hundredths / 100).collect()}
    assert got == brute(rows, size, hundredths)


def test_large_buckets_by_blocks(spark):
    """A family beyond one block, in which most members are near but not near enough."""
    r = random.Random(4)
    base = [r.choice(WORDS) for _ in range(100)]
    rows = []
    for i in range(400):
        w = list(base)
        for k in r.sample(range(99), r.choice([1, 2, 3, 4, 5])):
            w[k], w[k + 1] = w[k + 1], w[k]
        rows.append((i, " ".join(w)))
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in n.near_duplicates(frame(spark, rows), shingle=3, threshold=0.85).collect()}
    assert got == brute(rows, 3, 85)


def test_signature_estimates_similarity():
    r = np.random.default_rng(1)
    errors = []
    for k in range(0, 601, 20):
        a = r.integers(0, 2**63, 600).astype(np.uint64)
        b = np.concatenate([a[:k], r.integers(0, 2**63, 600 - k).astype(np.uint64)])
        errors.append((n.signature(a) == n.signature(b)).mean() - k / (1200 - k))
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < 0.06


def test_intersections():
    r = np.random.default_rng(2)
    sets = [np.unique(r.integers(0, 200, 60).astype(np.uint64)) for _ in range(9)] + [np.empty(0, np.uint64)]
    want = [[len(set(a.tolist()) & set(b.tolist())) for b in sets] for a in sets[:4]]
    assert n.intersections(sets[:4], sets, stretch=32).tolist() == want


def test_components_of_a_long_path(spark):
    edges = spark.range(1, 70).select(F.col("id").alias("x"), (F.col("id") + 1).alias("y"))
    assert n.components(edges).agg(F.min("comp"), F.max("comp"), F.count("*")).first()[:] == (1, 1, 70)


def test_defined_cases(spark):
    rows = [(1, "a b c d"), (1, "a b c d"), (None, "a b c d"), (None, None), (7, "A b c d"), (8, "")]
    got = n.near_duplicates(frame(spark, rows)).collect()
    assert sorted((r["doc_id"] or -1, r["component_id"] or -1, r["kept"]) for r in got) == [(-1, -1, True), (-1, -1, True), (1, 1, True), (1, 1, True), (7, 1, False), (8, 8, True)]
    kept = n.keep_one(frame(spark, rows))
    assert kept.columns == ["doc_id", "text", "n", "comp"]
    assert sorted(r["doc_id"] or -1 for r in kept.collect()) == [-1, -1, 1, 8]
    assert n.near_duplicates(frame(spark, [])).count() == 0
    assert n.keep_one(frame(spark, [])).count() == 0


def test_classes_are_confirmed_on_full_sets(spark, monkeypatch):
    """Equal digests of different sets stay apart; equal sets in another order of words are one class."""
    rows = [(1, "a b c d"), (2, "x y z w"), (3, "a b c d a b c d"), (4, "a b c d a b c d a b c d")]
    assert {r["doc_id"]: r["class_id"] for r in n.near_duplicates(frame(spark, rows), shingle=3, threshold=0.85).collect()} == {1: 1, 2: 2, 3: 3, 4: 3}
    some = n.sketch(frame(spark, rows), "doc_id", "text", 3, 85).withColumn("cls", F.lit(b"same"))
    got = {r["id"]: r["class_id"] for r in n.equal_classes(some, frame(spark, rows), "doc_id", "text", 3).collect()}
    assert got == {1: 1, 2: 2, 3: 3, 4: 4}


def test_string_keys_are_refused(spark):
    with pytest.raises(ValueError, match="whole numbers"):
        n.near_duplicates(spark.createDataFrame([("a", "x y z")], "doc_id string, text string"))


def test_recall_on_given_documents(spark):
    """Every link between documents of the given tables is found: components equal those of all pairs that share a shingle."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    sets = {r["doc_id"]: n.shingles_of(n.words_of(r["text"]), 3) for r in docs.select("doc_id", "text").collect()}
    holders, parent = {}, {i: i for i in sets}
    for i, s in sets.items():
        for x in s:
            holders.setdefault(x, []).append(i)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    links = {(a, b) for group in holders.values() if len(group) < 200 for k, a in enumerate(group) for b in group[:k]}
    for a, b in links:
        both = len(sets[a] & sets[b])
        if 100 * both >= 85 * (len(sets[a]) + len(sets[b]) - both):
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
    got = {r["doc_id"]: r["component_id"] for r in n.near_duplicates(docs, shingle=3, threshold=0.85).collect()}
    assert got == {i: find(i) for i in sets}
