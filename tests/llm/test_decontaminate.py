import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from boundsketch.llm import decontaminate as d

WORD = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")


def words(t):
    return WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


def brute(text, items, window):
    w = words(text)
    hit, found = set(), set()
    for item, t in items:
        p = words(t)
        k = min(window, len(p))
        for a in range(len(p) - k + 1 if k else 0):
            for i in range(len(w) - k + 1):
                if w[i : i + k] == p[a : a + k]:
                    hit |= set(range(i, i + k))
                    if item is not None:
                        found.add(item)
    ids = ",".join(sorted(map(str, found)))
    return len(w), len(hit), len(found), hashlib.sha256(ids.encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(w)


ITEMS = [(1, "a b c d e f g h i j k l m n o"), (2, "short one"), (10, "short one"), (3, None), (4, ""), (5, "É x-y z"), (None, "no id at all"), (6, "a a a a a a a a a a a a a a"), (7, "b"), (9, "...")]


def frames(spark, texts):
    docs = spark.createDataFrame([(i, t, 1, "z") for i, t in enumerate(texts)], "doc_id long, text string, n_words int, __n_hit string")
    return docs, spark.createDataFrame(ITEMS, "item_id long, text string")


def texts():
    r = random.Random(1)
    parts = ["a b c d e f g h i j k l m n o", "A B C D E F G H I J K L M", "short", "one", "É", "x", "y", "z", "a", "b,", "no id at all", "q r s t"]
    return [" ".join(r.choice(parts) for _ in range(r.randint(0, 30))) for _ in range(150)] + [None, "", "!!", "b " * 5000, "same", "same"]


@pytest.mark.parametrize("block", [1_000_000, 6])
def test_hits_agree_with_brute_force(spark, block):
    docs, items = frames(spark, texts())
    found = d.search_overlap(docs.select("doc_id", "text"), items, "text", 13, block_words=block).withColumn("c", d.is_contaminated())
    for r in found.collect():
        got = (r["__n_words"], r["__n_hit"], len(r["__item_ids"]), r["__items_sha256"], r["c"])
        assert got == brute(r["text"], ITEMS, 13)


def test_given_tables(spark, small):
    docs, items = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "benchmark"))
    got = d.scan_overlap(docs, items)
    assert got.filter("contaminated").count() > 0
    kept = d.decontaminate(docs, items)
    assert kept.columns == docs.columns and kept.count() == got.filter("NOT contaminated").count()


def test_defined_cases(spark):
    docs, items = frames(spark, ["a", None])
    assert d.scan_overlap(docs, items.limit(0)).agg(F.sum("n_hit")).first()[0] == 0
    assert d.scan_overlap(docs.limit(0), items).count() == 0
    odd = docs.withColumn("__item_ids", F.lit(1)).withColumn("__hit_words", F.lit("x"))
    assert d.decontaminate(odd, items).columns == [*docs.columns, "__item_ids", "__hit_words"]
    with pytest.raises(ValueError, match="__n_hit"):
        d.search_overlap(docs, items, "text")


def test_ids_may_be_strings(spark):
    docs, items = frames(spark, texts())
    named = items.withColumn("item_id", F.concat(F.lit("item "), "item_id"))
    got = {r["doc_id"]: r["item_ids"] for r in d.scan_overlap(docs, named).collect()}
    want = {r["doc_id"]: sorted(f"item {i}" for i in r["item_ids"]) for r in d.scan_overlap(docs, items).collect()}
    assert got == want and any(want.values())


def test_tables_are_small_and_exact_for_many_items():
    r = random.Random(3)
    items = [(k, [b"w%d" % r.randrange(5000) for _ in range(r.randint(1, 60))]) for k in range(4000)]
    searches = d.build_searches(items, 13)
    held = sum(len(s.shift) + s.bucket.nbytes + s.ends.nbytes + s.owner.nbytes for s in searches)
    assert held < 80 * sum(len(w) for _, w in items)
    text = [w for k in r.sample(range(4000), 300) for w in items[k][1][r.randint(0, 3) :]]
    at = {}
    for k, words in items:
        n = min(13, len(words))
        for a in range(len(words) - n + 1):
            at.setdefault((n, tuple(words[a : a + n])), set()).add(k)
    want = {(a, n, k) for n in range(1, 14) for a in range(len(text) - n + 1) for k in at.get((n, tuple(text[a : a + n])), ())}
    assert {(a, s.length, k) for s in searches for a, k in s.find(text)} == want
