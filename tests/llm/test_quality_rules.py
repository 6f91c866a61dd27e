import re
from collections import Counter

from pyspark.sql import functions as F

from boundsketch.llm import quality_rules as q


def brute(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
    c = Counter(zip(w, w[1:], w[2:], strict=False))
    covered = {j for i in range(len(w) - 2) if c[w[i], w[i + 1], w[i + 2]] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in (t or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), len(lines) - len(set(lines)), len(covered)


TEXTS = [None, "", " ", "one", "a b c", "a a a a a", "a b c a b c", "x\ny\nx\n \n \nx ", "a\tb\x0bc\x0cd\re  f", "é é é é", "# $ < > |*&%", "w " * 3000, "\u00a0 nbsp stays a word", "a b c d a b c d b c d", "line\nline\nline"]


def frame(spark, texts):
    return spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n_words int")


def test_statistics_agree_with_brute_force(spark, small):
    docs = frame(spark, TEXTS).select("doc_id", "text").union(spark.read.parquet(f"{small}/documents.parquet").select(F.col("doc_id") + 1000, "text"))
    for r in docs.withColumn("s", q.statistics("text")).collect():
        s = r["s"]
        assert (s["n_words"], s["word_chars"], s["n_symbols"], s["line"]["dup"], s["n_repeat_words"]) == brute(r["text"])


def test_rules_separate_and_are_pruned():
    rows = [{"bad": i % 4 == 0, **dict.fromkeys(q.FEATURES, 0.0), "symbol_ratio": (0.5 if i % 4 == 0 else 0.01) + i * 1e-5, "digit_ratio": (i * 7 % 13) / 13} for i in range(600)]
    rules = q.learn_list(rows)
    assert len(rules) == 1 and [c.feature for c in rules[0]] == ["symbol_ratio"]
    assert all(any(all(c.holds(r) for c in rule) for rule in rules) == r["bad"] for r in rows)


def test_noise_yields_no_rules():
    import random

    r = random.Random(1)
    rows = [{"bad": r.random() < 0.2, **{n: r.random() for n in q.FEATURES}} for _ in range(600)]
    assert q.learn_list(rows, min_covered=20) == []


def test_fit_and_keep(spark):
    folder = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{folder}/documents.parquet"), spark.read.parquet(f"{folder}/labels.parquet")
    rules = q.fit(docs, labels)
    judged = q.judge(docs, rules).join(labels, "doc_id").groupBy("quality").agg(F.avg((F.col("__rule") > 0).cast("double")).alias("rejected")).collect()
    rejected = {r["quality"]: r["rejected"] for r in judged}
    assert rejected[0] > 0.9 and rejected[1] < 0.005
    assert q.keep_good(docs, rules).columns == docs.columns


def test_defined_cases(spark):
    docs, labels = frame(spark, TEXTS), spark.createDataFrame([], "doc_id long, quality int")
    assert q.fit(docs, labels) == []
    assert q.fit(docs.limit(0), labels) == []
    assert q.judge(docs, []).filter("__kept").count() == 0
    assert q.keep_good(docs.limit(0), []).count() == 0
