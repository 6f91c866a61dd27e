import math
import zlib

import xxhash

from boundsketch.llm import sharding as s


def frame(spark, rows):
    return spark.createDataFrame([(*r, 5, 6) for r in rows], "doc_id long, text string, shard int, slot long")


ROWS = [(i, "é" * (i % 7)) for i in range(3000)] + [(1, "again"), (1, "again"), (None, None), (None, "x")]


def test_sizes_slots_and_growth(spark):
    got = s.number_slots(s.assign_shards(frame(spark, ROWS).repartition(5))).collect()
    assert len(got) == len(ROWS)
    by = {}
    for r in got:
        by.setdefault(r["shard"], []).append(r["slot"])
        assert r["grown_shard"] in (r["shard"], 8)
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and set(by) == set(range(8))
    moved = sum(r["grown_shard"] == 8 for r in got)
    assert abs(moved / len(ROWS) - 1 / 9) < 0.03
    assert len({r["shard"] for r in got if r["doc_id"] == 1}) == 1
    texts = {k: t for k, t in ROWS[:3000] if k != 1}
    for r in got:
        if r["doc_id"] in texts:
            body = texts[r["doc_id"]].encode()
            assert (r["size"], r["text_crc32"]) == (len(body) + 1, zlib.crc32(body))


def test_weights(spark):
    got = s.assign_shards(frame(spark, ROWS), weights=(1, 3, 0)).groupBy("shard").count().collect()
    counts = {r["shard"]: r["count"] for r in got}
    assert set(counts) == {0, 1} and 2.5 < counts[1] / counts[0] < 3.6


def test_empty_table(spark):
    assert s.number_slots(s.assign_shards(frame(spark, []))).count() == 0


def race(key, shard, weight):
    """The race time by another implementation: the engine hashes column after column, the hash before as seed."""
    held = 42
    for part in (b"rendezvous", None if key is None else key.to_bytes(8, "little", signed=True), shard.to_bytes(4, "little")):
        held = held if part is None else xxhash.xxh64_intdigest(part, seed=held)
    return -math.log(((held >> 11) + 0.5) / 2**53) / weight


def test_shards_agree_with_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text").unionByName(frame(spark, [(None, "x"), (-5, None), (2**62, "long " * 200_000)]).select("doc_id", "text"))
    for weights in ((1.0,) * 8, (0.5, 2.0, 0.0, 3.0)):
        for r in s.assign_shards(docs, weights=weights, added_weight=1.5).collect():
            times = [race(r["doc_id"], k, w) if w else math.inf for k, w in enumerate([*weights, 1.5])]
            assert r["shard"] == min(range(len(weights)), key=times.__getitem__)
            assert r["grown_shard"] == min(range(len(weights) + 1), key=times.__getitem__)
