"""Near-duplicate groups by circulant MinHash, banding and exact Jaccard confirmation.

A document's set is its distinct shingles of ``shingle`` words (fewer words: the whole sequence). One
permutation scatters the hashed shingles over 32 bits; coordinate k of the signature is the least value, over the set, of a second
permutation applied to that place shifted circularly by k. The signature is cut into bands; equal bands propose
pairs, and a link needs its Jaccard similarity confirmed on the full sets of strings.

No step emits all pairs of a group, and no group meets in one task:

1. Documents with equal sets form a class, found by a digest; documents with the same words are equal, and of those with other
   words one for each word sequence is compared with the class's document on full sets. From here on one document stands for each class.
2. In each bucket of equal bands a leader is chosen, the member with the most neighbours over all its buckets, which
   in a family of copies is the one nearest to the others. Members are compared with leaders only.
3. Buckets that still hold several components get further leaders (``rounds`` beyond 1), each from what their earlier leaders didn't join.
4. What is left is settled exactly: members outside their bucket's main component against all members,
   in large buckets in pairs of blocks; each pair of blocks is a group of its own that any task may take.

Joins on a bucket are salted by its size, so members of a large bucket are spread over many tasks. Documents to compare are streamed: a
leader's text comes once for each part of its members, then theirs, one at a time.

Before a confirmation, the set sizes must allow the similarity and, in steps 2 and 3, one bit of each coordinate must agree as often as linked
sets do but for one case in a thousand million. After step 2, the shingles that no other document of the open buckets has are
counted; they are outside every intersection, so they bound it, and most members of a family that are
near but not near enough need no comparison. Band width is the widest at which a pair at the threshold shares no
band in fewer than one case in a million. Set sizes are counted by 64-bit hashes of the shingles; links are confirmed on the shingles themselves.

Defined cases: null and empty texts have an empty set, form components of their own and are kept; a null
key is linked with nothing and kept (its component is null); keys must be whole numbers, others are refused; rows that repeat a key are the
same document and give equal results; texts of any length are read whole; ties between leaders go to the smallest key; an empty table gives
an empty result; other columns are ignored (``near_duplicates``) or pass through (``keep_one``).
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, settle, small_batches, small_slices, text_of

COORDINATES = 120
#: Members of a bucket that meet in one task at most, on average; larger buckets are salted.
SPREAD = 256
#: Columns that name a bucket; its size goes with them.
BUCKET = ["band", "hash", "size"]


@lru_cache(maxsize=8)
def band_rows(hundredths: int, coordinates: int = COORDINATES, missed: float = 1e-6) -> int:
    """Rows per band: the most that miss a pair at the threshold rarely enough."""
    t = hundredths / 100
    return max((r for r in range(1, 9) if coordinates % r == 0 and (1 - t**r) ** (coordinates // r) <= missed), default=1)


@lru_cache(maxsize=8)
def most_differing_bits(hundredths: int, coordinates: int = COORDINATES, missed: float = 1e-9) -> int:
    """The least count that the one-bit coordinates of sets at the threshold exceed rarely enough, by the binomial law."""
    p, left, k = (1 - hundredths / 100) / 2, 1.0, -1
    while left > missed:
        k += 1
        left -= math.comb(coordinates, k) * p**k * (1 - p) ** (coordinates - k)
    return k


def words_of(text: str | None) -> list[bytes]:
    """A-Z lower-cased, cut at the six white-space characters of ASCII."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def shingles_of(words: list[bytes], size: int) -> set:
    if not words:
        return set()
    return set(zip(*(words[k:] for k in range(size)), strict=False)) if len(words) >= size else {tuple(words)}


def _mix(h: np.ndarray) -> np.ndarray:
    """A permutation of 64-bit words."""
    h ^= h >> np.uint64(31)
    h *= np.uint64(0x7FB5D329728EA185)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x81DADEF4BC2DD44D)
    h ^= h >> np.uint64(33)
    return h


def hashed_set(words: list[bytes], size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles."""
    n = len(words)
    if not n:
        return np.empty(0, np.uint64)
    hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, n)
    width = min(size, n)
    out = np.full(n - width + 1, width, np.uint64)
    for k in range(width):
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + hashes[k : n - width + 1 + k])
    return np.unique(out)


def scatter(x: np.ndarray) -> np.ndarray:
    """The first permutation of 32-bit places."""
    x = x ^ (x >> np.uint32(15))
    x *= np.uint32(0xD168AAAD)
    x ^= x >> np.uint32(15)
    x *= np.uint32(0xAF723597)
    return x ^ (x >> np.uint32(15))


def signature(hashes: np.ndarray, coordinates: int = COORDINATES, block: int = 512) -> np.ndarray:
    """Least values of the second permutation over the places shifted by 1, 2, ... coordinates."""
    places = scatter(hashes.astype(np.uint32))
    shifts = np.arange(1, coordinates + 1, dtype=np.uint32)[:, None]
    least = np.full(coordinates, 0xFFFFFFFF, np.uint32)
    for at in range(0, len(places), block):
        m = shifts + places[None, at : at + block]
        t = m >> np.uint32(16)
        m ^= t
        m *= np.uint32(0x21F0AAAD)
        np.right_shift(m, np.uint32(15), out=t)
        m ^= t
        m *= np.uint32(0x735A2D97)
        np.right_shift(m, np.uint32(15), out=t)
        m ^= t
        np.minimum(least, m.min(axis=1), out=least)
    return least


def bands_of(sig: np.ndarray, rows: int) -> np.ndarray:
    parts = sig.reshape(-1, rows).astype(np.uint64)
    out = np.arange(1, len(parts) + 1, dtype=np.uint64)
    for k in range(rows):
        out = _mix(out * np.uint64(0x9E3779B97F4A7C15) + parts[:, k])
    return out


def bits_of(sig: np.ndarray) -> tuple[int, int]:
    """The low bits of the coordinates in two longs."""
    low, half = sig & 1, len(sig) // 2
    return tuple(int("".join(map(str, part.tolist())), 2) for part in (low[:half], low[half:]))


def texts(docs: DataFrame, key: str, text: str) -> DataFrame:
    if docs.schema[key].dataType.typeName() not in ("byte", "short", "integer", "long"):
        raise ValueError(f"the key column {key} must hold whole numbers")
    return docs.select(F.col(key).cast("long").alias("id"), text_of(text).alias("body"))


def sketch(docs: DataFrame, key: str, text: str, size: int, hundredths: int) -> DataFrame:
    """id, n (set size), cls (digest of the hashed set, null if empty), seq (digest of the words), b1, b2 and bands. Written once."""
    rows = band_rows(hundredths)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_slices(batches):
            n, cls, seq, b1, b2, bands = [], [], [], [], [], []
            for body in batch.column(1).to_pylist():
                words = words_of(body)
                hashes = hashed_set(words, size)
                n.append(len(hashes))
                if len(hashes):
                    sig = signature(hashes)
                    cls.append(hashlib.blake2b(hashes.tobytes(), digest_size=16).digest())
                    seq.append(hashlib.blake2b(b" ".join(words), digest_size=16).digest())
                    one, two = bits_of(sig)
                    b1.append(one)
                    b2.append(two)
                    bands.append(bands_of(sig, rows).view(np.int64).tolist())
                else:
                    for column in (cls, seq, b1, b2, bands):
                        column.append(None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(cls, pa.binary()), pa.array(seq, pa.binary()), pa.array(b1, pa.int64()), pa.array(b2, pa.int64()), pa.array(bands, pa.list_(pa.int64()))], names=["id", "n", "cls", "seq", "b1", "b2", "bands"])

    with small_batches(docs.sparkSession):
        return cut(texts(docs, key, text).mapInArrow(run, "id long, n long, cls binary, seq binary, b1 long, b2 long, bands array<long>"))


def may_link(hundredths: int, by_bits: bool) -> Column:
    """Whether sizes and, if asked, bits of x and y allow a link."""
    sizes = F.least("x_n", "y_n") * 100 >= F.greatest("x_n", "y_n") * hundredths
    common = F.least(F.col("x_n") - F.col("x_own"), F.col("y_n") - F.col("y_own"))
    fits = sizes & (common * (100 + hundredths) >= (F.col("x_n") + F.col("y_n")) * hundredths)
    bits = F.bit_count(F.col("x_b1").bitwiseXOR(F.col("y_b1"))) + F.bit_count(F.col("x_b2").bitwiseXOR(F.col("y_b2")))
    return fits & (bits <= most_differing_bits(hundredths)) if by_bits else fits


def own_shingles(ids: DataFrame, docs: DataFrame, key: str, text: str, size: int) -> DataFrame:
    """id, own: how many shingles of each document no other one of ``ids`` has."""
    bodies = texts(docs, key, text).join(ids, "id", "left_semi")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_slices(batches, 64):
            sets = [hashed_set(words_of(b), size) for b in batch.column(1).to_pylist()]
            who = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), [len(x) for x in sets])
            what = np.concatenate([*sets, np.empty(0, np.uint64)]).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(who, pa.int64()), pa.array(what, pa.int64())], names=["id", "token"])

    tokens = bodies.mapInArrow(run, "id long, token long").groupBy("token").agg(F.min("id").alias("id"), F.max("id").alias("other"))
    return tokens.filter("id = other").groupBy("id").agg(F.count("*").alias("own"))


def confirm(pairs: DataFrame, docs: DataFrame, key: str, text: str, size: int, hundredths: int) -> DataFrame:
    """The pairs (x, y) whose full sets are similar enough, written once. Rows that repeat a key count once.

    Each (y, salt) is a stream: the text of y, then those of its x, each compared as it comes.
    """
    bodies = texts(docs, key, text)
    members = pairs.join(bodies.withColumnRenamed("id", "x"), "x").select("y", "salt", "x", "body")
    leaders = pairs.select("y", "salt").distinct().join(bodies.withColumnRenamed("id", "y"), "y").select("y", "salt", F.lit(None).cast("long").alias("x"), "body")
    streams = leaders.union(members).repartition("y", "salt").sortWithinPartitions("y", "salt", F.col("x").asc_nulls_first())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        leader, own = None, set()
        for batch in small_slices(batches, 64):
            keep = []
            for y, x, body in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if x is None:
                    if y != leader:
                        leader, own = y, shingles_of(words_of(body), size)
                    continue
                other = shingles_of(words_of(body), size)
                both = len(own & other)
                if y == leader and 100 * both >= hundredths * (len(own) + len(other) - both):
                    keep.append((x, y))
            yield pa.RecordBatch.from_arrays([pa.array([p[0] for p in keep], pa.int64()), pa.array([p[1] for p in keep], pa.int64())], names=["x", "y"])

    with small_batches(docs.sparkSession):
        return cut(streams.mapInArrow(run, "x long, y long").distinct())


def salted(rows: DataFrame) -> DataFrame:
    """Members of a bucket dealt to parts by its size."""
    return rows.withColumn("salt", F.pmod(F.xxhash64("id"), F.ceil(F.col("size") / SPREAD)))


def for_each_salt(buckets: DataFrame) -> DataFrame:
    """One row per part of each bucket, to join with ``salted`` rows."""
    return buckets.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("size") / SPREAD) - 1)))


def block_pairs(placed: DataFrame, docs: DataFrame, key: str, text: str, size: int, hundredths: int, block: int, block_tokens: int = 400_000) -> DataFrame:
    """(x, y) for large buckets: blocks of the members outside the main component against blocks of all, by hashed sets.

    Each pair of blocks is a group of its own: its first block is held, the second passes by in short runs,
    whose intersections with the first are counted with one matrix product per stretch of shingles. Rows come out for
    similar pairs only; blocks hold ``block`` documents and ``block_tokens`` shingles on average.
    """
    ids = placed.select("id").distinct()
    bodies = texts(docs, key, text).join(ids, "id", "left_semi").dropDuplicates(["id"])

    def hash_all(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_slices(batches, 64):
            sets = [hashed_set(words_of(b), size).tobytes() for b in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], names=["id", "tokens"])

    tokens = cut(bodies.mapInArrow(hash_all, "id long, tokens binary"))
    parts = lambda n, t: F.ceil(F.greatest(F.col(n) / block, F.col(t) / block_tokens)).cast("long")
    held = placed.join(tokens, "id").withColumn("nx", parts("rest_rows", "rest_tokens")).withColumn("ny", parts("size", "all_tokens"))
    upto = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    mine = lambda n: F.pmod(F.xxhash64("id"), F.col(n))
    rest = held.filter("comp <> main").select(*BUCKET, mine("nx").alias("bx"), upto("ny").alias("by"), F.lit(0).alias("side"), "id", "comp", "tokens")
    every = held.select(*BUCKET, upto("nx").alias("bx"), mine("ny").alias("by"), F.lit(1).alias("side"), "id", "comp", "tokens")
    group = [*BUCKET, "bx", "by"]
    streams = rest.union(every).repartition(*group).sortWithinPartitions(*group, "side").select("band", "hash", "bx", "by", "side", "id", "comp", "tokens")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        here, xs, ys = None, [], []

        def near() -> pa.RecordBatch:
            i, j = similar(xs, ys, hundredths) if xs and ys else ((), ())
            return pa.RecordBatch.from_arrays([pa.array([xs[k][0] for k in i], pa.int64()), pa.array([ys[k][0] for k in j], pa.int64())], names=["x", "y"])

        for batch in small_slices(batches, 64):
            columns = [c.to_pylist() for c in batch.columns]
            for *at, side, who, comp, found in zip(*columns, strict=True):
                if at != here:
                    yield near()
                    here, xs, ys = at, [], []
                (ys if side else xs).append((who, comp, np.frombuffer(found, np.uint64)))
                if len(ys) == 64:
                    yield near()
                    ys = []
        yield near()

    return streams.mapInArrow(run, "x long, y long")


def similar(xs: list[tuple], ys: list[tuple], hundredths: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the pairs of (id, component, hashed set) of different components that are similar enough."""
    both = intersections([x[2] for x in xs], [y[2] for y in ys])
    n, m = (np.array([len(s[2]) for s in side]) for side in (xs, ys))
    other = np.array([x[1] for x in xs])[:, None] != np.array([y[1] for y in ys])[None, :]
    return np.nonzero(other & (100 * both >= hundredths * (n[:, None] + m[None, :] - both)))


def intersections(xs: list[np.ndarray], ys: list[np.ndarray], stretch: int = 4096) -> np.ndarray:
    """Sizes of all intersections of two lists of sorted sets."""
    out = np.zeros((len(xs), len(ys)))
    x_all, y_all = (np.concatenate([*side, np.empty(0, np.uint64)]) for side in (xs, ys))
    shared = np.intersect1d(x_all, y_all)
    x_row, y_row = (np.repeat(np.arange(len(side)), [len(t) for t in side]) for side in (xs, ys))
    x_at, y_at = (np.searchsorted(shared, a) for a in (x_all, y_all))
    x_in, y_in = (np.append(shared, np.uint64(0))[at] == a for at, a in ((x_at, x_all), (y_at, y_all)))
    if not len(shared):
        return out
    for first in range(0, len(shared), stretch):
        parts = []
        for rows, at, held, side in ((x_row, x_at, x_in & (x_at < len(shared)), xs), (y_row, y_at, y_in & (y_at < len(shared)), ys)):
            here = held & (at >= first) & (at < first + stretch)
            m = np.zeros((len(side), min(stretch, len(shared) - first)), np.float32)
            m[rows[here], at[here] - first] = 1
            parts.append(m)
        out += parts[0] @ parts[1].T
    return out


def components(edges: DataFrame) -> DataFrame:
    """node and comp (its smallest node) of an undirected graph, by least labels and pointer jumping.

    Sums over neighbours are made before the shuffle; joins have the labels, unique by node, on one side.
    """
    both = settle(edges.select(F.col("x").alias("a"), F.col("y").alias("b")).union(edges.select("y", "x")).filter("a <> b").distinct())
    labels = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("comp"))
    before = None
    while True:
        labels = settle(labels)
        total = labels.agg(F.sum(F.col("comp").cast("decimal(38,0)"))).first()[0]
        if total == before:
            return labels
        before = total
        near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("comp").alias("m"))
        lower = labels.join(near, labels.node == near.a).select("node", F.least("comp", "m").alias("comp"))
        jump = labels.select(F.col("node").alias("j_node"), F.col("comp").alias("j_comp"))
        labels = lower.join(jump, lower.comp == jump.j_node, "left").select("node", F.least("comp", "j_comp").alias("comp"))


def join_components(labels: DataFrame, links: DataFrame) -> DataFrame:
    """Labels after further links, by the graph of the components that they join; mostly a small one."""
    by = lambda end: labels.select(F.col("node").alias(end), F.col("comp").alias(f"{end}_comp"))
    ends = links.join(by("x"), "x", "left").join(by("y"), "y", "left")
    ends = cut(ends.select("x", "y", F.coalesce("x_comp", "x").alias("a"), F.coalesce("y_comp", "y").alias("b")))
    merged = components(ends.select(F.col("a").alias("x"), F.col("b").alias("y"))).select(F.col("node").alias("old"), F.col("comp").alias("new"))
    fresh = ends.select(F.explode(F.array(F.struct(F.col("x").alias("node"), F.col("a").alias("comp")), F.struct(F.col("y").alias("node"), F.col("b").alias("comp")))).alias("e")).select("e.*")
    known = labels.union(fresh).distinct()
    return settle(known.join(merged, known.comp == merged.old, "left").select("node", F.coalesce("new", "comp").alias("comp")))


def relabel(members: DataFrame, labels: DataFrame | None) -> DataFrame:
    if labels is None:
        return members.withColumn("comp", F.col("id"))
    return members.join(labels.withColumnRenamed("node", "id"), "id", "left").withColumn("comp", F.coalesce("comp", "id"))


def as_pairs(left: DataFrame, right: DataFrame, on: list[str], hundredths: int, by_bits: bool) -> DataFrame:
    """(x, y, salt) of members of different components that share ``on`` and may link."""
    x = left.select(*on, *(F.col(c).alias(f"x_{c}") for c in ("id", "comp", "n", "b1", "b2", "own")))
    y = right.select(*on, *(F.col(c).alias(f"y_{c}") for c in ("id", "comp", "n", "b1", "b2", "own")))
    found = x.join(y, on).filter((F.col("x_comp") != F.col("y_comp")) & may_link(hundredths, by_bits))
    return found.select(F.col("x_id").alias("x"), F.col("y_id").alias("y"), "salt")


def once(pairs: DataFrame) -> DataFrame:
    """Each pair once, whichever way round it was found."""
    ends = (F.least("x", "y").alias("u"), F.greatest("x", "y").alias("v"))
    return cut(pairs.groupBy(*ends).agg(F.min(F.struct("salt", "x", "y")).alias("p")).select("p.x", "p.y", "p.salt"))


def buckets_of(classes: DataFrame) -> DataFrame:
    """Members (id, n, b1, b2, crowd, band, hash, size) of the buckets that hold two classes or more. Written once."""
    banded = classes.select("id", F.posexplode("bands").alias("band", "hash"))
    shared = banded.groupBy("band", "hash").agg(F.count("*").alias("size")).filter("size > 1")
    crowd = banded.join(shared, ["band", "hash"]).groupBy("id").agg(F.sum("size").alias("crowd"), F.collect_list(F.struct("band", "hash", "size")).alias("buckets"))
    crowd = cut(crowd.join(classes.drop("bands"), "id"))
    own = ("id", "n", "b1", "b2", "crowd")
    return crowd.select(*own, F.explode("buckets").alias("k")).select(*own, "k.band", "k.hash", "k.size")


def link_classes(classes: DataFrame, docs: DataFrame, key: str, text: str, size: int, hundredths: int, rounds: int = 1, few: int = SPREAD // 2, block: int = 512) -> DataFrame:
    """node and comp of the classes (id, n, b1, b2, bands) that are linked with others."""
    on = [*BUCKET, "salt"]
    labels = None
    open_rows = salted(buckets_of(classes)).withColumn("own", F.lit(0).cast("long"))
    state = F.struct("id", "comp", "n", "b1", "b2", "own")
    for turn in range(rounds + 1):
        held = cut(relabel(open_rows.drop("comp"), labels)) if turn else relabel(open_rows, None)
        if turn:
            spread = held.groupBy(*BUCKET).agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).filter("lo <> hi").select(*BUCKET)
            held = cut(held.join(for_each_salt(spread), on, "left_semi"))
            if held.isEmpty():
                break
            if turn == 1:
                own = own_shingles(held.select("id").distinct(), docs, key, text, size)
                held = cut(held.drop("own").join(own, "id", "left").withColumn("own", F.coalesce("own", F.lit(0))))
            sizes = held.groupBy(*BUCKET, "comp").agg(F.count("*").alias("m"), F.sum("n").alias("t"))
            order = F.struct("m", -F.col("comp"))
            main = sizes.groupBy(*BUCKET).agg(F.max_by("comp", order).alias("main"), (F.sum("m") - F.max("m")).alias("rest_rows"), (F.sum("t") - F.max_by("t", order)).alias("rest_tokens"), F.sum("t").alias("all_tokens"))
            placed = cut(held.join(for_each_salt(main), on))
            rest = placed.filter("comp <> main")
        if turn < rounds:
            order = F.struct(F.xxhash64(F.lit(turn), "id", "band", "hash"), -F.col("id")) if turn else F.struct("crowd", -F.col("id"))
            leaders = (rest if turn else held).groupBy(*BUCKET).agg(F.max_by(state, order).alias("s")).select(*BUCKET, "s.*")
            pairs = as_pairs(held, for_each_salt(leaders), on, hundredths, True).filter("x <> y")
        else:
            small = F.col("size") <= few
            pairs = as_pairs(placed.filter(small), rest.filter(small), on, hundredths, False)  # small ones have one part
            large = placed.filter(~small)
            if not large.isEmpty():
                pairs = pairs.union(block_pairs(large, docs, key, text, size, hundredths, block).withColumn("salt", F.pmod(F.xxhash64("x"), F.lit(16))))
        with small_batches(docs.sparkSession):
            pairs = once(pairs)
        links = confirm(pairs, docs, key, text, size, hundredths)
        labels = components(links) if labels is None else labels if links.isEmpty() else join_components(labels, links)
        open_rows = held
    return labels


def equal_classes(some: DataFrame, docs: DataFrame, key: str, text: str, size: int) -> DataFrame:
    """cls, seq, id, n, b1, b2, bands and class_id (smallest id with an equal set): one row per word sequence, written once.

    Sequences of one hashed set are compared with the class's own on full sets; one that differs is a class of its own.
    """
    kinds = cut(some.groupBy("cls", "seq").agg(F.min("id").alias("id"), *(F.first(c).alias(c) for c in ("n", "b1", "b2", "bands"))))
    reps = kinds.groupBy("cls").agg(F.min("id").alias("class_id"), F.count("*").alias("k"))
    kinds = cut(kinds.join(reps, "cls"))
    others = kinds.filter("k > 1 AND id <> class_id").select(F.col("id").alias("x"), F.col("class_id").alias("y"), F.pmod(F.xxhash64("id"), F.lit(64)).alias("salt"))
    if others.isEmpty():
        return kinds
    equal = confirm(others, docs, key, text, size, 100).select(F.col("x").alias("id"), F.lit(True).alias("equal"))
    same = F.col("equal") | (F.col("id") == F.col("class_id"))
    return cut(kinds.join(equal, "id", "left").withColumn("class_id", F.when(same, F.col("class_id")).otherwise(F.col("id"))).drop("equal"))


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = 5, threshold: float = 0.8, rounds: int = 1) -> DataFrame:
    """key, n_shingles, component_id (smallest key reachable), class_id (smallest key with an equal set) and kept, per row."""
    hundredths = round(threshold * 100)
    rows = sketch(docs, key, text, shingle, hundredths)
    some = rows.filter("cls IS NOT NULL AND id IS NOT NULL")
    kinds = equal_classes(some, docs, key, text, shingle)
    labels = link_classes(kinds.filter("id = class_id").select("id", "n", "b1", "b2", "bands"), docs, key, text, shingle, hundredths, rounds)
    of_kind = kinds.select("cls", "seq", "class_id").join(labels.withColumnRenamed("node", "class_id"), "class_id", "left").select("cls", "seq", "class_id", F.coalesce("comp", "class_id").alias("comp"))
    joined = some.select("id", "n", "cls", "seq").join(of_kind, ["cls", "seq"]).select("id", "n", F.col("comp").alias("component_id"), "class_id")
    alone = rows.filter("cls IS NULL OR id IS NULL").select("id", "n", F.col("id").alias("component_id"), F.col("id").alias("class_id"))
    return joined.unionByName(alone).select(F.col("id").alias(key), F.col("n").alias("n_shingles"), "component_id", "class_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", shingle: int = 5, threshold: float = 0.8) -> DataFrame:
    """One row of each near-duplicate group, with its own columns; rows that repeat a key collapse to one."""
    gone = near_duplicates(docs, key, text, shingle, threshold).filter("NOT kept").select(F.col(key).alias("__gone")).distinct()
    kept = docs.join(gone, F.col(key) == F.col("__gone"), "left_anti")
    twice = cut(docs.filter(F.col(key).isNotNull()).groupBy(F.col(key).alias("__twice")).count().filter("count > 1").select("__twice"))
    if twice.isEmpty():
        return kept
    again = F.col(key) == F.col("__twice")
    return kept.join(twice, again, "left_anti").unionByName(kept.join(twice, again, "left_semi").dropDuplicates([key]))
