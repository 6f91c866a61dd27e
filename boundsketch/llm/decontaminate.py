"""Benchmark decontamination by multi-pattern search over words.

The patterns are all windows of ``window`` consecutive words of the benchmark items (an item
with fewer words is one pattern). The search is Wu and Manber's, with a word as the character:
a shift table over hashed blocks of two words says how far the window end may jump, hashed suffix blocks
select the windows to test, and a direct comparison confirms them.
Since every window of an item is a pattern, most blocks of clean text are in no pattern and the search reads one
block in ``window - 1`` words. Items shorter than a window are searched per length.

Tables are flat arrays, some 70 bytes a benchmark word, built once in each Python worker. The benchmark is read
to the driver in blocks of at most ``block_words`` words; each further block is one more pass over the texts, whose state the pass before
has written to the shared folder, so a worker holds the tables of one block however large the benchmark is.

Defined cases: a null or empty text has no words and is never contaminated; null or empty items have
no windows; items with equal text are all reported; a null item_id is never reported (its
windows still count as hits); item ids that are no whole numbers are reported as strings; repeated rows are judged one by one; an
empty table gives an empty result; other columns, whatever their names, pass through ``decontaminate`` untouched and are ignored by ``scan_overlap``.
"""

from __future__ import annotations

import hashlib
import uuid
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, small_slices

#: Word bytes stay (A-Z lower-cased), all others become a space. Bytes from 0x80 are parts of word characters.
FOLD = bytes(b + 32 if 0x41 <= b <= 0x5A else b if 0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80 else 0x20 for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(FOLD).split() if text else []


class WindowSearch:
    """Shift table and suffix buckets for all windows of one length of the items (id, words)."""

    def __init__(self, length: int, items: list[tuple[object, list[bytes]]]):
        self.length, self.pair = length, length > 1
        self.words = [w for _, words in items for w in words]
        self.owner = np.repeat(np.arange(len(items), dtype=np.int32), [len(words) for _, words in items])
        self.ids = [item for item, _ in items]
        self.mask = (1 << max(10, (4 * len(self.words)).bit_length())) - 1
        w = self.words
        keys = np.fromiter((hash(x) for x in (zip([b"", *w], w, strict=False) if self.pair else w)), np.int64, len(w)) & self.mask
        # Words after the first of their item; a window ends at each from the one numbered length - 1.
        starts = np.cumsum([0, *(len(words) for _, words in items)])[:-1]
        place = np.arange(len(w)) - np.repeat(starts, [len(words) for _, words in items])
        first = 1 if self.pair else 0
        far = length - 1 if self.pair else 1
        shift = np.full(self.mask + 1, min(far, 255), np.uint8)
        inside = place >= first
        np.minimum.at(shift, keys[inside], np.minimum(np.maximum(length - 1 - place[inside], 0), 255).astype(np.uint8))
        ends = np.flatnonzero(place >= length - 1)
        self.ends = ends[np.argsort(keys[ends], kind="stable")].astype(np.int32)
        self.bucket = np.searchsorted(keys[self.ends], np.arange(self.mask + 2)).astype(np.int32)
        self.shift = shift.tobytes()

    def find(self, words: list[bytes]) -> Iterator[tuple[int, object]]:
        """(first word, item) of each occurrence."""
        length, shift, mask, pair, known = self.length, self.shift, self.mask, self.pair, self.words
        at, total = length - 1, len(words)
        while at < total:
            key = hash((words[at - 1], words[at]) if pair else words[at]) & mask
            jump = shift[key]
            if jump:
                at += jump
                continue
            first = at - length + 1
            here = None
            for end in self.ends[self.bucket[key] : self.bucket[key + 1]].tolist():
                if known[end - length + 1] == words[first]:
                    here = here or words[first : at + 1]
                    if known[end - length + 1 : end + 1] == here:
                        yield first, self.ids[self.owner[end]]
            at += 1


def build_searches(items: list[tuple[object, list[bytes]]], window: int) -> list[WindowSearch]:
    by_length: dict[int, list[tuple[object, list[bytes]]]] = defaultdict(list)
    for item, words in items:
        if words:
            by_length[min(window, len(words))].append((item, words))
    return [WindowSearch(length, found) for length, found in sorted(by_length.items())]


_SEARCHES: dict[str, list[WindowSearch]] = {}


def searches_of(name: str, block) -> list[WindowSearch]:
    """The tables of a block, kept between the tasks of a worker process; one block at a time."""
    if name not in _SEARCHES:
        _SEARCHES.clear()
        _SEARCHES[name] = build_searches(*block.value)
    return _SEARCHES[name]


def benchmark_blocks(benchmark: DataFrame, item: str, text: str, block_words: int) -> Iterator[list[tuple[object, list[bytes]]]]:
    """The items in blocks of bounded size; an item alone may exceed it."""
    block: list[tuple[object, list[bytes]]] = []
    held = 0
    for row in benchmark.select(F.col(item).alias("i"), F.col(text).alias("t")).toLocalIterator():
        words = words_of(row["t"])
        if words:
            if block and held + len(words) > block_words:
                yield block
                block, held = [], 0
            block.append((row["i"], words))
            held += len(words)
    if block:
        yield block


def _fields(ids: T.DataType) -> tuple[list[T.StructField], list[T.StructField]]:
    """Columns between passes, and those of the result."""
    found = T.StructField("__item_ids", T.ArrayType(ids))
    counts = [T.StructField(n, T.LongType()) for n in ("__n_words", "__n_hit")]
    return [T.StructField("__hit_words", T.BinaryType()), found], [*counts, found, T.StructField("__items_sha256", T.StringType())]


def _pass(block, text: str, first: bool, last: bool, dropped: tuple[str, ...], kind: pa.DataType):
    """One block of the benchmark over all texts; merges with what earlier blocks have hit."""
    name = uuid.uuid4().hex
    made_names = ["__n_words", "__n_hit", "__item_ids", "__items_sha256"] if last else ["__hit_words", "__item_ids"]
    made_types = [pa.int64(), pa.int64(), pa.list_(kind), pa.string()] if last else [pa.binary(), pa.list_(kind)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        searches = searches_of(name, block)
        for batch in small_slices(batches):
            column = dict(zip(batch.schema.names, batch.columns, strict=True))
            old = None if first else [column[n].to_pylist() for n in ("__hit_words", "__item_ids")]
            counts, hits, ids = [], [], []
            for k, body in enumerate(column[text].to_pylist()):
                words = words_of(body)
                hit = bytearray(old[0][k]) if old and old[0][k] else None
                items = set(old[1][k]) if old else set()
                for search in searches:
                    for at, item in search.find(words):
                        if hit is None:
                            hit = bytearray(len(words))
                        hit[at : at + search.length] = b"\x01" * search.length
                        items.add(item)
                counts.append(len(words))
                hits.append(hit)
                ids.append(sorted(i for i in items if i is not None))
            if last:
                digests = [hashlib.sha256(",".join(sorted(map(str, x))).encode()).hexdigest() for x in ids]
                made = (counts, [h.count(1) if h else 0 for h in hits], ids, digests)
            else:
                made = ([bytes(h) if h else None for h in hits], ids)
            kept = [n for n in batch.schema.names if n not in dropped and (first or n not in ("__hit_words", "__item_ids"))]
            yield pa.RecordBatch.from_arrays([column[n] for n in kept] + [pa.array(v, t) for v, t in zip(made, made_types, strict=True)], names=kept + made_names)

    return run


def search_overlap(df: DataFrame, benchmark: DataFrame, text: str, window: int = 13, item: str = "item_id", item_text: str = "text", block_words: int = 1_000_000, dropped: tuple[str, ...] = ()) -> DataFrame:
    """``df`` without ``dropped``, plus __n_words, __n_hit, __item_ids and __items_sha256. Map-only for one block."""
    sc, work, first = df.sparkSession.sparkContext, df, True
    whole = benchmark.schema[item].dataType.typeName() in ("byte", "short", "integer", "long")
    ids, kind = (T.LongType(), pa.int64()) if whole else (T.StringType(), pa.string())
    state, result = _fields(ids)
    if clash := {f.name for f in (*state, *result)} & set(df.columns):
        raise ValueError(f"the columns {sorted(clash)} are needed for the result")
    blocks = benchmark_blocks(benchmark.withColumn(item, F.col(item).cast(ids)), item, item_text, block_words)
    block = next(blocks, [])
    while block is not None:
        following = next(blocks, None)
        last = following is None
        gone = dropped if last else ()
        fields = [f for f in df.schema if f.name not in gone] + (result if last else state)
        work = work.mapInArrow(_pass(sc.broadcast((block, window)), text, first, last, gone, kind), T.StructType(fields))
        work = work if last else cut(work)
        block, first = following, False
    return work


def is_contaminated(n_hit="__n_hit", n_words="__n_words", share: int = 20):
    """Any hit, and at least one word in ``share`` is hit."""
    return (F.col(n_hit) > 0) & (F.lit(share) * F.col(n_hit) >= F.col(n_words))


def scan_overlap(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", window: int = 13) -> DataFrame:
    """Per document: n_words, n_hit, n_items, items_sha256, contaminated, item_ids."""
    found = search_overlap(docs.select(F.col(key), F.col(text).alias("__body")), benchmark, "__body", window, dropped=("__body",))
    return found.select(key, F.col("__n_words").alias("n_words"), F.col("__n_hit").alias("n_hit"), F.size("__item_ids").cast("long").alias("n_items"), F.col("__items_sha256").alias("items_sha256"), is_contaminated().alias("contaminated"), F.col("__item_ids").alias("item_ids"))


def decontaminate(docs: DataFrame, benchmark: DataFrame, text: str = "text", window: int = 13) -> DataFrame:
    """The rows that are not contaminated, with their own columns."""
    held = docs.toDF(*(f"c{k}" for k in range(len(docs.columns))))
    kept = search_overlap(held, benchmark, f"c{docs.columns.index(text)}", window).filter(~is_contaminated())
    return kept.select(*held.columns).toDF(*docs.columns)
