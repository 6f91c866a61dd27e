"""Every step of a sliding window in one job: what ``maintain.advance`` does step by step, for groups whose windows fit a task.

Groups do not meet, so each goes through all its steps in one task, slice by slice. Which rows are kept matters only when a group is
built, since a step keeps the survivors and adds rows of one slice; in between, counts by bucket and slice are the whole state.
A task holds the live rows of one group at a time.
"""

from __future__ import annotations

import math
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..functions.hoeffding import log_term, need
from ..functions.ranks import rank_key
from ..spec import SketchSpec
from . import kernels
from .maintain import PlanBucket, plan_group
from .partition import CHUNK

#: Rows of one group, some 50 bytes each, that a task may be asked to hold; ``maintain.advance`` has no such limit.
MOST_ROWS = 2_000_000

Slice = tuple[np.ndarray, np.ndarray]  # values, ranks


class GroupWindow:
    """One group's window: its buckets, and rows and sample rows by bucket and slice. Bucket 0 holds the outliers."""

    def __init__(self, eps_of, delta: float, rule: str, slices: int, chunk: int = CHUNK):
        self.eps_of, self.delta, self.rule, self.slices = eps_of, delta, rule, slices
        self.log = log_term(delta)
        self.reach = chunk * math.sqrt(2 / self.log)
        self.held: deque[Slice] = deque()
        self._set([], np.zeros((0, slices), int), np.zeros((0, slices), int))

    def _set(self, buckets: list[tuple], rows: np.ndarray, kept: np.ndarray) -> None:
        b = np.array([(lo, hi, eps) for lo, hi, eps in buckets], float).reshape(-1, 3)
        self.lo, self.hi, self.eps = (np.concatenate(([end], b[:, k])) for k, end in enumerate((np.nan, np.nan, 0.0)))
        none = np.zeros((1, self.slices), int)
        self.rows, self.kept = np.concatenate((none, rows)), np.concatenate((none, kept))

    def target(self) -> float:
        n = sum(len(v) for v, _ in self.held)
        return self.eps_of(sum(float(v.sum()) for v, _ in self.held) / n)

    def plan_buckets(self) -> tuple[list[kernels.Bucket], float]:
        """The scheme of the window built anew by the rule alone, and its target."""
        x, mult = np.unique(np.concatenate([v for v, _ in self.held]), return_counts=True)
        eps = self.target()
        ends = np.flatnonzero(np.diff(np.floor((x - x[0]) / (eps * self.reach)))) + 1
        scans = (kernels.scan(a, m, eps, self.delta, self.rule) for a, m in zip(np.split(x, ends), np.split(mult, ends), strict=True))
        return [b for found in scans for b in found], eps

    def build(self, buckets: list[kernels.Bucket], eps: float) -> None:
        """Buckets and a sample from the window's rows, as a sketch built anew has them."""
        n = sum(b[2] for b in buckets)
        one = need(buckets[-1][1] - buckets[0][0], n, eps, self.delta)
        if self.rule == "cost" and one < sum(b[3] for b in buckets):
            buckets = [(buckets[0][0], buckets[-1][1], n, one)]
        v, rank = (np.concatenate([s[k] for s in self.held]) for k in range(2))
        at = np.repeat(np.arange(self.slices), [len(s[0]) for s in self.held])
        order = np.argsort(v, kind="stable")
        rank, at = rank[order], at[order]
        rows, kept = (np.zeros((len(buckets), self.slices), int) for _ in range(2))
        first = 0
        for i, (_, _, population, take) in enumerate(buckets):
            here = at[first : first + population]
            rows[i] = kept[i] = np.bincount(here, minlength=self.slices)
            if take < population:
                lowest = np.argsort(rank[first : first + population], kind="stable")[:take]
                kept[i] = np.bincount(here[lowest], minlength=self.slices)
            first += population
        self._set([(lo, hi, eps) for lo, hi, _, _ in buckets], rows, kept)

    def place(self, v: np.ndarray) -> np.ndarray:
        """Rows of each bucket; values in no bucket widen the bucket of outliers."""
        near = np.searchsorted(self.lo[1:], v, side="right")
        inside = (near > 0) & (v <= self.hi[near])
        added = np.bincount(np.where(inside, near, 0), minlength=len(self.lo))
        if added[0]:
            odd = v[~inside]
            self.lo[0], self.hi[0] = np.fmin(self.lo[0], odd.min()), np.fmax(self.hi[0], odd.max())
        return added

    def step(self, fresh: Slice) -> tuple[int, int, bool, bool, int] | None:
        """Live rows, sample rows, whether rebuilt, whether the audit holds, sample rows of a scheme built anew; None for an empty window."""
        self.held.popleft()
        self.held.append(fresh)
        self.rows, self.kept = (np.concatenate((m[:, 1:], np.zeros((len(m), 1), int)), axis=1) for m in (self.rows, self.kept))
        survived, added = self.kept.sum(axis=1), self.place(fresh[0])
        self.rows[:, -1] = added
        live = self.rows.sum(axis=1)
        if not live.any():
            self._set([], self.rows[:0], self.kept[:0])
            return None
        anew, eps = self.plan_buckets()
        used = np.flatnonzero(live)
        width = self.hi - self.lo
        found = plan_group([PlanBucket(int(i), float(width[i]), float(self.eps[i]), int(live[i]), int(survived[i]), int(added[i])) for i in used], eps, self.delta)
        if found is None:
            self.build(anew, eps)
        else:
            self.kept[used, -1] = found
            self._drop(live)
        return int(self.rows.sum()), int(self.kept.sum()), found is None, self.audit(eps), sum(b[3] for b in anew)

    def _drop(self, live: np.ndarray) -> None:
        """Buckets without rows leave the scheme; the bucket of outliers starts again."""
        stay = live > 0
        if not stay[0]:
            self.lo[0] = self.hi[0] = np.nan
        stay[0] = True
        self.lo, self.hi, self.eps, self.rows, self.kept = (a[stay] for a in (self.lo, self.hi, self.eps, self.rows, self.kept))

    def audit(self, eps: float) -> bool:
        n, m = self.rows.sum(axis=1), self.kept.sum(axis=1)
        part = (n > m) & (n > 0)
        with np.errstate(divide="ignore"):
            own = (self.hi - self.lo)[part] * np.sqrt(self.log / (2 * m[part]))
        return bool((n[part] * own).sum() / n.sum() <= eps * (1 + 1e-12))

    def run(self, slices: Iterator[tuple[int, Slice]], last: int) -> Iterator[tuple[int, tuple]]:
        """(step, result of the step) for steps 1 to ``last``, from slices in order; slice k + ``slices`` - 1 comes with step k."""
        coming = next(slices, None)
        for k in range(self.slices + last):
            here = (np.zeros(0), np.zeros(0, "S32"))
            if coming is not None and coming[0] == k:
                here, coming = coming[1], next(slices, None)
            if k < self.slices:
                self.held.append(here)
                if k == self.slices - 1 and any(len(v) for v, _ in self.held):
                    self.build(*self.plan_buckets())
            elif (found := self.step(here)) is not None:
                yield k - self.slices + 1, found


def sliding(df: DataFrame, spec: SketchSpec, time: str, start: str, window: int, step: int, last: int) -> DataFrame:
    """keys, step, live, kept, rebuilt, within, rebuilt_size of steps 1 to ``last``, each of ``step`` hours, of a window of ``window`` hours from ``start``."""
    if spec.rule not in ("strict", "cost") or spec.impl != "arrow" or spec.fpc or spec.options or window % step:
        raise ValueError("replayed windows are whole slices with a linear scan in its default form")
    keys, target, delta, rule, many = list(spec.keys), spec.target, spec.target.delta, spec.rule, window // step
    on, n = [*keys, "__slice"], len(spec.keys)
    at = F.floor(F.timestamp_diff("SECOND", F.lit(start).cast("timestamp_ntz"), F.col(time)) / (step * 3600)).cast("int")
    rows = df.filter(F.col(spec.value).isNotNull()).dropna(subset=keys)
    rows = rows.select(*keys, at.alias("__slice"), F.col(spec.value).cast("double").alias("__v"), rank_key(spec.row_id, spec.seed, spec.rank_fn).alias("__rank"))
    rows = rows.filter(F.col("__slice").between(0, many + last - 1))
    parts = 8 * df.sparkSession.sparkContext.defaultParallelism
    dealt = rows.repartition(parts, *keys).sortWithinPartitions(*on)
    rel_at = keys.index(target.by) if target.by else None

    def slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[tuple, int, Slice]]:
        """Rows of one group and slice, in order."""
        name, v, rank = None, [], []
        for batch in batches:
            if not batch.num_rows:
                continue
            codes = [batch.column(k).dictionary_encode().indices.to_numpy(zero_copy_only=False) for k in range(n + 1)]
            changed = np.zeros(batch.num_rows, bool)
            changed[0] = True
            for c in codes:
                changed[1:] |= c[1:] != c[:-1]
            values, ranks = (batch.column(n + k).to_numpy(zero_copy_only=False) for k in (1, 2))
            ranks = ranks.astype("S32") if ranks.dtype == object else ranks
            starts = [*np.flatnonzero(changed).tolist(), batch.num_rows]
            for a, b in zip(starts, starts[1:], strict=False):
                here = tuple(batch.column(k)[a].as_py() for k in range(n + 1))
                if name is not None and here != name:
                    yield name[:-1], name[-1], (np.concatenate(v), np.concatenate(rank))
                    v, rank = [], []
                name = here
                v.append(values[a:b])
                rank.append(ranks[a:b])
        if name is not None:
            yield name[:-1], name[-1], (np.concatenate(v), np.concatenate(rank))

    def eps_of(key: tuple):
        rel = float(key[rel_at]) if rel_at is not None else target.rel

        def eps(mean: float) -> float:
            if target.abs is None and mean == 0:
                raise ValueError("a relative error target needs a mean other than 0")
            return float(target.abs) if target.abs is not None else rel * abs(mean)

        return eps

    key_fields = [df.schema[k] for k in keys]
    schema = T.StructType([*key_fields, *(T.StructField(c, t) for c, t in (("step", T.IntegerType()), ("live", T.LongType()), ("kept", T.LongType()), ("rebuilt", T.BooleanType()), ("within", T.BooleanType()), ("rebuilt_size", T.LongType())))])

    types = [to_arrow_type(f.dataType) for f in schema.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = slices(batches)
        coming = next(found, None)

        def of(key: tuple) -> Iterator[tuple[int, Slice]]:
            nonlocal coming
            while coming is not None and coming[0] == key:
                _, k, rows = coming
                coming = next(found, None)
                yield k, rows

        while coming is not None:
            key = coming[0]
            mine = of(key)
            out = [(k, *r) for k, r in GroupWindow(eps_of(key), delta, rule, many).run(mine, last)]
            deque(mine, maxlen=0)
            if out:
                columns = [*([x] * len(out) for x in key), *zip(*out, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=schema.names)

    return dealt.mapInArrow(run, schema)
