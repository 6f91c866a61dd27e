"""Sequential kernels over sorted (value, multiplicity) arrays, in NumPy."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np

from ..functions.hoeffding import log_term, need

Bucket = tuple[float, float, int, int]  # lo, hi, rows, sample rows


class Scan:
    """The linear scan of one group; feed sorted distinct values, or cells [x, hi] of them, in pieces, collect closed buckets.

    ``strict`` merges while the bucket's sample does not grow, ``cost`` while it grows by one at most.
    ``printed`` is the ablation: merges only when the sample grows.
    """

    def __init__(self, eps: float, delta: float, rule: str = "strict"):
        self.eps, self.log, self.rule = float(eps), log_term(delta), rule
        self.open: list | None = None

    def close(self) -> list[Bucket]:
        done = [tuple(self.open)] if self.open else []
        self.open = None
        return done

    def feed(self, x: np.ndarray, mult: np.ndarray, hi: np.ndarray | None = None) -> Iterator[Bucket]:
        yield from (self._strict if self.rule == "strict" else self._step)(x, mult, x if hi is None else hi)

    def _fits(self, width: np.ndarray) -> np.ndarray:
        return width * width * self.log <= 2 * self.eps * self.eps

    def _strict(self, x: np.ndarray, mult: np.ndarray, hi: np.ndarray) -> Iterator[Bucket]:
        """Whole runs at once: the last value within reach of the first is found by bisection."""
        x, hi = x.astype(float), hi.astype(float)
        reach = self.eps * math.sqrt(2 / self.log)
        total = np.concatenate(([0], np.cumsum(mult)))
        at = 0
        while at < len(x):
            lo = self.open[0] if self.open else x[at]
            end = int(np.searchsorted(hi, lo + reach, side="right"))
            while end > at and not self._fits(hi[end - 1] - lo):
                end -= 1
            while end < len(x) and self._fits(hi[end] - lo):
                end += 1
            if end <= at and self.open:
                yield tuple(self.open)
                self.open = None
                continue
            end = max(end, at + 1)
            rows = int(total[end] - total[at])
            self.open = [lo, float(hi[end - 1]), rows + (self.open[2] if self.open else 0), 1]
            at = end
            if at < len(x):
                yield tuple(self.open)
                self.open = None

    def _step(self, x: np.ndarray, mult: np.ndarray, hi: np.ndarray) -> Iterator[Bucket]:
        for first, m, value in zip(x.tolist(), mult.tolist(), hi.tolist(), strict=True):
            first, value = float(first), float(value)
            steps = [m] if self.rule == "cost" else [1] * m
            for count in steps:
                if self.open:
                    lo, _, rows, n = self.open
                    h = self._real(value - lo)
                    wanted = max(1, min(rows + 1, h))
                    if wanted <= n + 1 if self.rule == "cost" else wanted >= n + 1:
                        rows += count
                        self.open = [lo, value, rows, max(1, min(rows, h))]
                        continue
                    yield tuple(self.open)
                self.open = [first, value, count, max(1, min(count, self._real(value - first)))]

    def _real(self, width: float) -> float:
        return 0 if width == 0 else math.ceil(width * width * self.log / (2 * self.eps * self.eps)) if self.eps else math.inf


def scan(x: np.ndarray, mult: np.ndarray, eps: float, delta: float, rule: str = "strict") -> list[Bucket]:
    s = Scan(eps, delta, rule)
    return [*s.feed(np.asarray(x, float), np.asarray(mult, int)), *s.close()]


def equal_bound_dp(x: np.ndarray, mult: np.ndarray, eps: float, delta: float, few: int = 2000) -> list[Bucket]:
    """Buckets of the least total sample when all have the same bound, of equal ones the scheme with the earliest starts.

    The least total of a prefix never falls as the prefix grows, and a bucket that starts earlier never costs less. So of the buckets
    that end at a value and cost at most m, the one with the earliest start has the least total; only these are met, one for each m up
    to the least total itself. Of ``few`` values all starts are met, which is faster.
    """
    x, mult = np.asarray(x, float), np.asarray(mult, np.int64)
    log, before = log_term(delta), np.concatenate(([0], np.cumsum(mult)))
    best, start = np.zeros(len(x) + 1, np.int64), np.zeros(len(x) + 1, np.int64)
    m = np.arange(1, 65, dtype=np.int64)
    reach = np.zeros(0)

    def fits(end: float, j: np.ndarray, m: np.ndarray) -> np.ndarray:
        """Whether the width of the bucket from j alone costs at most m."""
        width = end - x[j]
        return (np.ceil(width * width * log / (2 * eps * eps)) if eps else np.where(width > 0, np.inf, 0)) <= m

    for i in range(1, len(x) + 1):
        if len(x) <= few:
            width, rows = x[i - 1] - x[:i], before[i] - before[:i]
            h = np.ceil(width * width * log / (2 * eps * eps)) if eps else np.where(width > 0, np.inf, 0)
            total = best[:i] + np.maximum(np.minimum(h, rows), 1).astype(np.int64)
            start[i] = total.argmin()
            best[i] = total[start[i]]
            continue
        most = int(best[i - 1]) + 1  # a bucket of its own for the last value
        if most > len(m):
            m = np.arange(1, 2 * most + 1, dtype=np.int64)
        if len(reach) != len(m):
            reach = eps * np.sqrt(2 * m / log)
        sizes, end = m[:most], x[i - 1]
        j = np.minimum(np.searchsorted(x[:i], end - reach[:most]), i - 1)
        while (low := (j > 0) & fits(end, j - 1, sizes)).any():  # rounding may put a start one place aside
            j = j - low
        while (high := (j < i - 1) & ~fits(end, j, sizes)).any():
            j = j + high
        j = np.minimum(j, np.searchsorted(before[:i], before[i] - sizes))
        total = best[j] + sizes
        k = most - 1 - int(total[::-1].argmin())
        best[i], start[i] = total[k], j[k]
    out, i = [], len(x)
    while i:
        j = int(start[i])
        rows = int(before[i] - before[j])
        out.append((float(x[j]), float(x[i - 1]), rows, need(x[i - 1] - x[j], rows, eps, delta)))
        i = j
    return out[::-1]


def full_dp(x: np.ndarray, delta: float) -> tuple[np.ndarray, np.ndarray]:
    """Least attainable error of the mean for each prefix and sample size, and the last cut that attains it, 0 for none.

    ``x`` is sorted, ties unfolded: one group, or groups of one size in columns, which are met together and come back as a last axis.
    Cuts between equal values are not allowed, since buckets are looked up by value.
    A fully kept bucket has error 0. Time grows with the fourth power of the values.
    """
    x = np.asarray(x, float)
    if x.ndim == 1:
        error, cut = full_dp(x[:, None], delta)
        return error[..., 0], cut[..., 0]
    size, k = len(x), math.sqrt(log_term(delta) / 2)
    error = np.full((size + 1, size + 1, x.shape[1]), np.inf)
    cut = np.zeros(error.shape, np.int16)
    roots = np.sqrt(np.arange(1, size + 1))[:, None]
    left: list = [None]  # by prefix, its weighted errors at sizes 1, 2, ..., where a cut after it is allowed
    for i in range(1, size + 1):
        best = k * (x[i - 1] - x[0]) / roots[:i]
        best[i - 1] = 0.0
        for c in range(1, i):
            rest = i - c
            right = rest * (k * (x[i - 1] - x[c]) / roots[:rest])
            right[rest - 1] = 0.0
            total = np.full((i - 1, x.shape[1]), np.inf)  # sizes 2 to i
            if c < rest:
                for s in range(c):
                    np.minimum(total[s : s + rest], left[c][s] + right, out=total[s : s + rest])
            else:
                for r in range(rest):
                    np.minimum(total[r : r + c], left[c] + right[r], out=total[r : r + c])
            total /= i
            better = total < best[1:] - 1e-12
            np.copyto(best[1:], total, where=better)
            np.copyto(cut[i, 2 : i + 1], c, where=better)
        error[i, 1 : i + 1] = best
        left.append(np.where(x[i - 1] != x[i], i * best, np.inf) if i < size else None)
    return error, cut


def full_dp_schemes(x: np.ndarray, eps: np.ndarray, delta: float) -> tuple[np.ndarray, ...]:
    """Column, lo, hi, rows, sample rows and own bound of each bucket of the smallest scheme within ``eps`` of each column's group."""
    x, eps = np.asarray(x, float), np.asarray(eps, float)
    if not (eps >= 0).all():
        raise ValueError("an error bound must not be negative")
    error, cut = full_dp(x, delta)
    size, k = len(x), math.sqrt(log_term(delta) / 2)
    s = np.arange(1, size + 1)[:, None]
    g = np.arange(x.shape[1])
    i, m = np.full(len(g), size), (error[size, 1:] <= eps).argmax(axis=0) + 1
    steps = []
    while len(g):
        c = cut[i, m, g].astype(np.int64)
        rows, lo, hi, more = i - c, x[c, g], x[i - 1, g], c > 0
        left = np.zeros(len(g), np.int64)
        if more.any():  # the sample of the rows before the cut: of all that attain the error the smallest
            right = m[more] - s
            bound = np.where(right == rows[more], 0.0, k * (hi - lo)[more] / np.sqrt(np.maximum(right, 1)))
            total = c[more] * error[c[more], s, g[more]] + rows[more] * bound
            left[more] = np.where((right >= 1) & (right <= rows[more]), total, np.inf).argmin(axis=0) + 1
        take = m - left
        steps.append((g, lo, hi, rows, take, np.where(take == rows, 0.0, k * (hi - lo) / np.sqrt(take))))
        g, i, m = g[more], c[more], left[more]
    found = [np.concatenate(column) for column in zip(*reversed(steps), strict=True)]
    order = np.argsort(found[0], kind="stable")
    return tuple(column[order] for column in found)


def full_dp_buckets(x: np.ndarray, eps: float, delta: float) -> list[tuple[float, float, int, int, float]]:
    """lo, hi, rows, sample rows and own bound of each bucket of the smallest scheme within ``eps``."""
    found = full_dp_schemes(np.asarray(x, float)[:, None], np.array([eps]), delta)
    return list(zip(*(column.tolist() for column in found[1:]), strict=True))
