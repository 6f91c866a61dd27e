import itertools
import math
import random

import numpy as np
import pytest

from boundsketch import zipf
from boundsketch.functions.hoeffding import log_term, need
from boundsketch.operators import kernels as k
from boundsketch.operators import maintain as m

TINY = [1, 1, 1, 2, 2, 3, 3, 4, 5, 20, 21, 60]


def folded(x):
    return np.unique(np.asarray(x, float), return_counts=True)


def total(buckets):
    return sum(b[3] for b in buckets)


def test_formula_values():
    assert log_term(0.95) == pytest.approx(3.688879, abs=1e-6)
    assert need(1000, 10**9, 25, 0.95) == 2952
    assert need(1000, 100, 25, 0.95) == 100
    assert need(0, 100, 25, 0.95) == 1
    assert math.ceil(1 / (1 / 2951.10 + 1 / 10000)) == 2279
    with pytest.raises(ValueError):
        log_term(1)


@pytest.mark.parametrize(("eps", "delta", "strict", "cost", "equal", "full"), [(2, 0.95, 5, 5, 5, 4), (4, 0.95, 4, 4, 4, 4), (4, 0.8, 4, 4, 4, 3)])
def test_worked_array(eps, delta, strict, cost, equal, full):
    x, mult = folded(TINY)
    assert total(k.scan(x, mult, eps, delta)) == strict
    assert total(k.scan(x, mult, eps, delta, "cost")) == cost
    assert total(k.equal_bound_dp(x, mult, eps, delta)) == equal
    assert total(k.full_dp_buckets(TINY, eps, delta)) == full


def test_strict_buckets_of_the_worked_array():
    assert [tuple(map(float, b)) for b in k.scan(*folded(TINY), 2, 0.95)] == [(1, 2, 5, 1), (3, 4, 3, 1), (5, 5, 1, 1), (20, 21, 2, 1), (60, 60, 1, 1)]


def cases(n, size, seed=1):
    r = random.Random(seed)
    for _ in range(n):
        yield sorted(r.choice([r.randint(0, 30), r.randint(0, 300)]) for _ in range(r.randint(2, size))), r.choice([1.0, 3.0, 10.0]), r.choice([0.8, 0.9, 0.95])


def test_order_of_the_methods():
    for x, eps, delta in cases(60, 30):
        u, c = folded(x)
        strict, cost, equal = total(k.scan(u, c, eps, delta)), total(k.scan(u, c, eps, delta, "cost")), total(k.equal_bound_dp(u, c, eps, delta))
        uniform = need(u[-1] - u[0], len(x), eps, delta)
        assert strict == equal <= uniform and total(k.full_dp_buckets(x, eps, delta)) <= equal
        assert total(k.scan(u, c, eps, delta, "printed")) == len(x)
        assert cost >= equal


def brute_full(x, eps, delta):
    """The least sample over all cuts between different values and all sizes."""
    kk, best = math.sqrt(log_term(delta) / 2), len(x)
    places = [i for i in range(1, len(x)) if x[i - 1] != x[i]]
    for r in range(len(places) + 1):
        for cuts in itertools.combinations(places, r):
            parts = [x[a:b] for a, b in zip((0, *cuts), (*cuts, len(x)), strict=True)]
            for n in itertools.product(*(range(1, len(p) + 1) for p in parts)):
                if sum(n) < best and sum(0 if s == len(p) else len(p) * kk * (p[-1] - p[0]) / math.sqrt(s) for s, p in zip(n, parts, strict=True)) <= eps * len(x) + 1e-9:
                    best = sum(n)
    return best


def test_exact_optimiser_against_all_partitions():
    for x, eps, delta in cases(25, 7, seed=2):
        buckets = k.full_dp_buckets(x, eps, delta)
        assert total(buckets) == brute_full(x, eps, delta)
        assert sum(b[2] for b in buckets) == len(x)
        assert sum(b[2] * b[4] for b in buckets) / len(x) <= eps + 1e-9


def test_exact_optimiser_of_groups_met_together():
    """Groups of one size in columns, some with ties, each at its own bound, as each of them alone and as all partitions."""
    r = random.Random(6)
    for size in (1, 2, 6, 7):
        groups = [sorted(r.choice([r.randint(0, 4), r.randint(0, 300)]) for _ in range(size)) for _ in range(12)]
        eps = [r.choice([0.0, 1.0, 10.0, 60.0]) for _ in groups]
        column, *found = k.full_dp_schemes(np.array(groups).T, np.array(eps), 0.9)
        for g, (x, e) in enumerate(zip(groups, eps, strict=True)):
            buckets = [b for of, *b in zip(column, *found, strict=True) if of == g]
            assert list(map(tuple, buckets)) == k.full_dp_buckets(x, e, 0.9)
            assert total(buckets) == brute_full(x, e, 0.9) and sum(b[2] for b in buckets) == size
            assert [v for lo, hi, *_ in buckets for v in x if lo <= v <= hi] == x


def test_exact_optimiser_of_groups_in_small_batches(spark):
    """Groups of many sizes, cut by the batches in which they reach the optimiser."""
    from boundsketch.operators import partition, profile
    from boundsketch.spec import ErrorTarget

    r = random.Random(8)
    groups = {(f"g{i}", i % 3): sorted(float(r.choice([r.randint(0, 5), r.randint(0, 300)])) for _ in range(r.choice([1, 4, 9, 9, 9, 23]))) for i in range(60)}
    df = spark.createDataFrame([(*key, v) for key, x in groups.items() for v in x], "a string, b int, v double")
    t = profile.with_target(profile.groups(df, ["a", "b"], "v"), ErrorTarget(abs=10.0))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = partition.full_dp(df, ["a", "b"], "v", t, 0.95).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    for key, x in groups.items():
        found = sorted((b["lo"], b["hi"], b["population"], b["n_target"], b["eps"]) for b in got if (b["a"], b["b"]) == key)
        assert found == k.full_dp_buckets(x, 10.0, 0.95)


def test_error_curve_falls():
    error, _ = k.full_dp(sorted(random.Random(3).randint(0, 50) for _ in range(25)), 0.95)
    assert all(a >= b - 1e-9 for a, b in itertools.pairwise(error[25, 1:]))
    assert error[25, 25] == 0


@pytest.mark.parametrize("rule", ["strict", "cost"])
def test_feeding_in_pieces_changes_nothing(rule):
    for x, eps, delta in cases(40, 60, seed=4):
        u, c = folded(x)
        s, out = k.Scan(eps, delta, rule), []
        for at in range(0, len(u), 3):
            out += s.feed(u[at : at + 3], c[at : at + 3])
        assert [tuple(map(float, b)) for b in out + s.close()] == [tuple(map(float, b)) for b in k.scan(u, c, eps, delta, rule)]


def test_folded_ties_equal_single_rows():
    for x, eps, delta in cases(60, 40, seed=5):
        single = k.scan(np.array(x, float), np.ones(len(x), int), eps, delta, "cost")
        assert [tuple(map(float, b)) for b in k.scan(*folded(x), eps, delta, "cost")] == [tuple(map(float, b)) for b in single]


def test_zipf_confidence_sizes():
    x, c = (np.array(v) for v in zip(*zipf.values(1.5, 1000), strict=True))
    assert c.sum() == 10_000
    eps = 0.05 * (x * c).sum() / c.sum()
    sizes = [(need(int(x[-1] - x[0]), 10_000, eps, d), total(k.scan(x, c, eps, d, "cost")), total(k.scan(x, c, eps, d))) for d in (0.5, 0.95)]
    assert sizes == [(1101, 189, 33), (2928, 244, 50)]


def test_planner_is_feasible_and_near_the_optimum():
    r = random.Random(7)
    ours = best = 0
    for _ in range(150):
        buckets = [m.PlanBucket(i, r.choice([0.0, 5.0, 20.0]), r.choice([0.0, 2.0, 4.0]), live := r.randint(1, 40), kept := r.randint(0, min(live, 6)), r.randint(0, min(6, live - kept))) for i in range(3)]
        eps = r.choice([2.0, 4.0, 8.0])
        want, got, greedy = (m.plan_group(buckets, eps, 0.9, how) for how in ("enumerate", "population", "marginal"))
        assert (got is None) == (want is None) == (greedy is None)
        if want is not None:
            kk = math.sqrt(log_term(0.9) / 2)
            for plan in (got, greedy):
                assert all(0 <= a <= b.fresh for a, b in zip(plan, buckets, strict=True))
                assert sum(m._load(b, a, kk) for b, a in zip(buckets, plan, strict=True)) <= eps * sum(b.live for b in buckets) * (1 + 1e-9)
            ours, best = ours + sum(got), best + sum(want)
    assert best <= ours <= 1.25 * best


def test_empty_bucket_without_new_rows_means_rebuild():
    assert m.plan_group([m.PlanBucket(1, 3.0, 2.0, 5, 0, 0)], 10.0, 0.95) is None
    assert m.plan_group([m.PlanBucket(1, 3.0, 2.0, 5, 0, 2)], 10.0, 0.95) == [1]


def quadratic_dp(x, mult, eps, delta):
    """Every start for every end; of equal totals the earliest start."""
    log, before = k.log_term(delta), np.concatenate(([0], np.cumsum(mult)))
    best, start = np.zeros(len(x) + 1, np.int64), np.zeros(len(x) + 1, np.int64)
    for i in range(1, len(x) + 1):
        width, rows = x[i - 1] - x[:i], before[i] - before[:i]
        h = np.ceil(width * width * log / (2 * eps * eps)) if eps else np.where(width > 0, np.inf, 0)
        total = best[:i] + np.clip(np.minimum(h, rows), 1, None).astype(np.int64)
        best[i], start[i] = total.min(), total.argmin()
    cuts, i = [], len(x)
    while i:
        cuts.append((float(x[start[i]]), float(x[i - 1])))
        i = int(start[i])
    return cuts[::-1], int(best[-1])


def test_equal_bound_optimum_meets_the_starts_that_matter():
    rng = np.random.default_rng(5)
    for trial in range(120):
        values = rng.integers(0, 400, rng.integers(1, 120)) if trial % 2 else np.round(rng.exponential(50, rng.integers(1, 120)) ** 1.5, 2)
        x, mult = np.unique(values.astype(float), return_counts=True)
        for eps in (0.0, 0.7, 5.0, 40.0):
            found = k.equal_bound_dp(x, mult, eps, 0.95, few=0)
            assert found == k.equal_bound_dp(x, mult, eps, 0.95)
            cuts, least = quadratic_dp(x, mult, eps, 0.95)
            assert [b[:2] for b in found] == cuts and total(found) == least and sum(b[2] for b in found) == len(values)


def test_equal_bound_optimum_of_many_values(spark):
    """More distinct values than the optimiser took before."""
    from boundsketch.operators import partition, profile
    from boundsketch.spec import ErrorTarget
    from pyspark.sql import functions as F

    df = spark.range(6000).select(F.lit("a").alias("g"), (F.col("id") * F.col("id")).alias("v"))
    t = profile.with_target(profile.groups(df, ["g"], "v"), ErrorTarget(rel=0.05))
    found = partition.equal_bound_dp(df, ["g"], "v", t, 0.95).agg(F.sum("population").alias("n"), F.sum("n_target").alias("m")).first()
    strict = partition.linear_scan(df, ["g"], "v", t, 0.95, impl="gap").agg(F.sum("n_target").alias("m")).first()
    assert (found["n"], found["m"]) == (6000, strict["m"])
