"""The experiments over volumes, error bounds and windows; prints their tables. Usage: experiments.py [volume|bounds|windows|costs|made]..."""

from __future__ import annotations

import sys
import time
from pathlib import Path

from bench import session
from boundsketch import zipf
from boundsketch.operators import measures
from boundsketch.queries import window_queries
from boundsketch.queries import workload_queries as wq
from boundsketch.spec import ErrorTarget
from boundsketch.workloads import BY_NAME
from pyspark.sql import functions as F

DATA = Path("/root/testdata")


def volume(spark) -> None:
    """Sample sizes and build time against the volume."""
    print("| query | sf | rows | uniform | strict | cost | uniform/strict | strict build s |")
    for name in ("q01", "q03", "q04", "q06", "q09"):
        for sf in ("sf0.001", "sf0.01", "sf0.1"):
            w = BY_NAME[name]
            rows = w.rows(spark, str(DATA / sf))
            r = measures.sizes(rows, w.keys, "v", wq.FIVE).agg(*(F.sum(c).alias(c) for c in ("rows", "uniform", "strict", "cost"))).first()
            t = measures.timed(spark, lambda: wq.sketch.build(rows, wq.spec_of(w)).rows)  # noqa: B023
            print(f"| {name} | {sf} | {r['rows']} | {r['uniform']} | {r['strict']} | {r['cost']} | {r['uniform'] / r['strict']:.1f} | {t['wall_s']:.1f} |", flush=True)


def bounds(spark) -> None:
    """Sample sizes against the error bound."""
    print("| query | error | uniform | strict | cost |")
    for name in ("q01", "q06", "q09"):
        w = BY_NAME[name]
        for rel in wq.BOUNDS:
            r = measures.sizes(w.rows(spark, str(DATA / "sf0.1")), w.keys, "v", ErrorTarget(rel=rel)).agg(*(F.sum(c).alias(c) for c in ("uniform", "strict", "cost"))).first()
            print(f"| {name} | {rel:.0%} | {r['uniform']} | {r['strict']} | {r['cost']} |", flush=True)


def windows(spark, sf: str = "sf0.01") -> None:
    """Maintained against rebuilt sizes over all steps of the week."""
    print("| window | step | split | error | steps | steps with a rebuild | rebuilt groups | worst ratio | mean ratio |")
    for hours, step, bounds in ((48, 3, wq.BOUNDS), (48, 12, ("0.15",)), (72, 12, ("0.15",)), (96, 12, ("0.15",))):
        r = window_queries.sliding_run(spark, str(DATA / sf), hours, step, tuple(map(str, bounds)) if step == 12 else window_queries.BOUNDS).toPandas()
        for (split, rel), g in r.groupby(["split", "rel"]):
            print(f"| {hours} h | {step} h | {split} | {float(rel):.0%} | {len(g)} | {(g.rebuilt_groups > 0).sum()} | {g.rebuilt_groups.sum()} | {g.ratio.max():.2f} | {g.ratio.mean():.2f} |", flush=True)


def costs(spark, sf: str = "sf0.1") -> None:
    """Machine time, response and start-up over volumes and error bounds."""
    for name in ("e08_machine_time_by_volume", "e10_machine_time_by_bound", "c12_build_cost"):
        print(window_queries.QUERIES[name](spark, str(DATA / sf)).toPandas().round(3).to_string(), flush=True)


def made(spark) -> None:
    """Response and machine time over made tables that are large enough to outlast the start-up: Zipf 1.5, five groups, error 5 %."""
    print("| range | rows | uniform rows | stratified rows | uniform s | stratified s | response ratio | machine ratio | start-up share, uniform |")
    for value_range, rows in ((100_000, 1_000_000), (100_000, 10_000_000), (1_000_000, 10_000_000), (1_000_000, 50_000_000)):
        table = zipf.large(spark, 1.5, value_range, rows)
        s = measures.sizes(table, ["g"], "v", wq.FIVE, ("uniform", "strict")).agg(F.sum("uniform").alias("u"), F.sum("strict").alias("s")).first()
        r = window_queries.measured(spark, table, ["g"])
        print(f"| {value_range} | {rows} | {s['u']} | {s['s']} | {r['uniform_wall_s']:.3f} | {r['strict_wall_s']:.3f} | {r['response_ratio']:.2f} | {r['machine_ratio']:.3f} | {r['uniform_startup_share']:.2f} |", flush=True)


if __name__ == "__main__":
    spark = session()
    for name in sys.argv[1:] or ("volume", "bounds", "windows", "costs", "made"):
        began = time.time()
        globals()[name](spark)
        print(f"{name}: {time.time() - began:.0f} s")
