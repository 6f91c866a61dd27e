"""The sketch catalogue: registration, lookup, storage, amortised cost and input sharing."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import measures
from ..operators import sketch as sketches
from ..operators.sketch import Sketch
from ..spec import ErrorTarget, SketchSpec
from ..workloads import Workload
from .rewrite import ApproxQuery, SketchMeta, eligible


class Catalog:
    """Sketches of one application. Stored sketches are Parquet, partitioned by scheme_id."""

    def __init__(self, spark: SparkSession, folder: str | None = None):
        self.spark, self.folder = spark, folder
        self.entries: list[tuple[SketchMeta, Sketch]] = []
        self.used: dict[str, int] = {}

    def register(self, meta: SketchMeta, sketch: Sketch) -> None:
        if self.folder:
            name = f"{self.folder}/{meta.scheme_id}"
            sketches.save(sketch, name)
            held = {"meta": asdict(meta), "spec": asdict(sketch.spec), "groups": sketch.groups is not None}
            self.spark.range(1).select(F.lit(json.dumps(held)).alias("value")).write.mode("overwrite").text(f"{name}/meta")
            sketch = self.load(meta.scheme_id)[1]
        self.entries.append((meta, sketch))

    def load(self, scheme_id: str) -> tuple[SketchMeta, Sketch]:
        name = f"{self.folder}/{scheme_id}"
        held = json.loads(self.spark.read.text(f"{name}/meta").first()[0])
        meta, spec = held["meta"], held["spec"]
        meta = SketchMeta(**{**meta, "keys": tuple(meta["keys"]), "target": ErrorTarget(**meta["target"])})
        spec = SketchSpec(**{**spec, "target": ErrorTarget(**spec["target"])})
        return meta, sketches.load(self.spark, name, spec, held["groups"])

    def build(self, scheme_id: str, source: str, df: DataFrame, spec: SketchSpec, version: str = "1") -> Sketch:
        """Build, store and register a sketch with its measured cost: wall seconds, and bytes read by all scans."""
        if not self.folder:
            raise ValueError("a catalogue without a folder stores nothing")
        made, cost = measures.metered(self.spark, lambda: self._store(scheme_id, df, spec))
        meta = SketchMeta(scheme_id, source, tuple(spec.keys), spec.value, spec.predicate, spec.target, version, cost["wall_s"], cost["bytes"])
        self.register(meta, made)
        return self.entries[-1][1]

    def _store(self, scheme_id: str, df: DataFrame, spec: SketchSpec) -> Sketch:
        sketches.save(sketches.build(df, spec), f"{self.folder}/building-{scheme_id}")
        return sketches.load(self.spark, f"{self.folder}/building-{scheme_id}", spec)

    def cost(self, scheme_id: str) -> dict:
        """Seconds and bytes of the build, and per query answered from it so far."""
        meta = next(m for m, _ in self.entries if m.scheme_id == scheme_id)
        used = max(1, self.used.get(scheme_id, 0))
        return {"queries": self.used.get(scheme_id, 0), "build_s": meta.build_seconds, "build_bytes": meta.bytes_scanned, "s_per_query": meta.build_seconds / used, "bytes_per_query": meta.bytes_scanned / used}

    def lookup(self, query: ApproxQuery) -> tuple[SketchMeta, Sketch] | None:
        for meta, sketch in self.entries:
            if eligible(query, meta)[0]:
                self.used[meta.scheme_id] = self.used.get(meta.scheme_id, 0) + 1
                return meta, sketch
        return None

    def amortised_seconds(self, scheme_id: str) -> float:
        meta = next(m for m, _ in self.entries if m.scheme_id == scheme_id)
        return meta.build_seconds / max(1, self.used.get(scheme_id, 0))


def usage(spark: SparkSession, workloads: Sequence[Workload]) -> DataFrame:
    """query, table: which inputs each query reads."""
    rows = [F.struct(F.lit(w.name).alias("query"), F.lit(t).alias("input")) for w in workloads for t in w.tables]
    return spark.range(1).select(F.inline(F.array(*rows)))


def amortised(use: DataFrame, scans: int = 2) -> DataFrame:
    """input, queries, scans_per_query: two scans build a sketch, shared by the queries of its input."""
    return use.groupBy("input").agg(F.count("*").alias("queries")).withColumn("scans_per_query", F.lit(float(scans)) / F.col("queries"))


def input_sharing(use: DataFrame, thresholds: Sequence[int] = (2, 10, 20, 30)) -> DataFrame:
    """min_queries, inputs: how many inputs are read by at least so many queries."""
    per = use.groupBy("input").agg(F.countDistinct("query").alias("n"))
    steps = per.select("n", F.explode(F.array(*(F.lit(t) for t in thresholds))).alias("min_queries"))
    return steps.groupBy("min_queries").agg(F.count_if(F.col("n") >= F.col("min_queries")).alias("inputs"))
