"""What a user asks for: error target, keys, value, predicate."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

from .functions.hoeffding import log_term

RULES = ("strict", "cost", "printed", "uniform", "equal_width", "equal_dp", "full_dp")


@dataclass(frozen=True)
class ErrorTarget:
    """An absolute error, or one relative to the absolute mean of each group, at a confidence.

    ``by`` names a key column that holds each group's own relative error.
    """

    rel: float | None = None
    abs: float | None = None
    delta: float = 0.95
    by: str | None = None

    def __post_init__(self):
        log_term(self.delta)
        if [self.rel, self.abs, self.by].count(None) != 2:
            raise ValueError("give either rel, abs or by")
        if self.by is None and (self.rel if self.abs is None else self.abs) <= 0:
            raise ValueError("the error must be positive")

    def column(self, mean: Column) -> Column:
        """The absolute error of a group; a relative target of a group whose mean is 0 is refused."""
        if self.abs is not None:
            return F.lit(float(self.abs))
        rel = F.col(self.by).cast("double") if self.by else F.lit(float(self.rel))
        return F.when(mean == 0, F.raise_error(F.lit("a relative error target needs a mean other than 0"))).otherwise(rel * F.abs(mean))


@dataclass(frozen=True)
class SketchSpec:
    """Keys, value column, row id and how to partition and sample."""

    keys: Sequence[str]
    value: str
    row_id: Sequence[str]
    target: ErrorTarget
    rule: str = "strict"
    impl: str = "arrow"
    fpc: bool = False
    rank_fn: str = "xxhash64"
    seed: int = 7
    predicate: str | None = None
    options: dict = field(default_factory=dict)

    def __post_init__(self):
        if self.rule not in RULES:
            raise ValueError(f"unknown rule {self.rule}")
        if self.rule == "printed":
            raise ValueError("the printed rule samples everything; it is for the ablation only")
