"""User-defined functions: bucket search, a grouped mean with its standard error, and scheme cells as a table function."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf


def bucket_search(lo: Sequence[float], hi: Sequence[float]):
    """A vectorised function from values to the position (from 1) of their bucket in one sorted bucket list; null outside."""
    starts, ends = np.asarray(lo, float), np.asarray(hi, float)

    def search(x: pd.Series) -> pd.Series:
        at = np.searchsorted(starts, x.to_numpy(float), side="right") - 1
        inside = (at >= 0) & (x.to_numpy(float) <= ends[np.maximum(at, 0)])
        return pd.Series(np.where(inside, at + 1, np.nan)).astype("Int64")

    search.__annotations__ = {"x": pd.Series, "return": pd.Series}
    return F.pandas_udf(search, "long")


def bootstrap_error(replicates: int = 100, seed: int = 5):
    """A grouped aggregate: the bootstrap standard error of the mean. The group must fit in a task; meant for samples."""

    def error(x: pd.Series) -> float:
        v = np.sort(x.to_numpy(float))
        if not len(v):
            return float("nan")
        picks = np.random.default_rng(seed).integers(0, len(v), (replicates, len(v)))
        return float(v[picks].mean(axis=1).std(ddof=1))

    error.__annotations__ = {"x": pd.Series, "return": float}
    return F.pandas_udf(error, "double")


@udtf(returnType="bucket_id int, cell bigint")
class ExplodeScheme:
    """The cells of width w that a bucket [lo, hi] touches."""

    def eval(self, bucket_id: int, lo: float, hi: float, w: float):
        for cell in range(int(lo // w), int(hi // w) + 1):
            yield bucket_id, cell
