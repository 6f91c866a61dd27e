"""Permanent random ranks of rows: repeatable under task retry, mergeable, alike in every scheme that shares a seed."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F


def rank_key(row_id: Sequence[str] | str, seed: int = 7, fn: str = "xxhash64") -> Column:
    """A string (md5) or long (xxhash64) rank of a row id. md5 is the same in other engines."""
    ids = [row_id] if isinstance(row_id, str) else list(row_id)
    text = F.concat_ws("|", F.lit(str(seed)), *(F.col(c).cast("string") for c in ids))
    if fn == "md5":
        return F.md5(text)
    if fn == "xxhash64":
        return F.xxhash64(text)
    raise ValueError(f"unknown rank function {fn}")


def share_of(rank: Column, fn: str = "xxhash64") -> Column:
    """A rank as a number in [0, 1] that never falls as ranks rise."""
    if fn == "md5":
        return F.conv(F.substring(rank, 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    return rank.cast("double") / F.lit(2.0**64) + 0.5


def unit(row_id: Sequence[str] | str, seed: int = 7) -> Column:
    """A uniform number in [0, 1) from the first 32 bits of the md5 rank."""
    return F.conv(F.substring(rank_key(row_id, seed, "md5"), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
