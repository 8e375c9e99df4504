"""Column expressions of the engine: sampling hash, estimators, classification."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def unit_hash(sid: Column, seed: int = 42, kind: str = "xxhash64") -> Column:
    """A value in [0, 1) fixed by seed and id. ``md5`` can be recomputed by other engines; ``xxhash64`` is fast."""
    if kind == "md5":
        text = F.md5(F.concat(F.lit(f"{seed}|"), sid.cast("string")))
        return F.conv(F.substring(text, 1, 13), 16, 10).cast("long") / F.lit(float(1 << 52))
    if kind == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(F.lit(seed), sid), 11) / F.lit(float(1 << 53))
    raise ValueError(f"unknown hash {kind}")


def sample_bucket(u: Column, deepest: int = 24) -> Column:
    """Geometric partition of the unit interval: u <= x lies in buckets >= floor(-log2 x)."""
    return F.least(F.lit(deepest), F.when(u <= 0, F.lit(deepest)).otherwise(F.floor(-F.log2(u)))).cast("int")


def kmv(k: Column, u: Column) -> Column:
    """(k - 1) / u with the conventions for no and one hit."""
    return F.when(k <= 1, k.cast("double")).otherwise((k - 1) / u)


def scaled(k: Column, x: float) -> Column:
    """k / x, an estimator of lower variance (an extension)."""
    return k / F.lit(float(x))


def verdict(k: Column, prune: int, accept: int) -> Column:
    return F.when(k <= prune, "pruned").when(k >= accept, "accepted").otherwise("undecided")
