"""Uniform numbers from keys, the same in any order, partitioning or run."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = 1 << 32


def uniform32(tie: Column, seed: int, fast: bool = False) -> Column:
    """An integer in [0, 2^32). By default from md5 of "seed:tie", which any SQL engine can repeat; ``fast`` uses
    xxhash64, a tenth of the work."""
    if fast:
        return F.pmod(F.xxhash64(F.lit(seed), tie), F.lit(SPAN))
    digest = F.md5(F.concat(F.lit(f"{seed}:"), tie.cast("string")).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def uniform01(seed: int):
    """A vectorised function of keys: ``uniform32`` over 2^32, the same numbers, for use outside built-in expressions."""
    import hashlib

    @F.pandas_udf("double")
    def draw(ties: pd.Series) -> pd.Series:
        return pd.Series([None if t is None else int(hashlib.md5(f"{seed}:{t}".encode()).hexdigest()[:8], 16) / SPAN for t in ties.astype(object).where(ties.notna(), None)], dtype="float64")

    return draw


def hash_key(*columns: Column) -> Column:
    """A 60-bit key of several columns, for tables without a unique one."""
    joined = F.concat_ws("|", *[c.cast("string") for c in columns])
    return F.conv(F.substring(F.md5(joined.cast("binary")), 1, 15), 16, 10).cast("long")


def threshold(p: Column) -> Column:
    """A value with uniform u is drawn if u < threshold(p); for nested rates these draws are nested too."""
    return F.floor(p * F.lit(float(SPAN))).cast("long")
