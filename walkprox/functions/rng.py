"""Reproducible random numbers as column expressions: a task that runs again draws the same."""

from __future__ import annotations

import hashlib
import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def u01(seed: int, *keys: Column, mode: str = "portable") -> Column:
    """Uniform number in [0, 1) from a seed and any key columns.

    ``portable`` takes 32 bits of an MD5 digest, which other engines can repeat; ``fast`` takes a 53-bit xxHash64.
    """
    if mode == "fast":
        return F.shiftrightunsigned(F.xxhash64(F.lit(seed), *keys), 11) / F.lit(float(1 << 53))
    digest = F.md5(F.concat_ws(":", F.lit(str(seed)), *[k.cast("string") for k in keys]).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)


def draw_length(u: Column, c: float) -> Column:
    """Geometric length with P(a) = (1 - c) c^a, from a uniform number in [0, 1)."""
    return F.floor(F.log(F.lit(1.0) - u) / F.lit(math.log(c))).cast("long")


def digest(seed: int, *keys) -> float:
    """The portable number of ``u01``, in plain Python."""
    return int(hashlib.md5(":".join(map(str, (seed, *keys))).encode()).hexdigest()[:8], 16) / 4294967296.0
