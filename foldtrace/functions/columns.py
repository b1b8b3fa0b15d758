"""Column builders: exponential bins and sizes, all inside code generation."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

#: The bin of values that have no logarithm.
NO_BIN = -1_000_000


def bin_encode(value: Column, eps: float | Column) -> Column:
    """The smallest b with (1 + eps) ** b >= value. The guard keeps exact powers in their own bin."""
    base = F.log1p(eps) if isinstance(eps, Column) else F.lit(math.log1p(eps))
    return F.when(value > 0, F.ceil(F.log(value) / base - 1e-9).cast("int")).otherwise(F.lit(NO_BIN))


def bin_decode(b: Column, eps: float | Column) -> Column:
    base = (F.lit(1.0) + eps) if isinstance(eps, Column) else F.lit(1 + eps)
    return F.when(b == NO_BIN, F.lit(0.0)).otherwise(F.pow(base, b.cast("double")))


def varint_len(value: Column) -> Column:
    """Bytes of a number from 0 in 7-bit groups."""
    return F.greatest(F.lit(1), F.ceil((F.length(F.bin(value))) / 7)).cast("int")
