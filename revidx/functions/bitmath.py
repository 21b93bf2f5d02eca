"""Code-length formulas as Column expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

_EXACT = 256


def log2_factorial(n: Column) -> Column:
    """log2(n!): running sums below 256, Stirling's series from there on."""
    sums, table = 0.0, [0.0]
    for i in range(1, _EXACT):
        sums += math.log2(i)
        table.append(sums)
    x = n.cast("double")
    series = x * F.log(x) - x + 0.5 * F.log(2 * math.pi * x) + 1 / (12 * x) - 1 / (360 * x * x * x) + 1 / (1260 * x * x * x * x * x)
    return F.when(n < _EXACT, F.get(F.array(*map(F.lit, table)), n.cast("int"))).otherwise(series / math.log(2))


def log2_binomial(n: Column, k: Column) -> Column:
    """log2 C(n, k); 0 at the ends."""
    return F.when((k <= 0) | (k >= n), F.lit(0.0)).otherwise(log2_factorial(n) - log2_factorial(k) - log2_factorial(n - k))


def entropy_bits(n: Column, k: Column) -> Column:
    """Bits for n independent events of which k happen, each coded at its share; 0 at the ends."""
    x, y = n.cast("double"), k.cast("double")
    return F.when((k <= 0) | (k >= n), F.lit(0.0)).otherwise(y * F.log2(x / y) + (x - y) * F.log2(x / (x - y)))
