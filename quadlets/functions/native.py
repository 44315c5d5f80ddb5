"""Column functions: all native expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from quadlets.schemas import PAIRS


def graphlet_type(mask: Column) -> Column:
    """Type of a 6-bit edge mask over a sorted vertex set (pairs 01 02 03 12 13 23); null if not connected."""
    degree = [sum((F.shiftright(mask, k).bitwiseAND(F.lit(1)) for k, p in enumerate(PAIRS) if v in p), start=F.lit(0)) for v in range(4)]
    m = sum((F.shiftright(mask, k).bitwiseAND(F.lit(1)) for k in range(6)), start=F.lit(0))
    top, low = F.greatest(*degree), F.least(*degree)
    return (
        F.when(low == 0, None).when(m == 6, "k4").when(m == 5, "diamond").when((m == 4) & (top == 3), "tailed")
        .when(m == 4, "square").when((m == 3) & (top == 3), "star").when((m == 3) & (top == 2), "path")
    )


def eta(deg: Column, id_: Column) -> Column:
    """The total order's key; structs compare field by field."""
    return F.struct(deg.cast("long").alias("deg"), id_.cast("long").alias("id"))


def as_vertex_set(*columns: str) -> Column:
    return F.array_sort(F.array(*columns))


def binom(n: Column, k: int) -> Column:
    """C(n, k) for small k in exact decimals, so that counts of quadrillions do not overflow."""
    out = F.lit(1).cast("decimal(38,0)")
    for i in range(k):
        out = (out * (n - i).cast("decimal(18,0)")).cast("decimal(38,0)")
    f = 1
    for i in range(2, k + 1):
        f *= i
    return F.when(n < k, F.lit(0).cast("decimal(38,0)")).otherwise(F.floor(out / f).cast("decimal(38,0)"))


def log_prob(p: Column) -> Column:
    return F.ln(p)


def exclusive_nbrs(a: Column, b: Column) -> Column:
    return F.array_except(a, b)
