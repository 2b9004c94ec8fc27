"""Vector arithmetic as Column expressions: no Python at run time."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _fold(a, b, f) -> Column:
    return F.aggregate(F.zip_with(a, b, f), F.lit(0.0), lambda s, x: s + x)


def dist2(a, b) -> Column:
    return _fold(a, b, lambda x, y: (x - y) * (x - y))


def dot(a, b) -> Column:
    return _fold(a, b, lambda x, y: x * y)


def norm2(a) -> Column:
    return F.aggregate(a, F.lit(0.0), lambda s, x: s + x * x)


def vec_add(a, b) -> Column:
    return F.zip_with(a, b, lambda x, y: x + y)


def vec_sub(a, b) -> Column:
    return F.zip_with(a, b, lambda x, y: x - y)


def vec_scale(a, c) -> Column:
    return F.transform(a, lambda x: x * c)


def clip(a, lo: float, hi: float) -> Column:
    return F.transform(a, lambda x: F.greatest(F.lit(lo), F.least(F.lit(hi), x)))


def smooth_circular(a, w: int, n: int) -> Column:
    """Centred moving mean over w + 1 entries, indices modulo n."""
    if w % 2:
        raise ValueError("the window is w + 1 entries around each; w is even")
    near = F.sequence(F.lit(-(w // 2)), F.lit(w // 2))
    at = lambda j: F.aggregate(F.transform(near, lambda o: F.element_at(a, (F.pmod(j + o, F.lit(n)) + 1).cast("int"))), F.lit(0.0), lambda s, x: s + x) / (w + 1)
    return F.transform(F.sequence(F.lit(0), F.lit(n - 1)), at)
