"""Lower bounds on remaining cost: Column builders and their NumPy twins.

Modes: ``symmetric`` (absolute difference; for graphs whose arcs go both ways at one cost),
``to_ref`` (one-sided, right for any graph), ``two_sided`` (also uses distances from references).
A null distance is unreachable, that is infinite.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, functions as F

_INF = float("inf")


def zero() -> Column:
    return F.lit(0.0)


def euclid(x1, y1, x2, y2) -> Column:
    return F.hypot(F.col(x1) - F.col(x2), F.col(y1) - F.col(y2))


def single(fu: Column, fv: Column, mode: str = "to_ref") -> Column:
    """Bound from one reference: difference of the distances to it."""
    u, v = F.coalesce(fu.cast("double"), F.lit(_INF)), F.coalesce(fv.cast("double"), F.lit(_INF))
    gap = F.when(v == _INF, F.lit(0.0)).otherwise(F.greatest(F.lit(0.0), u - v))
    if mode == "to_ref":
        return gap
    return F.when((u == _INF) & (v == _INF), F.lit(0.0)).otherwise(F.abs(u - v))


def embedded(fu: Column, fv: Column, mode: str = "to_ref") -> Column:
    """Greatest single-reference bound over two vectors of distances."""
    return F.array_max(F.zip_with(fu, fv, lambda a, b: single(a, b, mode)))


def wide(u: str, v: str, k: int, mode: str = "to_ref") -> Column:
    """The same over columns u0..u{k-1} and v0.., which stays inside generated code."""
    parts = [single(F.col(f"{u}{i}"), F.col(f"{v}{i}"), mode) for i in range(k)]
    return parts[0] if k == 1 else F.greatest(*parts)


def sparse(fu: Column, fv: Column, mode: str = "to_ref") -> Column:
    """The embedded bound where both ends have a vector, else zero."""
    return F.coalesce(F.when(fu.isNotNull() & fv.isNotNull(), embedded(fu, fv, mode)), F.lit(0.0))


def inherit(f_parent: Column, g: Column, h: Column) -> Column:
    return F.greatest(f_parent, g, g + h)


def neighbour_interval(f: Column, w: Column) -> Column:
    """Per reference, the interval a neighbour's distance lies in, given the arc's cost."""
    return F.transform(f, lambda x: F.struct(F.greatest(F.lit(0.0), x - w).alias("low"), (x + w).alias("high")))


def gaps(fu: np.ndarray, fv: np.ndarray, mode: str) -> np.ndarray:
    """Greatest bound over the last axis; inf - inf counts as no information."""
    with np.errstate(invalid="ignore"):
        d = np.abs(fu - fv) if mode == "symmetric" else np.maximum(0.0, fu - fv)
    return np.nan_to_num(d, nan=0.0, posinf=_INF).max(axis=-1)
