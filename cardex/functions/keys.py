"""Column functions on descriptor vectors: rearrangement, keys, distances. All stay inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def rearrange(v: Column | str, p: list[int]) -> Column:
    """Components of ``v`` in the order of the priority vector, as one generated expression.

    (A lambda over ``p`` would have ``v`` worked out anew for each component where ``v`` is itself computed.)
    """
    v = F.col(v) if isinstance(v, str) else v
    return F.array(*[v[int(d)] for d in p])


def primary(vp: Column | str) -> Column:
    return F.get(vp if isinstance(vp, Column) else F.col(vp), F.lit(0))


def segment(vp: Column | str, r: int = 1) -> Column:
    """The first ``r`` components: the unit of storage and of work."""
    return F.slice(vp if isinstance(vp, Column) else F.col(vp), 1, r)


def binary_key(vp: Column | str) -> Column:
    """Bytes that sort like the integer vector itself (each component shifted to unsigned, big-endian)."""
    vp = vp if isinstance(vp, Column) else F.col(vp)
    return F.unhex(F.array_join(F.transform(vp, lambda x: F.lpad(F.hex(x.cast("long") + F.lit(1 << 31)), 8, "0")), ""))


def _summed(a: Column, b: Column, term) -> Column:
    return F.aggregate(F.zip_with(a, b, term), F.lit(0).cast("long"), lambda total, x: total + x)


def distance(a: Column, b: Column, metric: str = "l2") -> Column:
    """``l2``: squared Euclid, exact on integers; ``l1``; ``cosine``: one less the cosine, a double."""
    long = lambda x: x.cast("long")
    if metric == "l2":
        return _summed(a, b, lambda x, y: (long(x) - long(y)) * (long(x) - long(y)))
    if metric == "l1":
        return _summed(a, b, lambda x, y: F.abs(long(x) - long(y)))
    if metric == "cosine":
        dot = _summed(a, b, lambda x, y: long(x) * long(y)).cast("double")
        norm = lambda v: F.sqrt(_summed(v, v, lambda x, y: long(x) * long(y)).cast("double"))
        return F.lit(1.0) - F.try_divide(dot, norm(a) * norm(b))
    raise ValueError(f"no metric {metric}")
