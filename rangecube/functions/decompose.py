"""Mixed-radix hierarchy of cells as Column arithmetic; nothing is looked up."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec


def digits(value: Column, radices: tuple[int, ...]) -> Column:
    """Digits of a value, most significant first."""
    out, stride = [], 1
    for b in reversed(radices):
        out.append(F.pmod(F.floor(value / F.lit(stride)), F.lit(b)).cast("int"))
        stride *= b
    return F.array(*reversed(out))


def undigits(parts: Column, radices: tuple[int, ...]) -> Column:
    pairs = F.zip_with(parts, F.array(*map(F.lit, radices)), lambda d, b: F.struct(d.alias("d"), b.alias("b")))
    return F.aggregate(pairs, F.lit(0), lambda acc, p: acc * p["b"] + p["d"])


def _cols(spec: CubeSpec, cols=None) -> list[Column]:
    return list(cols) if cols is not None else [F.col(x) for x in spec.axes]


def anchor(spec: CubeSpec, k: int, cols=None) -> list[Column]:
    """Per axis the value with its k lowest digits set to zero."""
    return [(x - x % F.lit(s[k])).cast("int") if s[k] > 1 else x.cast("int") for x, s in zip(_cols(spec, cols), spec.strides)]


def _all(conds) -> Column:
    return reduce(lambda a, b: a & b, conds)


def level_of(spec: CubeSpec, cols=None) -> Column:
    """The largest k whose k - 1 lowest digits are zero on all axes."""
    out = None
    for k in range(spec.height, 1, -1):
        zero = _all(x % F.lit(s[k - 1]) == 0 for x, s in zip(_cols(spec, cols), spec.strides))
        out = F.when(zero, F.lit(k)) if out is None else out.when(zero, F.lit(k))
    return F.lit(1) if out is None else out.otherwise(F.lit(1))


def parent_of(spec: CubeSpec, cols=None) -> list[Column]:
    """Coordinates of the parent, null for roots. The remainder is by the stride."""
    level = level_of(spec, cols)
    out = []
    for i in range(spec.n):
        c = F.lit(None).cast("int")
        for k in range(spec.height - 1, 0, -1):
            c = F.when(level == k, anchor(spec, k, cols)[i]).otherwise(c)
        out.append(c)
    return out


def chain_of(spec: CubeSpec, cols=None) -> Column:
    """The cell and its ancestors: the different anchors of ranks 0 .. height - 1."""
    rows = [F.struct(*[a.alias(x) for a, x in zip(anchor(spec, k, cols), spec.axes)]) for k in range(spec.height)]
    return F.array_distinct(F.array(*rows))


def reach_of(spec: CubeSpec, cols=None) -> list[Column]:
    """Coordinates of the largest descendant, clipped to the grid."""
    level = level_of(spec, cols)
    out = []
    for x, s, d in zip(_cols(spec, cols), spec.strides, spec.sizes):
        span = F.lit(s[0])
        for k in range(2, spec.height + 1):
            span = F.when(level == k, F.lit(s[k - 1])).otherwise(span)
        out.append(F.least(x + span - 1, F.lit(d - 1)).cast("int"))
    return out


def block_of(spec: CubeSpec, k: int, cols=None) -> list[Column]:
    """Number of the rank-k block along each axis."""
    return [F.floor(x / F.lit(s[k - 1])).cast("int") for x, s in zip(_cols(spec, cols), spec.strides)]


def children(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """p1..pn, x1..xn: each cell that isn't a root under its parent."""
    p = [f"p{i + 1}" for i in range(spec.n)]
    return cells.select(*[c.alias(y) for c, y in zip(parent_of(spec), p)], *spec.axes).where(F.col("p1").isNotNull())


def members(cells: DataFrame, spec: CubeSpec, k: int) -> DataFrame:
    """b1..bn, x1..xn: each cell under the number of its rank-k block."""
    return cells.select(*[c.alias(f"b{i + 1}") for i, c in enumerate(block_of(spec, k))], *spec.axes)
