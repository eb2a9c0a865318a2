"""The base cells behind each stored cell, as a predicate over pairs of cells. This is the
definition of every layout, and what small cubes are tested against: the join has no equi
key but the blocks that both cells lie in, so it is no way to build a large one."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.decompose import level_of, parent_of
from ..spec import CubeSpec

#: Pairs of cells beyond which the definition isn't run.
MOST_PAIRS = 1 << 31


def _all(conds) -> Column:
    return reduce(lambda a, b: a & b, conds, F.lit(True))


def region_of(layout: str, spec: CubeSpec, boxes: tuple[int, ...] | None = None, face: int | None = None) -> Column:
    """Whether base cell z1..zn is summed by stored cell x1..xn. `face` is that of an
    overlay entry: 0 for the anchor, j for axis j."""
    x = [F.col(c) for c in spec.axes]
    z = [F.col(f"z{i + 1}") for i in range(spec.n)]
    before = _all(b <= a for a, b in zip(x, z))
    if layout == "base":
        return _all(a == b for a, b in zip(x, z))
    if layout == "prefix":
        return before
    if layout in ("rect", "band"):
        up, root = parent_of(spec), level_of(spec) == spec.height
        if layout == "rect":
            return before & F.when(root, _all(a == b for a, b in zip(x, z))).otherwise(_all(b >= p for p, b in zip(up, z)))
        return before & (root | ~F.coalesce(_all(b <= p for p, b in zip(up, z)), F.lit(False)))
    start = [a - a % b for a, b in zip(x, boxes)]
    inside = _all(b >= s for s, b in zip(start, z))
    if layout == "local":
        return before & inside
    if layout == "border":
        return before & ~inside
    if layout != "overlay":
        raise ValueError(layout)

    def part(j: int, at: list[Column]) -> Column:
        return _all(z[i].between(start[i], at[i]) if i < j else z[i] < start[i] if i == j else z[i] <= at[i] for i in range(spec.n))

    if face == 0:
        return reduce(lambda a, b: a | b, [part(j, start) for j in range(spec.n)])
    return part(face - 1, x) & ~part(face - 1, start)


def mapped_region(layout: str, cells: DataFrame, grid: DataFrame, spec: CubeSpec, boxes: tuple[int, ...] | None = None, face: int | None = None) -> DataFrame:
    """x1..xn of each stored cell with z1..zn of every base cell that it sums."""
    if spec.cells**2 > MOST_PAIRS:
        raise ValueError("regions are listed for small cubes only")
    inner = grid.select(*[F.col(x).alias(f"z{i + 1}") for i, x in enumerate(spec.axes)])
    return cells.select(*spec.axes).join(inner, region_of(layout, spec, boxes, face))
