"""Changes of single cells: which stored cells they touch, and applying batches."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.decompose import anchor, level_of
from ..plans import costs
from ..spec import CubeSpec
from .layouts import build, densify


def us(spec: CubeSpec) -> list[str]:
    return [f"u{i + 1}" for i in range(spec.n)]


def _spread(updates: DataFrame, spec: CubeSpec, ranges) -> DataFrame:
    """A row for each cell of the product of the axes' (from, to, step) sequences."""
    df = updates
    for i, x in enumerate(spec.axes):
        a, b, step = ranges(i)
        # an empty sequence where the first multiple lies beyond the end
        seq = F.when(a <= b, F.sequence(a.cast("int"), b.cast("int"), F.lit(step))).otherwise(F.array().cast("array<int>"))
        df = df.withColumn(x, F.explode(seq))
    return df


def affected_prefix(updates: DataFrame, spec: CubeSpec) -> DataFrame:
    return _spread(updates, spec, lambda i: (F.col(f"u{i + 1}"), F.lit(spec.sizes[i] - 1), 1))


def affected_rect(updates: DataFrame, spec: CubeSpec) -> DataFrame:
    """For each level the cells whose parent precedes the changed cell and which it
    precedes: multiples of the level's stride in what is left of the block."""
    u = [F.col(c) for c in us(spec)]
    root = level_of(spec, u) == spec.height
    parts = [updates.where(root).select("*", *[F.col(c).alias(x) for c, x in zip(us(spec), spec.axes)])]
    for k in range(1, spec.height):
        base = anchor(spec, k, u)

        def ranges(i, k=k, base=base):
            s = spec.strides[i]
            return F.ceil(u[i] / F.lit(s[k - 1])) * s[k - 1], F.least(base[i] + s[k] - 1, F.lit(spec.sizes[i] - 1)), s[k - 1]

        cells = _spread(updates, spec, ranges)
        parts.append(cells.where(reduce(lambda a, b: a | b, [F.col(x) != a for x, a in zip(spec.axes, base)])))
    return reduce(DataFrame.unionByName, parts)


def affected_band(updates: DataFrame, spec: CubeSpec) -> DataFrame:
    """For each level the cells that the changed one precedes while it doesn't precede
    their parent; of the roots all that it precedes."""
    u, m = [F.col(c) for c in us(spec)], spec.height
    parts = []
    for k in range(1, m + 1):

        def ranges(i, k=k):
            s = spec.strides[i][k - 1]
            return F.ceil(u[i] / F.lit(s)) * s, F.lit(spec.sizes[i] - 1), s

        cells = _spread(updates, spec, ranges).where(level_of(spec) == k)
        if k < m:
            above = reduce(lambda a, b: a & b, [a >= c for a, c in zip(anchor(spec, k), u)])
            cells = cells.where(~above)
        parts.append(cells)
    return reduce(DataFrame.unionByName, parts)


def touched_band(spec: CubeSpec) -> Column:
    """How many cells of the bands a change of u1..un touches, in closed form: all that it
    precedes, less those of each level whose parent it precedes as well."""
    n, d = range(spec.n), spec.sizes
    times = lambda xs: "(" + " * ".join(xs) + ")"
    out = times(f"({d[i]} - cast(u{i + 1} as bigint))" for i in n)
    for k in range(1, spec.height):
        low, high = ([x[j] for x in spec.strides] for j in (k - 1, k))
        # what the axis has from the first anchor on that the change precedes
        left = [f"greatest({d[i]} - (u{i + 1} + {high[i] - 1}) div {high[i]} * {high[i]}, 0)" for i in n]
        held = lambda step: times(f"(({left[i]} + {step[i] - 1}) div {step[i]})" for i in n)
        out += f" - {held(low)} + {held(high)}"
    return F.expr(out)


def affected_band_descent(updates: DataFrame, spec: CubeSpec) -> DataFrame:
    """The same by descent from the roots, skipping trees whose reach the change doesn't
    precede and stopping below a changed cell; a step for each level, narrow."""
    u, m = [F.col(c) for c in us(spec)], spec.height
    le = lambda a, b: reduce(lambda p, q: p & q, [x <= y for x, y in zip(a, b)])
    done = []

    def roots(i):
        s = spec.strides[i][m - 1]
        return F.floor(u[i] / F.lit(s)) * s, F.lit(spec.sizes[i] - 1), s

    open_ = _spread(updates, spec, roots).withColumn("top", F.lit(m))
    for k in range(m, 0, -1):
        here = [F.col(x) for x in spec.axes]
        hit = le(u, here)
        done.append(open_.where(hit).select(*updates.columns, *spec.axes))
        open_ = open_.where(~hit)
        if k > 1:  # the smallest cells of the next rank's blocks within each block
            grown = open_
            for i, x in enumerate(spec.axes):
                s = spec.strides[i]
                end = F.least(F.col(x) + s[k - 1] - 1, F.lit(spec.sizes[i] - 1))
                grown = grown.withColumn(x, F.explode(F.sequence(F.col(x), end.cast("int"), F.lit(s[k - 2]))))
            reach = [F.least(F.col(x) + s[k - 2] - 1, F.lit(d - 1)) for x, s, d in zip(spec.axes, spec.strides, spec.sizes)]
            open_ = grown.where(le(u, reach))
    return reduce(DataFrame.unionByName, done)


def affected_blocked(updates: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Local cells in the rest of the changed cell's box, and overlay entries (face,
    y1..yn) of other boxes whose region holds the changed cell."""
    u, n = [F.col(c) for c in us(spec)], spec.n
    end = [F.least(x - x % b + b - 1, F.lit(d - 1)) for x, b, d in zip(u, boxes, spec.sizes)]
    local = _spread(updates, spec, lambda i: (u[i], end[i], 1))
    start = [F.col(x) - F.col(x) % b for x, b in zip(spec.axes, boxes)]
    up = lambda i: F.ceil(u[i] / F.lit(boxes[i])) * boxes[i]
    same = reduce(lambda a, b: a & b, [F.col(x) == c for x, c in zip(spec.axes, u)])
    parts = [_spread(updates, spec, lambda i: (up(i), F.lit(spec.sizes[i] - 1), boxes[i])).where(~same).withColumn("face", F.lit(0))]
    for j in range(n):

        def ranges(i, j=j):
            if i < j:
                return u[i], end[i], 1
            if i == j:
                return (F.floor(u[i] / F.lit(boxes[i])) + 1) * boxes[i], F.lit(spec.sizes[i] - 1), boxes[i]
            return u[i], F.lit(spec.sizes[i] - 1), 1

        at_anchor = reduce(lambda a, b: a & b, [(u[i] == start[i]) if i < j else (u[i] <= start[i]) for i in range(n) if i != j], F.lit(True))
        parts.append(_spread(updates, spec, ranges).where(~at_anchor).withColumn("face", F.lit(j + 1)))
    overlay = reduce(DataFrame.unionByName, parts)
    for i, x in enumerate(spec.axes):
        overlay = overlay.withColumnRenamed(x, f"y{i + 1}")
    return local, overlay


def apply_updates_blocked(local: DataFrame, overlay: DataFrame, deltas: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Local array and overlay after a batch of changes."""
    at, faces = affected_blocked(deltas, spec, boxes)
    return _added(local, at, spec.axes), _added(overlay, faces, ["face", *[f"y{i + 1}" for i in range(spec.n)]])


def _added(cube: DataFrame, touched: DataFrame, keys: list[str]) -> DataFrame:
    more = touched.groupBy(*keys).agg(F.sum("delta").alias("dv"), F.sum("dcnt").alias("dc"))
    add = lambda a, b: (F.coalesce(F.col(a), F.lit(0)) + F.coalesce(F.col(b), F.lit(0))).cast("bigint").alias(a)
    return cube.join(more, keys, "full").select(*keys, add("v", "dv"), add("cnt", "dc"))


def affected(layout: str, updates: DataFrame, spec: CubeSpec) -> DataFrame:
    if layout == "base":
        return updates.select("*", *[F.col(c).alias(x) for c, x in zip(us(spec), spec.axes)])
    return {"prefix": affected_prefix, "rect": affected_rect, "band": affected_band}[layout](updates, spec)


def facts_to_deltas(new: DataFrame | None, old: DataFrame | None, spec: CubeSpec) -> DataFrame:
    """u1..un, delta, dcnt: one row for each cell whose total changes, from facts that
    come and facts that go. Facts off the grid or without a coordinate are left out and a
    null measure counts as zero, as in `build_base`."""
    parts = []
    for facts, sign in ((new, 1), (old, -1)):
        if facts is not None:
            on = reduce(lambda a, b: a & b, [F.col(x).between(0, d - 1) for x, d in zip(spec.axes, spec.sizes)])
            parts.append(facts.where(on).select(*[F.col(x).alias(c) for c, x in zip(us(spec), spec.axes)], (F.lit(sign) * F.coalesce(F.col("v"), F.lit(0))).alias("delta"), F.lit(sign).alias("one")))
    rows = reduce(DataFrame.unionByName, parts)
    return rows.groupBy(*us(spec)).agg(F.sum("delta").cast("bigint").alias("delta"), F.sum("one").cast("bigint").alias("dcnt")).where("delta <> 0 or dcnt <> 0")


def expected_touched(layout: str, spec: CubeSpec) -> float:
    """Cells that a change touches on the average."""
    of = {"base": costs.base_costs, "prefix": costs.prefix_costs, "rect": costs.rect_costs, "band": costs.band_costs}[layout]
    return float(of(spec)["e_update"])


def choose_way(layout: str, spec: CubeSpec, changes: int) -> str:
    """Cells for few changes, the delta grid once they touch more than the grid has."""
    return "cells" if expected_touched(layout, spec) * changes < spec.cells else "delta_cube"


def apply_updates(layout: str, cube: DataFrame, deltas: DataFrame, spec: CubeSpec, how: str = "auto") -> DataFrame:
    """how="cells" adds each change to the cells it touches; "delta_cube" builds the
    layout of the changes and adds the two grids, as every layout is linear; "auto"
    counts the changes and takes what is expected to touch less."""
    if how == "auto":
        how = choose_way(layout, spec, deltas.count())
    if how == "cells":
        more = affected(layout, deltas, spec).groupBy(*spec.axes).agg(F.sum("delta").alias("dv"), F.sum("dcnt").alias("dc"))
    else:
        part = deltas.select(*[F.col(c).alias(x) for c, x in zip(us(spec), spec.axes)], F.col("delta").alias("v"), F.col("dcnt").alias("cnt"))
        more = build(layout, densify(part, spec), spec).withColumnRenamed("v", "dv").withColumnRenamed("cnt", "dc")
    add = lambda a, b: (F.coalesce(F.col(a), F.lit(0)) + F.coalesce(F.col(b), F.lit(0))).cast("bigint").alias(a)
    return cube.join(more, spec.axes, "full").select(*spec.axes, add("v", "dv"), add("cnt", "dc"))
