"""Buffers: the cells that many operations touch are held apart, so that a query reads
at most 2 ** n others and changes of held cells are written back once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.decompose import level_of
from ..plans import costs
from ..plans.rewrite import blocked_reads
from ..spec import CubeSpec
from .query import combine, reads_of
from .update import _added, affected

#: A buffer with more cells is joined like the rest instead of being broadcast.
BROADCAST_CELLS = 2_000_000


def buffer_plan(layout: str, spec: CubeSpec, layers: int = 0) -> Column:
    """Whether a cell belongs to the buffer. Bands: cells that aren't leaves.
    Rectangles: the far faces of the rank-2 blocks. Prefix: the outermost layers, by
    the largest coordinate. The blocked layout holds its overlay, a table of its own."""
    xs = [F.col(x) for x in spec.axes]
    if layout == "band":
        return level_of(spec) > 1
    if layout == "rect":
        return reduce(lambda a, b: a | b, [(x % s[1] == s[1] - 1) | (x == d - 1) for x, s, d in zip(xs, spec.strides, spec.sizes)])
    if layout == "prefix":
        return reduce(lambda a, b: a | b, [x >= d - layers for x, d in zip(xs, spec.sizes)])
    raise ValueError(layout)


def buffer_cells(layout: str, spec: CubeSpec, layers: int = 0) -> int:
    """A bound on the cells of the buffer, known before anything runs."""
    if layout == "prefix":
        return spec.cells - reduce(lambda a, b: a * b, [max(0, d - layers) for d in spec.sizes])
    return costs.min_cell(layout, spec.sizes, tuple(s[min(1, spec.height - 1)] for s in spec.strides))


def split(cube: DataFrame, plan: Column) -> tuple[DataFrame, DataFrame]:
    """Buffered cells and the others."""
    return cube.where(plan), cube.where(~plan)


def range_sum_buffered(layout: str, hot: DataFrame, cold: DataFrame, queries: DataFrame, spec: CubeSpec, layers: int = 0) -> DataFrame:
    """Box sums with the reads of held cells answered from a broadcast where the bound
    on the buffer allows; unbuffered counts the other reads."""
    plan = buffer_plan(layout, spec, layers)
    reads = reads_of(layout, queries, spec)
    near = F.broadcast(hot) if buffer_cells(layout, spec, layers) <= BROADCAST_CELLS else hot
    a = reads.where(plan).join(near, spec.axes).withColumn("cold", F.lit(0))
    b = reads.where(~plan).join(cold, spec.axes).withColumn("cold", F.lit(1))
    parts = a.select("qid", "w", "v", "cnt", "cold").unionByName(b.select("qid", "w", "v", "cnt", "cold"))
    far = parts.groupBy("qid").agg(F.sum("cold").alias("unbuffered"))
    return combine(parts, queries).join(far, "qid", "left").withColumn("unbuffered", F.coalesce("unbuffered", F.lit(0)))


def update_buffered(layout: str, hot: DataFrame, cold: DataFrame, deltas: DataFrame, spec: CubeSpec, layers: int = 0) -> tuple[DataFrame, DataFrame]:
    """Changes applied to each part; only those to `cold` are written at once."""
    plan = buffer_plan(layout, spec, layers)
    touched = affected(layout, deltas, spec)
    return _added(hot, touched.where(plan), spec.axes), _added(cold, touched.where(~plan), spec.axes)


def flush(hot: DataFrame, cold: DataFrame) -> DataFrame:
    """The whole layout again, the buffer written back."""
    return cold.unionByName(hot)


def range_sum_buffered_blocked(local: DataFrame, overlay: DataFrame, queries: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """The blocked layout with its whole overlay held: unbuffered are the local reads, at
    most 2 ** n."""
    at, faces = blocked_reads(queries, spec, boxes)
    hot = F.broadcast(overlay) if costs.min_cell("blocked", spec.sizes, boxes) <= BROADCAST_CELLS else overlay
    ys = [f"y{i + 1}" for i in range(spec.n)]
    a = at.join(local, spec.axes).select("qid", "w", "v", "cnt", F.lit(1).alias("cold"))
    b = faces.join(hot, ["face", *ys]).select("qid", "w", "v", "cnt", F.lit(0).alias("cold"))
    parts = a.unionByName(b)
    far = parts.groupBy("qid").agg(F.sum("cold").alias("unbuffered"))
    return combine(parts, queries).join(far, "qid", "left").withColumn("unbuffered", F.coalesce("unbuffered", F.lit(0)))
