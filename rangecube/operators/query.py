"""Batches of box queries: signed reads, one equi join a stored table, one sum."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.rewrite import bag, blocked_reads, border_reads, chains, clip, corners, rect_reads
from ..spec import CubeSpec, NotInvertible
from . import algebra
from .layouts import grid


def fetch(reads: DataFrame, cube: DataFrame, keys: list[str]) -> DataFrame:
    return reads.join(cube, keys)


def combine(parts: DataFrame, queries: DataFrame) -> DataFrame:
    """Totals of all queries, those without a cell included."""
    sums = parts.groupBy("qid").agg(
        F.sum(F.col("w") * F.col("v")).cast("bigint").alias("total"), F.sum(F.col("w") * F.col("cnt")).cast("bigint").alias("n"), F.count("*").alias("cells_read")
    )
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("bigint").alias(c)
    return queries.select("qid").join(sums, "qid", "left").select("qid", zero("total"), zero("n"), zero("cells_read"))


def reads_of(layout: str, queries: DataFrame, spec: CubeSpec, cancel_shared: bool = False) -> DataFrame:
    """qid, x1..xn, w: what a query reads from a layout."""
    if layout == "prefix":
        return corners(queries, spec)
    if layout == "band":
        reads = chains(corners(queries, spec), spec)
        return bag(reads, spec) if cancel_shared else reads
    if layout == "rect":
        return rect_reads(queries, spec)
    raise ValueError(layout)


#: Cells of a bin along each of the two axes by which boxes and cells are matched.
BIN = 8


def range_sum_base(base: DataFrame, queries: DataFrame, spec: CubeSpec, width: int = BIN) -> DataFrame:
    """The naive way: every cell in the box. A box is listed by the bins that it meets on
    the first two axes, so cells meet only boxes of their bin, in an equi join with a
    residual filter."""
    q, bins = clip(queries, spec), []
    for i in range(min(2, spec.n)):
        q = q.withColumn(f"b{i + 1}", F.explode(F.sequence(F.floor(F.col(f"l{i + 1}") / width), F.floor(F.col(f"h{i + 1}") / width))))
        base = base.withColumn(f"b{i + 1}", F.floor(F.col(spec.axes[i]) / width))
        bins.append(f"b{i + 1}")
    hit = base.join(q, bins)
    for i, x in enumerate(spec.axes):
        hit = hit.where(F.col(x).between(F.col(f"l{i + 1}"), F.col(f"h{i + 1}")))
    return combine(hit.withColumn("w", F.lit(1)), queries)


def range_sum(layout: str, cube: DataFrame, queries: DataFrame, spec: CubeSpec, **options) -> DataFrame:
    if layout == "base":
        return range_sum_base(cube, queries, spec)
    return combine(fetch(reads_of(layout, queries, spec, **options), cube, spec.axes), queries)


def range_sum_blocked(local: DataFrame, overlay: DataFrame, queries: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    at, faces = blocked_reads(queries, spec, boxes)
    ys = [f"y{i + 1}" for i in range(spec.n)]
    a = fetch(at, local, spec.axes).select("qid", "w", "v", "cnt")
    b = fetch(faces, overlay, ["face", *ys]).select("qid", "w", "v", "cnt")
    return combine(a.unionByName(b), queries)


def range_sum_border(local: DataFrame, border: DataFrame, queries: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """Box sums over local array and border overlay."""
    at, cells = border_reads(queries, spec, boxes)
    parts = [fetch(reads, cube, spec.axes).select("qid", "w", "v", "cnt") for reads, cube in ((at, local), (cells, border))]
    return combine(parts[0].unionByName(parts[1]), queries)


def range_agg(layout: str, cube, queries: DataFrame, spec: CubeSpec, agg: str = "sum", boxes: tuple[int, ...] | None = None, **options) -> DataFrame:
    """sum, count, avg, xor or var of the facts in each box, over any layout: qid, value,
    cells_read. "blocked" takes the pair (local, overlay) and the boxes. xor and var need
    a prefix or band cube of `measures(agg)`; avg and var are null for an empty box, xor
    is 0."""
    if agg in ("xor", "var"):
        got = algebra.box_measures(cube, queries, spec, measures(agg), layout)
        value = F.col("xors") if agg == "xor" else algebra.variance(F.col("n"), F.col("total"), F.col("squares"))
        reads = reads_of(layout, queries, spec).groupBy("qid").agg(F.count("*").alias("cells_read"))
        return got.select("qid", value.alias("value")).join(reads, "qid", "left").withColumn("cells_read", F.coalesce("cells_read", F.lit(0)))
    if agg not in ("sum", "count", "avg"):
        raise NotInvertible(f"{agg} has no inverse; only sum, count, avg, xor and var are taken by differences")
    out = range_sum_blocked(*cube, queries, spec, boxes) if layout == "blocked" else range_sum(layout, cube, queries, spec, **options)
    value = {"sum": F.col("total"), "count": F.col("n"), "avg": F.when(F.col("n") != 0, F.col("total").cast("double") / F.col("n"))}[agg]
    return out.select("qid", value.alias("value"), "cells_read")


def measures(agg: str) -> dict:
    """What a cube must hold for an aggregate other than sum, count and avg."""
    if agg == "xor":
        return {"xors": ("v", algebra.XOR)}
    return {"n": ("1L", algebra.SUM), "total": ("cast(v as decimal(38,0))", algebra.SUM), "squares": ("cast(cast(v as decimal(18,0)) * v as decimal(38,0))", algebra.SUM)}


def rolling_boxes(spark: SparkSession, spec: CubeSpec, axis: int, width: int) -> DataFrame:
    """A box for each cell: the last `width` places on one axis, the cell's own on the
    others, so that rolling aggregates are read from any stored layout. qid numbers the
    cells in axis order."""
    x = [F.col(c) for c in spec.axes]
    qid = F.lit(0).cast("bigint")
    for c, d in zip(x, spec.sizes):
        qid = qid * d + c
    lo = [F.greatest(c - width + 1, F.lit(0)) if i == axis else c for i, c in enumerate(x)]
    return grid(spark, spec).select(qid.alias("qid"), F.array(*lo).alias("lo"), F.array(*x).alias("hi"))


def to_base(layout: str, cube, spec: CubeSpec, boxes: tuple[int, ...] | None = None) -> DataFrame:
    """The base grid back from any layout: a box of one cell for each."""
    spark = (cube[0] if isinstance(cube, tuple) else cube).sparkSession
    cells = rolling_boxes(spark, spec, 0, 1)
    got = range_sum_blocked(*cube, cells, spec, boxes) if layout == "blocked" else range_sum(layout, cube, cells, spec)
    return got.join(cells, "qid").select(*[F.col("hi")[i].alias(x) for i, x in enumerate(spec.axes)], F.col("total").alias("v"), F.col("n").alias("cnt"))


def rolling(prefix: DataFrame, spec: CubeSpec, axis: int, width: int) -> DataFrame:
    """Sums of the last `width` places along an axis of a line's prefix: two reads."""
    from pyspark.sql import Window

    x = spec.axes[axis]
    w = Window.partitionBy(*[y for y in spec.axes if y != x]).orderBy(x)
    less = lambda c: (F.col(c) - F.coalesce(F.lag(c, width).over(w), F.lit(0))).cast("bigint").alias(c)
    return prefix.select(*spec.axes, less("v"), less("cnt"))
