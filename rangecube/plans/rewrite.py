"""Boxes rewritten into signed reads: narrow generators, no traversal."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.decompose import anchor, chain_of, level_of
from ..spec import CubeSpec


def clip(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """Boxes cut to the grid; those that are empty then give no reads."""
    lo = [F.greatest(F.col("lo")[i], F.lit(0)).alias(f"l{i + 1}") for i in range(spec.n)]
    hi = [F.least(F.col("hi")[i], F.lit(d - 1)).alias(f"h{i + 1}") for i, d in enumerate(spec.sizes)]
    cut = queries.select("qid", *lo, *hi)
    return cut.where(reduce(lambda a, b: a & b, [F.col(f"l{i + 1}") <= F.col(f"h{i + 1}") for i in range(spec.n)]))


def _cross(df: DataFrame, spec: CubeSpec, ends) -> DataFrame:
    """Cross the per-axis lists of (at, w): qid, x1..xn, w."""
    for i, x in enumerate(spec.axes):
        df = df.select("*", F.explode(ends(i)).alias(f"e{i + 1}"))
    w = reduce(lambda a, b: a * b, [F.col(f"e{i + 1}.w") for i in range(spec.n)])
    return df.select("qid", *[F.col(f"e{i + 1}.at").cast("int").alias(x) for i, x in enumerate(spec.axes)], w.alias("w"))


def _end(at, w: int):
    return F.struct(at.alias("at"), F.lit(w).alias("w"))


def corners(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """Signed prefix reads; an axis that starts at 0 has one end only."""

    def ends(i):
        lo, hi = F.col(f"l{i + 1}"), F.col(f"h{i + 1}")
        return F.filter(F.array(_end(hi, 1), _end(lo - 1, -1)), lambda e: e["at"] >= 0)

    return _cross(clip(queries, spec), spec, ends)


def chains(reads: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each prefix read becomes reads of the cell and its ancestors."""
    return reads.select("qid", F.explode(chain_of(spec)).alias("c"), "w").select("qid", "c.*", "w")


def local_reads(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """Per rank-2 block signed local prefix reads: an axis has one end for each block
    and another where the box starts inside the block."""

    def ends(i):
        b, lo, hi = spec.strides[i][1], F.col(f"l{i + 1}"), F.col(f"h{i + 1}")
        blocks = F.sequence(F.floor(lo / b).cast("int"), F.floor(hi / b).cast("int"))
        upper = F.transform(blocks, lambda k: _end(F.least(hi, k * b + b - 1).cast("int"), 1))
        lower = F.filter(F.array(_end((lo - 1).cast("int"), -1)), lambda e: lo % b != 0)
        return F.concat(upper, lower)

    return _cross(clip(queries, spec), spec, ends)


def rect_reads(queries: DataFrame, spec: CubeSpec, cancel: bool = True) -> DataFrame:
    """Reads of the rectangle layout. A read at a cell between leaf and root stands for
    the cell alone: its stored sum less the pieces of the way from its parent."""
    reads = local_reads(queries, spec)
    if spec.height == 1 or spec.flat() == spec:
        return reads
    level, m = level_of(spec), spec.height
    mid = (level > 1) & (level < m)
    parent = [f"p{i + 1}" for i in range(spec.n)]
    at = None
    for k in range(2, m):
        a = F.struct(*[c.alias(p) for c, p in zip(anchor(spec, k), parent)])
        at = F.when(level == k, a) if at is None else at.when(level == k, a)

    def ends(i):
        b, x, p = spec.strides[i][1], F.col(spec.axes[i]), F.col(f"p{i + 1}")
        blocks = F.sequence(F.floor(p / b).cast("int"), F.floor(x / b).cast("int"))
        return F.transform(blocks, lambda k: F.least(x, k * b + b - 1).cast("int"))

    done, open_ = [], reads
    # other pieces end in leaves, unless an axis has a lowest base of one: then a
    # piece may be such a cell again, nearer to the parent on that axis
    rounds = 0 if m < 3 else 1 + sum(s[m - 1] for s in spec.strides if s[1] == 1)
    for _ in range(rounds):
        done.append(open_)
        pieces = open_.where(mid).withColumn("p", at).select("*", "p.*")
        for i in range(spec.n):
            pieces = pieces.withColumn(f"e{i + 1}", F.explode(ends(i)))
        other = reduce(lambda a, b: a | b, [F.col(f"e{i + 1}") != F.col(x) for i, x in enumerate(spec.axes)])
        open_ = bag(pieces.where(other).select("qid", *[F.col(f"e{i + 1}").alias(x) for i, x in enumerate(spec.axes)], (-F.col("w")).alias("w")), spec)
    reads = reduce(DataFrame.unionByName, [*done, open_])
    return bag(reads, spec) if cancel else reads


def bag(reads: DataFrame, spec: CubeSpec) -> DataFrame:
    """Equal reads of a query are added; those that cancel are gone."""
    return reads.groupBy("qid", *spec.axes).agg(F.sum("w").cast("int").alias("w")).where("w <> 0")


def blocked_reads(queries: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Local reads, and overlay reads (face, y1..yn): the anchor unless the box is the
    first, and the faces with something before the box on which the cell isn't at the
    anchor's place."""
    at = corners(queries, spec)
    x = [F.col(c) for c in spec.axes]
    start = [(c - c % b).cast("int") for c, b in zip(x, boxes)]
    off = [c % b != 0 for c, b in zip(x, boxes)]
    either = lambda conds: reduce(lambda a, b: a | b, conds, F.lit(False))
    row = lambda face, ys: F.struct(F.lit(face).alias("face"), *[y.cast("int").alias(f"y{i + 1}") for i, y in enumerate(ys)])
    rows = [F.when(either(s > 0 for s in start), row(0, start))]
    for j in range(spec.n):
        here = (start[j] > 0) & either(o for i, o in enumerate(off) if i != j)
        rows.append(F.when(here, row(j + 1, [start[i] if i == j else x[i] for i in range(spec.n)])))
    return at, at.select("qid", F.explode(F.array_compact(F.array(*rows))).alias("f"), "w").select("qid", "f.*", "w")


def border_reads(queries: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> tuple[DataFrame, DataFrame]:
    """Local reads, and reads of the border overlay: a cell on the border itself, or the
    cells with some axes moved to the start of the box, by inclusion and exclusion."""
    at = corners(queries, spec)
    x = [F.col(c) for c in spec.axes]
    start = [(c - c % b).cast("int") for c, b in zip(x, boxes)]
    on = reduce(lambda a, b: a | b, [c == s for c, s in zip(x, start)])
    behind = reduce(lambda a, b: a | b, [s > 0 for s in start])
    row = lambda ys, w: F.struct(*[y.alias(n) for y, n in zip(ys, spec.axes)], F.lit(w).alias("s"))
    moved = [row([s if m >> i & 1 else c for i, (c, s) in enumerate(zip(x, start))], 1 if m.bit_count() % 2 else -1) for m in range(1, 2**spec.n)]
    rows = F.when(~behind, F.array().cast(f"array<struct<{','.join(f'{n}:int' for n in spec.axes)},s:int>>")).when(on, F.array(row(x, 1))).otherwise(F.array(*moved))
    return at, at.select("qid", F.explode(rows).alias("f"), "w").select("qid", *[f"f.{n}" for n in spec.axes], (F.col("w") * F.col("f.s")).alias("w"))
