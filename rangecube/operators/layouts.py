"""Layouts of a cube: base grid, prefix grid, box-local prefix with overlay,
anchored rectangles and anchored bands. Each is a DataFrame of cells x1..xn, v, cnt
derived from one immutable input; levels are never walked in a loop of jobs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.decompose import chain_of, level_of, parent_of
from ..spec import CubeSpec

#: A dense grid has a row for each cell whatever the facts, so its size is bounded.
MAX_CELLS = 1 << 36


def build_base(facts: DataFrame, spec: CubeSpec) -> DataFrame:
    """One pass over the facts with partial sums; rows off the grid or without a
    coordinate are left out, a null measure counts as zero."""
    on = reduce(lambda a, b: a & b, [F.col(x).between(0, d - 1) for x, d in zip(spec.axes, spec.sizes)])
    return facts.where(on).groupBy(*spec.axes).agg(F.coalesce(F.sum("v"), F.lit(0)).cast("bigint").alias("v"), F.count("*").alias("cnt"))


def grid(spark: SparkSession, spec: CubeSpec) -> DataFrame:
    """All cells, by arithmetic on one range."""
    if spec.cells > MAX_CELLS:
        raise ValueError(f"{spec.cells} cells; compress the coordinates first")
    cols, step = [], 1
    for x, d in reversed(list(zip(spec.axes, spec.sizes))):
        cols.append((F.floor(F.col("id") / F.lit(step)) % d).cast("int").alias(x))
        step *= d
    return spark.range(spec.cells).select(*reversed(cols))


def densify(base: DataFrame, spec: CubeSpec) -> DataFrame:
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("bigint").alias(c)
    return grid(base.sparkSession, spec).join(base, spec.axes, "left").select(*spec.axes, zero("v"), zero("cnt"))


#: Cells that may be brought together so that several axes are scanned without moving
#: them again.
TOGETHER = 1 << 16


def _batches(spec: CubeSpec, axes: list[int]) -> list[list[int]]:
    """Axes in groups whose cells, for fixed values of the others, are few. A grid that
    isn't small itself is left with enough such parts to keep many tasks busy."""
    out: list[list[int]] = []
    most = TOGETHER if spec.cells <= TOGETHER else min(TOGETHER, spec.cells // 256)
    size = 1
    for i in axes:
        if out and size * spec.sizes[i] <= most:
            out[-1].append(i)
            size *= spec.sizes[i]
        else:
            out.append([i])
            size = spec.sizes[i]
    return out


def _scan(df: DataFrame, spec: CubeSpec, blocks: tuple[int, ...]) -> DataFrame:
    """Running sums along each axis in turn, restarted at every multiple of blocks. Axes
    of one batch share a partitioning by the others, which serves each of their windows."""
    scanned = [i for i, (b, d) in enumerate(zip(blocks, spec.sizes)) if b > 1 and d > 1]
    for batch in _batches(spec, scanned):
        if len(batch) > 1:
            rest = [y for i, y in enumerate(spec.axes) if i not in batch]
            df = df.repartition(*rest) if rest else df.repartition(1)
        for i in batch:
            x, b, d = spec.axes[i], blocks[i], spec.sizes[i]
            others = [y for y in spec.axes if y != x]
            keys = others if b >= d else [*others, F.floor(F.col(x) / b)]
            w = Window.partitionBy(*keys).orderBy(x).rowsBetween(Window.unboundedPreceding, 0)
            df = df.select(*spec.axes, F.sum("v").over(w).alias("v"), F.sum("cnt").over(w).alias("cnt"))
    return df


def tiled_scan(df: DataFrame, spec: CubeSpec, tile: int = 4096) -> DataFrame:
    """The prefix grid when an axis is too long for one task: sums within tiles, plus
    what the earlier tiles of the line hold. Only the tiles' totals are scanned over
    the whole axis, so the task that holds a line holds 1 / tile of its cells."""
    for x in spec.axes:
        others = [y for y in spec.axes if y != x]
        tiled = df.withColumn("tile", F.floor(F.col(x) / tile).cast("int"))
        totals = tiled.groupBy(*others, "tile").agg(F.sum("v").alias("tv"), F.sum("cnt").alias("tc"))
        line = Window.partitionBy(*others) if others else Window.partitionBy(F.lit(0))
        before = line.orderBy("tile").rowsBetween(Window.unboundedPreceding, -1)
        carry = totals.select(*others, "tile", F.coalesce(F.sum("tv").over(before), F.lit(0)).alias("cv"), F.coalesce(F.sum("tc").over(before), F.lit(0)).alias("cc"))
        w = Window.partitionBy(*others, "tile").orderBy(x).rowsBetween(Window.unboundedPreceding, 0)
        own = tiled.select(*spec.axes, "tile", F.sum("v").over(w).alias("v"), F.sum("cnt").over(w).alias("cnt"))
        df = own.join(carry, [*others, "tile"]).select(*spec.axes, (F.col("v") + F.col("cv")).alias("v"), (F.col("cnt") + F.col("cc")).alias("cnt"))
    return df


#: A longer axis is scanned by tiles, so that no task holds a whole line of cells.
LONG_AXIS = 1 << 20


def build_prefix(dense: DataFrame, spec: CubeSpec, how: str = "auto", tile: int = 4096) -> DataFrame:
    """how="axis_scan" takes a line of cells in one task, "tiled_scan" a tile of it;
    "auto" tiles where an axis is long or lines are few."""
    lines = spec.cells // max(spec.sizes)
    if how == "auto":
        how = "tiled_scan" if max(spec.sizes) > LONG_AXIS or lines < 8 and max(spec.sizes) > tile or spec.n == 1 else "axis_scan"
    return tiled_scan(dense, spec, tile) if how == "tiled_scan" else _scan(dense, spec, spec.sizes)


def occupied(base: DataFrame, axis: str) -> DataFrame:
    """The values of an axis that hold facts, numbered in order. Values are counted by
    blocks first, so that no task numbers them all."""
    values = base.select(axis).distinct().withColumn("block", F.floor(F.col(axis) / 4096))
    sizes = values.groupBy("block").agg(F.count("*").alias("k"))
    ahead = sizes.select("block", F.coalesce(F.sum("k").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    place = F.row_number().over(Window.partitionBy("block").orderBy(axis)) - 1
    return values.join(ahead, "block").select(axis, (place + F.col("before")).cast("int").alias(f"{axis}_at"))


def sparse_prefix(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """The prefix grid over the coordinates that hold facts, for cubes with far fewer of
    these than cells: axes are compressed, scanned and written in their own values."""
    names, sizes, cells = {}, [], base
    for x in spec.axes:
        names[x] = occupied(base, x)
        sizes.append(names[x].count())
        cells = cells.join(names[x], x)
    small = CubeSpec(tuple(max(1, z) for z in sizes))
    packed = cells.select(*[F.col(f"{x}_at").alias(x) for x in spec.axes], "v", "cnt")
    out = build_prefix(densify(packed, small), small)
    for x in spec.axes:
        back = names[x].select(F.col(x).alias("__x"), F.col(f"{x}_at").alias(x))
        out = out.join(back, x).drop(x).withColumnRenamed("__x", x)
    return out.select(*spec.axes, "v", "cnt")


def build_local(dense: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    return _scan(dense, spec, boxes)


def _signed(spec: CubeSpec, terms: list[list[tuple]]) -> F.Column:
    """Array of (x1..xn, w) for the product of per-axis lists of (coordinate, sign)."""
    out = [([], 1)]
    for axis in terms:
        out = [(xs + [c], w * s) for xs, w in out for c, s in axis]
    return F.array(*[F.struct(*[c.cast("int").alias(x) for c, x in zip(xs, spec.axes)], F.lit(w).alias("w")) for xs, w in out])


def build_overlay(prefix: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """face, y1..yn, v, cnt. Face 0 is a box's anchor value: all that precedes a cell
    of the box but lies outside. Face j holds by how much that grows with the other
    coordinates: cells before the box on axis j, within it on the axes ahead of j, and
    free on those behind. Entries at the anchor's offset are zero and not stored, nor are
    those with nothing before the box: the first box's anchor, a first box's face."""
    names = [f"y{i + 1}" for i in range(spec.n)]
    cells = prefix.select(*spec.axes)
    start = [F.col(x) - F.col(x) % b for x, b in zip(spec.axes, boxes)]

    def region(j: int, at: list) -> F.Column:
        terms = []
        for i in range(spec.n):
            if i < j:
                terms.append([(at[i], 1), (start[i] - 1, -1)])
            elif i == j:
                terms.append([(start[i] - 1, 1)])
            else:
                terms.append([(at[i], 1)])
        return _signed(spec, terms)

    own = [F.col(x) for x in spec.axes]
    minus = lambda a: F.transform(a, lambda r: r.withField("w", -r["w"]))
    anchor_row = reduce(lambda a, b: a & b, [F.col(x) % b == 0 for x, b in zip(spec.axes, boxes)])
    behind = reduce(lambda a, b: a | b, [F.col(x) > 0 for x in spec.axes])
    parts = [cells.where(anchor_row & behind).select(F.lit(0).alias("face"), *[F.col(x).alias(y) for x, y in zip(spec.axes, names)], F.explode(F.concat(*[region(j, start) for j in range(spec.n)])).alias("r"))]
    for j in range(spec.n):
        on_face = cells.where((F.col(spec.axes[j]) % boxes[j] == 0) & (F.col(spec.axes[j]) > 0) & ~anchor_row)
        reads = F.concat(region(j, own), minus(region(j, start)))
        parts.append(on_face.select(F.lit(j + 1).alias("face"), *[F.col(x).alias(y) for x, y in zip(spec.axes, names)], F.explode(reads).alias("r")))
    reads = reduce(DataFrame.unionByName, parts).select("face", *names, "r.*")
    got = reads.join(prefix, spec.axes, "left")
    total = lambda c: F.coalesce(F.sum(F.col("w") * F.col(c)), F.lit(0)).cast("bigint").alias(c)
    return got.groupBy("face", *names).agg(total("v"), total("cnt"))


def build_border(prefix: DataFrame, local: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """The other overlay: for every cell at the start of its box on some axis, what
    precedes it outside the box. A query adds and subtracts up to 2 ** n - 1 of these;
    cells of the first box hold nothing and aren't stored."""
    some = lambda conds: reduce(lambda a, b: a | b, conds)
    on = some([F.col(x) % b == 0 for x, b in zip(spec.axes, boxes)]) & some([F.col(x) >= b for x, b in zip(spec.axes, boxes)])
    inner = local.where(on).select(*spec.axes, F.col("v").alias("lv"), F.col("cnt").alias("lc"))
    less = lambda a, b: (F.col(a) - F.col(b)).cast("bigint").alias(a)
    return prefix.where(on).join(inner, spec.axes).select(*spec.axes, less("v", "lv"), less("cnt", "lc"))


def build_rect(dense: DataFrame, spec: CubeSpec) -> DataFrame:
    """A root holds its own value, another cell the sum from its parent to itself."""
    level = level_of(spec)
    parts = [dense.where(level == spec.height)]
    for k in range(1, spec.height):
        parts.append(_scan(dense, spec, tuple(s[k] for s in spec.strides)).where(level == k))
    return reduce(DataFrame.unionByName, parts)


def band_from_prefix(prefix: DataFrame, spec: CubeSpec) -> DataFrame:
    """A root holds its prefix sum, another cell what its prefix sum exceeds its
    parent's by. Parents are the cells with lowest digits zero, a small share of all;
    the optimizer broadcasts them where their size allows."""
    if spec.height == 1:
        return prefix
    p = [f"p{i + 1}" for i in range(spec.n)]
    cells = prefix.select("*", *[c.alias(y) for c, y in zip(parent_of(spec), p)])
    parents = prefix.where(level_of(spec) > 1).select(*[F.col(x).alias(y) for x, y in zip(spec.axes, p)], F.col("v").alias("pv"), F.col("cnt").alias("pc"))
    less = lambda a, b: (F.col(a) - F.coalesce(F.col(b), F.lit(0))).cast("bigint").alias(a)
    return cells.join(parents, p, "left").select(*spec.axes, less("v", "pv"), less("cnt", "pc"))


def build_band(dense: DataFrame, spec: CubeSpec) -> DataFrame:
    return band_from_prefix(build_prefix(dense, spec), spec)


def prefix_to_base(prefix: DataFrame, spec: CubeSpec) -> DataFrame:
    for x in spec.axes:
        w = Window.partitionBy(*[y for y in spec.axes if y != x]).orderBy(x)
        prefix = prefix.select(*spec.axes, *[(F.col(c) - F.coalesce(F.lag(c).over(w), F.lit(0))).cast("bigint").alias(c) for c in ("v", "cnt")])
    return prefix


def band_to_prefix(band: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each cell's prefix sum is the total of its chain."""
    a = [f"a{i + 1}" for i in range(spec.n)]
    links = band.select(*spec.axes, F.explode(chain_of(spec)).alias("c")).select(*spec.axes, *[F.col(f"c.{x}").alias(y) for x, y in zip(spec.axes, a)])
    stored = band.select(*[F.col(x).alias(y) for x, y in zip(spec.axes, a)], "v", "cnt")
    return links.join(stored, a).groupBy(*spec.axes).agg(F.sum("v").alias("v"), F.sum("cnt").alias("cnt"))


def build(layout: str, dense: DataFrame, spec: CubeSpec) -> DataFrame:
    return {"base": lambda: dense, "prefix": lambda: build_prefix(dense, spec), "rect": lambda: build_rect(dense, spec), "band": lambda: build_band(dense, spec)}[layout]()

