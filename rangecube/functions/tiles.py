"""Cells as tiles: arrays of a block of cells in row order, for scans inside a block
without a window. A tile has as many values as the blocks' cells, a bound of the design."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType

from ..shipping import ship
from ..spec import CubeSpec


def _names(spec: CubeSpec) -> list[str]:
    return [f"t{i + 1}" for i in range(spec.n)]


def tile_build(cells: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """t1..tn, v, cnt: one row a tile, with cells that are missing as zero."""
    ship(cells.sparkSession)
    names, size = _names(spec), math.prod(boxes)

    def build(table: pa.Table) -> pa.Table:
        at = np.zeros(len(table), np.int64)
        for x, b in zip(spec.axes, boxes):
            at = at * b + table.column(x).to_numpy() % b
        cols = {t: table.column(t)[:1] for t in names}
        for c in ("v", "cnt"):
            full = np.zeros(size, np.int64)
            full[at] = table.column(c).to_numpy()
            cols[c] = pa.array([full], pa.list_(pa.int64()))
        return pa.table(cols)

    tiled = cells.select("*", *[F.floor(F.col(x) / b).cast("int").alias(t) for x, b, t in zip(spec.axes, boxes, names)])
    return tiled.groupBy(*names).applyInArrow(build, ", ".join(f"{t} int" for t in names) + ", v array<bigint>, cnt array<bigint>")


def tile_cumsum(tiles: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """Each tile's prefix sums along all axes, many tiles at a time."""
    ship(tiles.sparkSession)

    def run(batches):
        for b in batches:
            cols = {name: b.column(k) for k, name in enumerate(b.schema.names)}
            for c in ("v", "cnt"):
                block = cols[c].flatten().to_numpy().reshape(-1, *boxes)
                for axis in range(1, spec.n + 1):
                    block = block.cumsum(axis=axis)
                off = pa.array(np.arange(b.num_rows + 1, dtype=np.int32) * math.prod(boxes))
                cols[c] = pa.ListArray.from_arrays(off, pa.array(block.ravel()))
            yield pa.RecordBatch.from_arrays(list(cols.values()), list(cols))

    return tiles.mapInArrow(run, tiles.schema)


def tile_cells(tiles: DataFrame, spec: CubeSpec, boxes: tuple[int, ...]) -> DataFrame:
    """Cells again; what lies beyond the grid goes."""
    rows = tiles.select(*_names(spec), F.posexplode(F.arrays_zip("v", "cnt")).alias("at", "c"))
    xs, step = [], math.prod(boxes)
    for t, x, b in zip(_names(spec), spec.axes, boxes):
        step //= b
        xs.append((F.col(t) * b + F.floor(F.col("at") / step) % b).cast("int").alias(x))
    out = rows.select(*xs, F.col("c.v").alias("v"), F.col("c.cnt").alias("cnt"))
    for x, d in zip(spec.axes, spec.sizes):
        out = out.where(F.col(x) < d)
    return out


@F.pandas_udf(ArrayType(LongType()))
def grid_sum(values: pd.Series) -> list:
    """The sum of tiles, place by place."""
    return np.sum(np.stack(values.to_numpy()), axis=0)
