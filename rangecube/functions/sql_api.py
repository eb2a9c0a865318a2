"""Cubes for callers of SQL: views of the cells and a table function of signed reads."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators.layouts import band_to_prefix
from ..shipping import ship
from ..spec import CubeSpec


class _RangeReads:
    """The reads of one box over a band layout (a prefix layout where the spec has one
    base an axis): at ARRAY<INT>, w INT."""

    def eval(self, lo, hi, spec_json: str):
        d = json.loads(spec_json)
        spec = CubeSpec(tuple(d["sizes"]), tuple(map(tuple, d["lower"])), d.get("pad", "high"))
        if lo is None or hi is None:
            return
        ends = []
        for a, b, size in zip(lo, hi, spec.sizes):
            a, b = max(a, 0), min(b, size - 1)
            if a > b:
                return
            ends.append([(b, 1)] + ([(a - 1, -1)] if a else []))
        corners = [((), 1)]
        for axis in ends:
            corners = [((*at, c), w * s) for at, w in corners for c, s in axis]
        for at, w in corners:
            seen = None
            for k in range(spec.height):
                here = tuple(x - x % s[k] for x, s in zip(at, spec.strides))
                if here != seen:
                    yield list(here), w
                seen = here


def register_sql(spark: SparkSession) -> None:
    """range_reads(lo, hi, spec) for LATERAL joins."""
    ship(spark)
    spark.udtf.register("range_reads", udtf(_RangeReads, returnType="at array<int>, w int"))


def register_cube(name: str, cells: DataFrame, spec: CubeSpec | None = None, layout: str = "band") -> None:
    """Views for SQL: `<name>_cells`, and with a spec `<name>_prefix_at`, which gives the
    total of all that precedes each cell: the chain's sum of a band layout, the cell
    itself of a prefix layout."""
    cells.createOrReplaceTempView(f"{name}_cells")
    if spec is not None:
        prefix = band_to_prefix(cells, spec) if layout == "band" else cells
        prefix.select(*spec.axes, "v", "cnt").createOrReplaceTempView(f"{name}_prefix_at")
