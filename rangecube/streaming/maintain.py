"""Upkeep of a stored cube from a stream of facts.

Each micro-batch becomes one delta version of the base cells, published through the
store's log under a number made from its batch, so a batch that is run again counts
once. Layouts are linear, so readers add the layouts of the last full version and of the
deltas behind it; compaction writes their sum.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.layouts import build, build_base, densify
from ..sources import store
from ..spec import CubeSpec


def ensure_cube(spark: SparkSession, spec: CubeSpec, path: str) -> int:
    """An empty full version where there is none; the number of the last full version."""
    rows = store.versions(spark, path).where("kind = 'full'").agg(F.max("version").alias("v")).first()
    if rows.v is None:
        schema = ", ".join(f"{x} int" for x in spec.axes) + ", v long, cnt long"
        store.save_cube(spark.createDataFrame([], schema), spec, path, "base", 0)
        return 0
    return rows.v


def maintain(stream: DataFrame, spec: CubeSpec, path: str, checkpoint: str, late: str | None = None, **trigger):
    """Start the query that turns facts (x1..xn, v) into delta versions of the cube at
    `path`. With `late`, a condition on a fact, the facts that meet it are published as a
    correction of their own; the sum is the same."""
    first = ensure_cube(stream.sparkSession, spec, path) + 1

    def write(batch: DataFrame, batch_id: int) -> None:
        version = first + 2 * batch_id
        if late is None:
            store.append_deltas(build_base(batch, spec), spec, path, "base", version)
            return
        gone = F.coalesce(F.expr(late), F.lit(False))
        store.append_deltas(build_base(batch.where(~gone), spec), spec, path, "base", version)
        store.append_deltas(build_base(batch.where(gone), spec), spec, path, "base", version + 1, "correction")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def current_base(spark: SparkSession, spec: CubeSpec, path: str) -> DataFrame:
    return store.load_cube(spark, path).select(*spec.axes, "v", "cnt")


def current_layout(spark: SparkSession, layout: str, spec: CubeSpec, path: str) -> DataFrame:
    return build(layout, densify(current_base(spark, spec, path), spec), spec)
