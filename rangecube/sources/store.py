"""Stored cubes: a chain of versions, each a folder of cells clustered by tile.

A version is a whole layout (kind "full") or changes to add (kind "delta", or
"correction" for late facts), which is exact as layouts are linear. A log row, appended
last, publishes a version and names its folder. Nothing is replaced: a version that is
written again gets another folder, and readers take the one that was published last, so
a retried batch counts once and no reader sees half a folder. Folders without a log row
are left-overs of failed writes.
"""

from __future__ import annotations

import json
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.utils import AnalysisException

from ..spec import CubeSpec

LOG = "version long, kind string, at timestamp, layout string, spec string, folder string, width int, written timestamp"


def shared_dir(spark: SparkSession, label: str) -> str:
    """A new folder in the one that the session names for checkpoints; executors of a
    cluster must share it, so a temporary one is made in local mode only."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="rangecube-")
    return f"{root.rstrip('/')}/{label}-{uuid.uuid4().hex}"


def tile_number(spec: CubeSpec, xs: list[Column], width: int = 16) -> Column:
    out = F.lit(0).cast("bigint")
    for x, d in zip(xs, spec.sizes):
        out = out * -(-d // width) + F.floor(x / width)
    return out


def tile_of(spec: CubeSpec, width: int = 16) -> Column:
    """The number of a cell's tile: blocks of `width` on every axis, in axis order."""
    return tile_number(spec, [F.col(x) for x in spec.axes], width)


def tile_filter(cells: DataFrame, spec: CubeSpec, lo: list[int], hi: list[int], width: int = 16) -> DataFrame:
    """The stored cells of a box. Tile numbers ascend with each coordinate, so a range of
    them goes to the scan, where row groups, which are sorted by tile, are skipped."""
    first, last = 0, 0
    for a, b, d in zip(lo, hi, spec.sizes):
        across = -(-d // width)
        first, last = first * across + max(a, 0) // width, last * across + min(b, d - 1) // width
    out = cells.where(F.col("tile").between(first, last))
    for x, a, b in zip(spec.axes, lo, hi):
        out = out.where(F.col(x).between(a, b))
    return out


def dump_spec(spec: CubeSpec) -> str:
    return json.dumps({"sizes": spec.sizes, "lower": spec.lower, "pad": spec.pad})


def load_spec(text: str) -> CubeSpec:
    d = json.loads(text)
    return CubeSpec(tuple(d["sizes"]), tuple(map(tuple, d["lower"])), d["pad"])


def versions(spark: SparkSession, path: str) -> DataFrame:
    """A row for each version, as it was published last."""
    try:
        log = spark.read.schema(LOG).parquet(f"{path}/log")
    except AnalysisException as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        return spark.createDataFrame([], LOG)
    last = log.groupBy("version").agg(F.max_by(F.struct(*[c for c in log.columns if c != "version"]), F.struct("written", "folder")).alias("r"))
    return last.select("version", "r.*").select(*log.columns)


def commit(cells: DataFrame, spec: CubeSpec, path: str, layout: str, kind: str, version: int, at: Column | None = None, width: int = 16) -> None:
    """Write a version, then publish it."""
    spark, folder = cells.sparkSession, f"version={version}-{uuid.uuid4().hex}"
    rows = cells.select(*spec.axes, "v", "cnt").withColumn("tile", tile_of(spec, width))
    rows.repartitionByRange("tile").sortWithinPartitions("tile", *spec.axes).write.parquet(f"{path}/cells/{folder}")
    now = F.current_timestamp()
    entry = spark.range(1).select(
        F.lit(version).cast("bigint").alias("version"), F.lit(kind).alias("kind"), (now if at is None else at).cast("timestamp").alias("at"), F.lit(layout).alias("layout"),
        F.lit(dump_spec(spec)).alias("spec"), F.lit(folder).alias("folder"), F.lit(width).alias("width"), now.alias("written"),
    )
    entry.coalesce(1).write.mode("append").parquet(f"{path}/log")


def save_cube(cells: DataFrame, spec: CubeSpec, path: str, layout: str, version: int = 0, **options) -> None:
    commit(cells, spec, path, layout, "full", version, **options)


def append_deltas(cells: DataFrame, spec: CubeSpec, path: str, layout: str, version: int, kind: str = "delta", **options) -> None:
    commit(cells, spec, path, layout, kind, version, **options)


def load_cube(spark: SparkSession, path: str, at: str | None = None) -> DataFrame:
    """Cells as of a time (the latest if none): the last full version and later deltas.
    The log has a row a version, so the driver picks the folders."""
    log = versions(spark, path)
    if at is not None:
        log = log.where(F.col("at") <= F.lit(at).cast("timestamp"))
    rows = log.orderBy("version").collect()
    full = max((r.version for r in rows if r.kind == "full"), default=None)
    if full is None:
        raise ValueError("no full version at that time")
    spec = load_spec(next(r.spec for r in rows if r.version == full))
    taken = [r.folder for r in rows if r.version >= full]
    cells = spark.read.parquet(*[f"{path}/cells/{folder}" for folder in taken])
    if len(taken) == 1:
        return cells.select(*spec.axes, "v", "cnt", "tile")
    return cells.groupBy(*spec.axes, "tile").agg(F.sum("v").cast("bigint").alias("v"), F.sum("cnt").cast("bigint").alias("cnt")).select(*spec.axes, "v", "cnt", "tile")


def compact(spark: SparkSession, path: str, version: int, **options) -> None:
    """One full version from the last one and its deltas. Old folders stay for as-of
    reads until they are vacuumed."""
    last = versions(spark, path).orderBy(F.col("version").desc()).first()
    commit(load_cube(spark, path), load_spec(last.spec), path, last.layout, "full", version, **options)


def save_bucketed(cells: DataFrame, spec: CubeSpec, table: str, buckets: int) -> None:
    """A catalogue table bucketed by the coordinates, for lookups that repeat: reads are
    dealt alike and the cube stays where it is."""
    cells.write.mode("overwrite").bucketBy(buckets, *spec.axes).sortBy(*spec.axes).saveAsTable(table)


def fetch_stored(reads: DataFrame, cells: DataFrame, spec: CubeSpec, width: int = 16) -> DataFrame:
    """Reads joined with stored cells by tile and coordinates."""
    return reads.withColumn("tile", tile_of(spec, width)).join(cells, ["tile", *spec.axes])
