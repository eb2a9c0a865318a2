"""Inputs around a cube: boxes and changes from files, streams of events, and columns
encoded as ordinals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..spec import CubeSpec

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_queries(spark: SparkSession, path: str, spec: CubeSpec, fmt: str = "json") -> DataFrame:
    """qid, lo, hi. JSON and Parquet hold arrays; CSV has columns qid, l1, h1, l2, h2, ..."""
    if fmt != "csv":
        return spark.read.schema("qid long, lo array<int>, hi array<int>").format(fmt).load(path)
    axes = range(1, spec.n + 1)
    flat = spark.read.schema("qid long, " + ", ".join(f"l{i} int, h{i} int" for i in axes)).option("header", True).csv(path)
    return flat.select("qid", F.array(*[f"l{i}" for i in axes]).alias("lo"), F.array(*[f"h{i}" for i in axes]).alias("hi"))


def read_updates(spark: SparkSession, path: str, spec: CubeSpec, fmt: str = "csv") -> DataFrame:
    """u1..un, delta, dcnt; a change without dcnt leaves the count of facts alone."""
    schema = ", ".join(f"u{i + 1} int" for i in range(spec.n)) + ", delta long, dcnt long"
    rows = spark.read.schema(schema).format(fmt).options(**({"header": True} if fmt == "csv" else {})).load(path)
    return rows.withColumn("dcnt", F.coalesce("dcnt", F.lit(0)))


def event_stream(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


#: More values than this make no dictionary axis: the numbering is broadcast.
DICTIONARY = 1_000_000


def dictionary(rows: DataFrame, column: str) -> DataFrame:
    """value, ordinal: the values of a column other than null, numbered in their order.
    Values are few by the bound of the axis; more raise an error."""
    values = rows.select(F.col(column).alias("value")).where("value is not null").distinct().limit(DICTIONARY + 1)
    out = values.withColumn("ordinal", (F.row_number().over(Window.orderBy("value")) - 1).cast("int"))
    if out.count() > DICTIONARY:
        raise ValueError(f"{column} has over {DICTIONARY} values; bucket it instead")
    return out


def step(column: str, low, width) -> Column:
    """Ordinal of a number by steps of `width` from `low`."""
    return F.floor((F.col(column) - F.lit(low)) / F.lit(width)).cast("int")


def months(column: str, year: int) -> Column:
    return ((F.year(column) - year) * 12 + F.month(column) - 1).cast("int")


def encode_dims(rows: DataFrame, dims: dict[str, DataFrame | Column]) -> DataFrame:
    """x1..xn in the order of `dims`, ahead of the rows' own columns. A dimension is an
    expression or the dictionary of a column; unknown and null values give null, which
    `build_base` leaves out."""
    out, own = rows, rows.columns
    for i, (name, dim) in enumerate(dims.items()):
        x = f"x{i + 1}"
        if isinstance(dim, Column):
            out = out.withColumn(x, dim)
        else:
            known = dim.select(F.col("value").alias("__value"), F.col("ordinal").alias(x))
            out = out.join(F.broadcast(known), F.col(name) == F.col("__value"), "left").drop("__value")
    return out.select(*[f"x{i + 1}" for i in range(len(dims))], *own)


def decode_dims(cells: DataFrame, dims: dict[str, DataFrame | None]) -> DataFrame:
    """Cells with the values of dictionary axes beside their ordinals."""
    out = cells
    for i, (name, dim) in enumerate(dims.items()):
        if dim is not None:
            out = out.join(F.broadcast(dim.select(F.col("ordinal").alias(f"x{i + 1}"), F.col("value").alias(name))), f"x{i + 1}", "left")
    return out
