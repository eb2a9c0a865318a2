"""What the operators share: shared scratch space, materialising, components."""

from __future__ import annotations

import contextlib
import math
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shipping import ship  # noqa: F401  the operators take it from here


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the cluster names in spark.checkpoint.dir. Only in local
    mode, as in tests, a temporary folder does where that is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        sc = spark.sparkContext
        if not (sc.master == "local" or sc.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = getattr(sc, "_rangecube_scratch", None)
        if not root:
            root = "file://" + tempfile.mkdtemp(prefix="rangecube-scratch-")
            sc._rangecube_scratch = root
    return root.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{scratch_root(spark)}/{label}-{uuid.uuid4().hex}"


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Cut lineage: write a Parquet table in the shared folder and read it back."""
    spark = df.sparkSession
    path = scratch_path(spark, label)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files behind a materialised table that nothing reads any more."""
    path = getattr(df, "_scratch_path", None)
    if path:
        jvm = df.sparkSession._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


#: Bytes that go to a Python worker at once where whole texts or sets of shingles move.
BATCH_BYTES = 4 << 20


@contextlib.contextmanager
def small_batches(spark: SparkSession, most: int = BATCH_BYTES):
    """Jobs that run inside move at most about so many bytes at once to Python, or fewer
    if the session says so, as the executor, its buffers and the worker each hold a batch.
    All rows move."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    was = spark.conf.get(name, None)
    if was is None or not was.isdigit() or int(was) > most:
        spark.conf.set(name, str(most))
    try:
        yield
    finally:
        if was is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, was)


def shuffle_partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def groups_for(rows: int, per_group: int) -> int:
    return max(1, math.ceil(rows / per_group))


#: A key with more than one row in so many is hot; fewer keys than this can be.
HOT_SHARE = 4096


def join_skewed(rows: DataFrame, lookup: DataFrame, key: str, weight: str, total: int) -> DataFrame:
    """Inner join of `rows` with a stored `lookup` that has each key once and the
    number of rows of each key in `weight`. Hot keys, fewer than HOT_SHARE of them
    whatever the data, are broadcast, so their rows stay where they are; the rest is
    shuffled, whatever its size, so that plans don't change with it. Keys aren't null."""
    hot = F.col(weight) * HOT_SHARE > F.lit(total)
    few = lookup.where(hot)
    others = [c for c in lookup.columns if c != key]
    here = rows.join(F.broadcast(few), key)
    there = rows.join(F.broadcast(few.select(key)), key, "left_anti").join(lookup.where(~hot).hint("merge"), key)
    return here.unionByName(there.select(*rows.columns, *others))


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Connected components of an undirected graph given by its links.

    Two alternating star steps hang every node under its smallest known
    neighbour; each round is a pair of partial aggregations and equi joins and
    ends in a written table, so rounds are few, lineage is short and no task or
    driver holds more than its share. Returns (node, component): every node that
    has a link to another, and the smallest node it reaches.
    """
    spark = edges.sparkSession
    e = (
        edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v"))
        .where("u is not null and v is not null and u <> v")
        .distinct()
    )
    mark = F.count("*"), F.coalesce(F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.lit(0))
    e = materialize(e, "links")
    seen = tuple(e.agg(*mark).first())
    while seen[0]:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        root = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(root, "u")
            .select(F.explode(F.array(F.struct(F.col("u"), F.col("m")), F.struct(F.col("v").alias("u"), F.col("m")))).alias("x"))
            .select(F.col("x.u").alias("u"), F.col("x.m").alias("v"))
            .where("u <> v")
            .distinct()
        )
        old, e = e, materialize(small, "links")
        now = tuple(e.agg(*mark).first())
        discard(old)
        if now == seen:
            break
        seen = now
    stars = e.groupBy("u").agg(F.min("v").alias("v"))
    return stars.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
        e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )
