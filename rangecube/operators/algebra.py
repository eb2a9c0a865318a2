"""Aggregates with an inverse over the prefix and band layouts: sums, exclusive or,
and variance from sums. Users add their own as an InvertibleAgg."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.decompose import level_of, parent_of
from ..plans.rewrite import chains, corners
from ..spec import CubeSpec
from .layouts import grid


@dataclass(frozen=True)
class InvertibleAgg:
    """total: the aggregate of a column; minus: its inverse; signed: a value read with
    weight 1 or -1; zero: what an empty box gives."""

    total: Callable[[Column], Column]
    minus: Callable[[Column, Column], Column]
    signed: Callable[[Column, Column], Column]
    zero: int = 0


SUM = InvertibleAgg(F.sum, lambda a, b: a - b, lambda v, w: v * w)
XOR = InvertibleAgg(F.bit_xor, lambda a, b: a.bitwiseXOR(b), lambda v, w: v)


def build_measures(facts: DataFrame, spec: CubeSpec, measures: dict[str, tuple[str, InvertibleAgg]], layout: str = "prefix") -> DataFrame:
    """The dense prefix or band layout of several measures, each a SQL expression over
    the facts; nulls count as the zero."""
    taken = facts.select(*spec.axes, *[F.expr(c).alias(m) for m, (c, _) in measures.items()])
    wide = {m: "decimal(38,0)" if t.startswith("decimal") else "bigint" for m, t in taken.dtypes if m in measures}

    def fit(c: Column, m: str) -> Column:
        return F.coalesce(c, F.lit(measures[m][1].zero)).cast(wide[m]).alias(m)

    cells = taken.groupBy(*spec.axes).agg(*[fit(a.total(F.col(m)), m) for m, (_, a) in measures.items()])
    df = grid(facts.sparkSession, spec).join(cells, spec.axes, "left").select(*spec.axes, *[fit(F.col(m), m) for m in measures])
    for x in spec.axes:
        w = Window.partitionBy(*[y for y in spec.axes if y != x]).orderBy(x).rowsBetween(Window.unboundedPreceding, 0)
        df = df.select(*spec.axes, *[fit(a.total(F.col(m)).over(w), m) for m, (_, a) in measures.items()])
    if layout == "prefix" or spec.height == 1:
        return df
    p = [f"p{i + 1}" for i in range(spec.n)]
    above = df.where(level_of(spec) > 1).select(*[F.col(x).alias(y) for x, y in zip(spec.axes, p)], *[F.col(m).alias(f"__{m}") for m in measures])
    cells = df.select("*", *[c.alias(y) for c, y in zip(parent_of(spec), p)]).join(above, p, "left")
    return cells.select(*spec.axes, *[fit(a.minus(F.col(m), fit(F.col(f"__{m}"), m)), m) for m, (_, a) in measures.items()])


def box_measures(cube: DataFrame, queries: DataFrame, spec: CubeSpec, measures: dict[str, tuple[str, InvertibleAgg]], layout: str = "prefix") -> DataFrame:
    """qid and the measures of each box, read together."""
    reads = corners(queries, spec)
    if layout == "band":
        reads = chains(reads, spec)
    got = reads.join(cube, spec.axes).groupBy("qid").agg(*[a.total(a.signed(F.col(m), F.col("w"))).alias(m) for m, (_, a) in measures.items()])
    zero = [F.coalesce(F.col(m), F.lit(a.zero)).alias(m) for m, (_, a) in measures.items()]
    return queries.select("qid").join(got, "qid", "left").select("qid", *zero)


def variance(n: Column, total: Column, squares: Column) -> Column:
    """Population variance from exact sums; null for an empty box."""
    n, total, squares = (c.cast("decimal(38,0)") for c in (n, total, squares))
    count = n.cast("double")
    return F.when(n != 0, (n * squares - total * total).cast("double") / (count * count))
