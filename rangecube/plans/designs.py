"""The space of designs, their trade-offs, and the choice of one."""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..spec import CubeSpec
from . import costs

SCHEMA = "cls string, n int, d int, design string, height int, e_query double, e_update double, w_query double, w_update double, min_cell double, b_update double"


def radix_lists(d: int, monotone: bool = True) -> list[tuple[int, ...]]:
    """Factor lists of d, bases over 1, most significant first; only those that don't
    increase if monotone."""
    out = []

    def go(rest: int, most: int, done: tuple[int, ...]) -> None:
        if rest == 1:
            if done:
                out.append(done)
            return
        for b in range(2, rest + 1):
            if rest % b == 0 and (not monotone or b <= most):
                go(rest // b, b if monotone else most, (*done, b))

    go(d, d, ())
    return sorted(out)


def block_lists(d: int) -> list[tuple[int, ...]]:
    """Lists for blocks of every size, whether or not it divides d, and the flat axis;
    without those that can't be in a least buffer. A buffer holds the product of the
    axes' anchors, and a change touches all less the product of what the axes hold
    below, so a block goes if another has no more anchors and holds more below."""
    held = {b: (-(-d // b), sum(v - v % b + 1 for v in range(d))) for b in range(1, d + 1)}
    beaten = lambda c, y: any(p <= c and q >= y and (p, q) != (c, y) for p, q in held.values())
    return sorted((-(-d // b), b) if b < d else (d,) for b, x in held.items() if not beaten(*x))


def _bands(n: int, d: int, picked):
    for axes in picked:
        spec = CubeSpec((d,) * n, tuple(x[1:] for x in axes))
        yield " ".join(",".join(map(str, x)) for x in axes), spec, costs.band_costs(spec)


def enumerate_designs(cls: str, n: int, d: int, monotone: bool = True, equal_axes: bool = False, lists: list[tuple[int, ...]] | None = None) -> Iterator[tuple[str, CubeSpec | tuple, dict]]:
    """Designs up to a permutation of the axes, as all axes are alike; bands of the given
    radix lists, if any."""
    divisors = [b for b in range(1, d + 1) if d % b == 0]
    pick = (lambda xs: [(x,) * n for x in xs]) if equal_axes else (lambda xs: itertools.combinations_with_replacement(xs, n))
    if cls == "band":
        yield from _bands(n, d, pick(lists or radix_lists(d, monotone)))
    elif cls == "rect":
        for boxes in pick(divisors):
            spec = CubeSpec((d,) * n, tuple((b,) for b in boxes))
            yield ",".join(map(str, boxes)), spec, costs.rect_costs(spec)
    else:
        for boxes in pick(divisors):
            yield ",".join(map(str, boxes)), boxes, costs.blocked_costs((d,) * n, boxes)


def _reached(n: int, d: int, lists: list[tuple[int, ...]], combos: np.ndarray) -> np.ndarray:
    """For each design what a change of some place touches, so its worst change touches
    no less. From the place 1, 1, ... each axis in turn moves to its best place."""
    steps = range(1, max(map(len, lists)))
    strides = [[math.prod(x[max(0, len(x) - k) :]) for k in range(len(steps) + 1)] for x in lists]
    places = [sorted({0, min(1, d - 1), *(s + 1 for s in x[1:] if s + 1 < d)}) for x in strides]
    most = max(map(len, places))
    at = np.array([x + [x[-1]] * (most - len(x)) for x in places])
    s = np.array(strides)
    left = np.maximum(0, d + -(-at[:, :, None] // s[:, None, 1:]) * -s[:, None, 1:])
    below, own = (-(-left // x[:, None, :]) for x in (s[:, :-1], s[:, 1:]))
    kind = np.int64 if d**n < 1 << 60 else object
    # one row of factors a place: the cells it precedes, and for each step those below and at anchors
    factors = np.concatenate([(d - at)[:, :, None], below, own], axis=2).astype(kind)
    sign = np.array([1] + [-1] * len(steps) + [1] * len(steps))
    out = []
    for part in np.array_split(combos, max(1, len(combos) // 5000)):
        chosen = np.stack([factors[part[:, i], 1] for i in range(n)], axis=1)
        for _ in range(2):
            for i in range(n):
                others = np.prod(np.delete(chosen, i, axis=1), axis=1)
                values = (factors[part[:, i]] * (others * sign)[:, None, :]).sum(axis=2)
                chosen[:, i] = factors[part[:, i], values.argmax(axis=1)]
        out.append((np.prod(chosen, axis=1) * sign).sum(axis=1))
    return np.concatenate(out)


def worst_optima(n: int, d: int) -> list[tuple[tuple[int, ...], ...]]:
    """Of all band designs, with a list of its own for each axis, those whose worst
    change touches least for their height. A design is left out without its exact cost
    only if one of its changes already touches more than the best of the height."""
    lists = radix_lists(d)
    combos = np.array(list(itertools.combinations_with_replacement(range(len(lists)), n)))
    height = np.array([len(x) for x in lists])[combos].max(axis=1)
    reached = _reached(n, d, lists, combos)
    out = []
    for h in sorted(set(height.tolist())):
        best, found = None, []
        some = np.flatnonzero(height == h)
        for i in some[np.argsort(reached[some], kind="stable")]:
            if best is not None and reached[i] > best:
                break
            axes = tuple(lists[j] for j in combos[i])
            worst = costs.band_costs(CubeSpec((d,) * n, tuple(x[1:] for x in axes)))["w_update"]
            if best is None or worst < best:
                best, found = worst, []
            if worst == best:
                found.append(axes)
        out += sorted(found)
    return out


def worst_designs(spark: SparkSession, n: int, d: int) -> DataFrame:
    return _table(spark, "band", n, d, _bands(n, d, worst_optima(n, d)))


def designs(spark: SparkSession, cls: str, n: int, d: int, **options) -> DataFrame:
    return _table(spark, cls, n, d, enumerate_designs(cls, n, d, **options))


def _table(spark: SparkSession, cls: str, n: int, d: int, found) -> DataFrame:
    rows = []
    for name, spec, c in found:
        boxes = spec if isinstance(spec, tuple) else tuple(s[1] for s in spec.strides)
        height = spec.height if isinstance(spec, CubeSpec) else 2
        flat = height == 1 or cls == "blocked" and min(boxes) >= d
        cell = costs.min_cell(cls, (d,) * n, boxes) if height == 2 and not flat else None
        upd = costs.b_update(cls, (d,) * n, boxes) if height == 2 and not flat else None
        num = lambda x: None if x is None else float(x)
        rows.append((cls, n, d, name, 1 if flat else height, *map(num, (c["e_query"], c["e_update"], c["w_query"], c["w_update"], cell, upd))))
    return spark.createDataFrame(rows, SCHEMA)


def pareto(df: DataFrame, x: str, y: str, keys: tuple[str, ...] = ("cls", "n", "d")) -> DataFrame:
    """Rows that no other beats: none is as good on both and better on one. Of equal x
    only the least y counts, and it must be under that of every smaller x."""
    known = df.where(F.col(x).isNotNull() & F.col(y).isNotNull())
    before = Window.partitionBy(*keys).orderBy(x).rowsBetween(Window.unboundedPreceding, -1)
    least = known.groupBy(*keys, x).agg(F.min(y).alias("__y")).withColumn("__before", F.min("__y").over(before))
    least = least.where(F.col("__before").isNull() | (F.col("__y") < F.col("__before")))
    return known.join(least, [*keys, x]).where(F.col(y) == F.col("__y")).select(*df.columns)


def choose_design(df: DataFrame, most_update: float) -> DataFrame:
    """Of the designs within the budget for changes the one with the cheapest queries."""
    return df.where(F.col("e_update") <= most_update).orderBy("e_query", "e_update", "cls", "design").limit(1)


def knee(df: DataFrame, x: str, y: str) -> DataFrame:
    """Of each class's graph the point farthest under the line between its ends, where
    both costs are taken by their logarithms and from 0 to 1."""
    w = Window.partitionBy("cls")
    part = lambda c: (F.log(c) - F.min(F.log(c)).over(w)) / (F.max(F.log(c)).over(w) - F.min(F.log(c)).over(w))
    scored = df.withColumn("__s", F.round(part(x) + part(y), 9))
    return scored.withColumn("__p", F.row_number().over(w.orderBy("__s", "design"))).where("__p = 1").drop("__s", "__p")
