"""Whole design spaces, costed on the executors.

All axes are alike, so a design is a multiset of per-axis choices: block sizes or radix
lists. Every cost is a sum of products of what each axis adds, so a task turns a range
of multiset numbers into choices and multiplies rows of small per-axis tables; nothing
is enumerated on the driver. A task may keep its own skyline, which leaves few rows for
the comparison of all.
"""

from __future__ import annotations

import itertools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..shipping import ship
from . import costs
from .designs import SCHEMA, _bands, pareto, radix_lists, worst_optima

#: Multisets that a task costs at a time.
BLOCK = 200_000
COSTS = ["e_query", "e_update", "w_query", "w_update", "min_cell", "b_update"]
MEASURES = {"expected": ("e_query", "e_update"), "worst": ("w_query", "w_update"), "memory": ("min_cell", "b_update")}


def block_sizes(d: int, which: str = "all") -> list[int]:
    """Sizes 1..d, or those that divide d."""
    return [b for b in range(1, d + 1) if which == "all" or d % b == 0]


def buffer_sizes(d: int) -> list[int]:
    """Of the sizes with equally many blocks the smallest: with as much memory, it has
    the cheapest changes, as what changes touch in a block grows with its size."""
    return sorted({-(-d // b): b for b in range(d, 0, -1)}.values())


def _rect_axis(d: int, b: int) -> dict[str, float]:
    at, ends = np.arange(d), np.minimum(np.arange(d) // b * b + b, d)
    low, high = np.divmod(at, b), at // b
    # boxes lo..hi of the axis: an end a block, one more where lo is inside its block
    blocks = high[None, :] - low[0][:, None] + 1 + (low[1] != 0)[:, None]
    hits = blocks[np.triu_indices(d)]
    inner = np.maximum(ends - 1 - at, 0)  # places behind u in its block that aren't its end
    return {"hits": int(hits.sum()) / (d * (d + 1) // 2), "most": int(hits.max()), "rest": int((ends - at).sum()) / d, "size": min(b, d), "inner": d - -(-d // b), "far": int(inner.sum()) / d}


def _blocked_axis(d: int, b: int) -> dict[str, float]:
    b = min(b, d)
    starts = np.arange(0, d, b)
    box = np.minimum(starts + b, d) - starts
    r = len(starts)
    out = {"r": r, "rest": int((box * (box + 1) // 2).sum()), "le": int((starts + 1).sum()), "lt": int(starts.sum()), "le_box": int(((starts + 1) * box).sum()), "first": b / d, "on": r / d, "size": b}
    for u in (0, 1):
        u = min(u, d - 1)
        out |= {f"rest{u}": int(min(u - u % b + b, d) - u), f"le{u}": int((starts >= u).sum()), f"lt{u}": int((starts > u).sum()), f"is{u}": int(u % b == 0), f"box{u}": int(u % b == 0) * int(box[u // b]), f"after{u}": int(box[starts >= u].sum()), f"up{u}": d - u}
    if d == 1:
        out |= {k[:-1] + "1": v for k, v in list(out.items()) if k.endswith("0")}
    # two ends of an interval: those in the first box, behind it, and at the start of a box
    inside = [(int(v >= b), int(v % b != 0)) for v in range(d)]
    near = {*sorted(range(d), key=lambda v: inside[v])[-2:], *sorted(range(d), key=lambda v: inside[v][::-1])[-2:]}
    pairs = {tuple(sorted((inside[p], inside[q]))) for p, q in itertools.combinations(sorted(near), 2)} or {((0, 0),)}
    best = sorted(pairs, key=lambda p: (sum(map(sum, p)), p), reverse=True)[:2]
    for k in range(2):
        p = best[min(k, len(best) - 1)]
        out |= {f"ends{k}": len(p), f"front{k}": sum(1 - s for s, _ in p), f"behind{k}": sum(s for s, _ in p), f"off{k}": sum(1 - o for _, o in p)}
    return out


def _band_axis(d: int, radices: tuple[int, ...], levels: int) -> dict[str, float]:
    own = (1,) * (levels - len(radices)) + tuple(radices)
    strides = [math.prod(own[len(own) - k :]) for k in range(levels + 1)]
    v, out = np.arange(d), {"height": len(radices) if radices != (d,) else 1, "roots": -(-d // own[-1])}
    for k in range(1, levels):
        lower = v[:: strides[k - 1]]
        out |= {f"zero{k}": int((v // strides[k - 1] % own[levels - k] == 0).sum()), f"below{k}": int((lower - lower % strides[k] + 1).sum()), f"own{k}": int((v[:: strides[k]] + 1).sum())}
    return out


class Space:
    """The designs of one class over n axes of d cells."""

    def __init__(self, cls: str, n: int, d: int, options: list):
        self.cls, self.n, self.d, self.options = cls, n, d, options
        self.levels = max(map(len, options)) if cls == "band" else 2
        axis = {"rect": _rect_axis, "blocked": _blocked_axis, "band": lambda d, x: _band_axis(d, x, max(2, self.levels))}[cls]
        rows = [axis(d, x) for x in options]
        self.table = {k: np.array([float(r[k]) for r in rows]) for k in rows[0]}
        self.labels = [",".join(map(str, x)) if cls == "band" else str(x) for x in options]
        m = len(options)
        # choose(c, i) for every c that can be the i-th largest of a combination
        self.ranks = [np.array([math.comb(c, i) for c in range(m + n)]) for i in range(n + 1)]
        self.count = math.comb(m + n - 1, n)

    def chosen(self, a: int, b: int) -> np.ndarray:
        """The choices of the multisets numbered a..b-1, ascending in each row."""
        rest, cols = np.arange(a, b), []
        for i in range(self.n, 0, -1):
            c = np.searchsorted(self.ranks[i], rest, "right") - 1
            rest = rest - self.ranks[i][c]
            cols.append(c - (i - 1))
        return np.stack(cols[::-1], axis=1)

    def costs(self, at: np.ndarray, measure: str | None = None) -> dict[str, np.ndarray]:
        """Columns of costs; with `measure` worst cases are only computed for "worst"."""
        n, d, cells, none = self.n, float(self.d), float(self.d) ** self.n, np.full(len(at), np.nan)

        def product(*names, skip=()):
            """Product over the axes of one table, or of one table an axis."""
            out = None
            for i in range(n):
                if i not in skip:
                    f = self.table[names[i if len(names) > 1 else 0]][at[:, i]]
                    out = f if out is None else out * f
            return np.ones(len(at)) if out is None else out

        if self.cls == "rect":
            e_query, w_query, e_update, w_update = product("hits"), product("most"), product("rest"), product("size")
            return {"e_query": e_query, "e_update": e_update, "w_query": w_query, "w_update": w_update, "min_cell": cells - product("inner"), "b_update": product("far"), "height": np.full(len(at), 2)}
        if self.cls == "band":
            height = self.table["height"][at].max(axis=1)
            total, corner = (d * (d + 1) / 2) ** n, (2 / (d + 1)) ** n
            kept, touched = height * cells, total
            for k in range(1, self.levels):  # steps of the ladder, up to the tallest axis
                kept = kept - np.where(k < height, product(f"zero{k}"), 0)
                touched = touched - np.where(k < height, product(f"below{k}") - product(f"own{k}"), 0)
            leaves = total - product("below1") if self.levels > 1 else none
            flat = height == 1
            return {"e_query": kept * corner, "e_update": touched / cells, "w_query": height * 2.0**n, "w_update": np.where(flat, cells, np.nan), "min_cell": np.where(flat, np.nan, product("roots")), "b_update": np.where(flat, np.nan, leaves / cells), "height": height}
        t = self.table
        reads = 2 - product("first")
        touched = product("rest") + (product("le") - product("r"))
        held = product("r") - 1
        for j in range(n):
            reads = reads + (1 - t["first"][at[:, j]]) * (1 - product("on", skip=(j,)))
            face = product(*["rest" if i < j else "lt" if i == j else "half" for i in range(n)]) if "half" in t else None
            less = product(*["whole" if i < j else "lt" if i == j else "le_box" for i in range(n)])
            touched = touched + (face - less)
            held = held + (t["r"][at[:, j]] - 1) * (d ** (n - 1) - product("r", skip=(j,)))
        flat = (t["size"][at] >= self.d).all(axis=1)
        out = {"e_query": (2 * d / (d + 1)) ** n * reads, "e_update": touched / cells, "min_cell": np.where(flat, np.nan, held), "b_update": np.where(flat, np.nan, product("rest") / cells), "height": np.where(flat, 1, 2)}
        if measure not in (None, "worst"):
            return out | {"w_query": none, "w_update": none}
        worst = None
        for place in itertools.product((0, 1), repeat=n):
            one = lambda name: [f"{name}{u}" for u in place]
            c = product(*one("rest")) + product(*one("le")) - product(*one("is"))
            for j in range(n):
                face = product(*[f"rest{u}" if i < j else f"lt{u}" if i == j else f"up{u}" for i, u in enumerate(place)])
                less = product(*[f"box{u}" if i < j else f"lt{u}" if i == j else f"after{u}" for i, u in enumerate(place)])
                c = c + (face - less)
            worst = c if worst is None else np.maximum(worst, c)
        most = None
        for pick in itertools.product((0, 1), repeat=n):
            one = lambda name: [f"{name}{k}" for k in pick]
            ends = product(*one("ends"))
            c = 2 * ends - product(*one("front"))
            for j in range(n):
                c = c + t[f"behind{pick[j]}"][at[:, j]] * (product(*one("ends"), skip=(j,)) - product(*one("off"), skip=(j,)))
            most = c if most is None else np.maximum(most, c)
        return out | {"w_query": most, "w_update": worst}


def skyline(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Indices of the points that no other beats."""
    known = np.flatnonzero(~np.isnan(x) & ~np.isnan(y))
    order = known[np.lexsort((y[known], x[known]))]
    xs, ys = x[order], y[order]
    first = np.r_[True, xs[1:] != xs[:-1]] if len(xs) else np.zeros(0, bool)
    group = np.maximum.accumulate(np.where(first, np.arange(len(xs)), 0)) if len(xs) else np.zeros(0, int)
    before = np.r_[np.inf, np.minimum.accumulate(ys)][group] if len(xs) else ys
    return order[(ys == ys[group]) & (ys < before)] if len(xs) else order


def _costed(space: Space, measure: str | None):
    names = ["cls", "n", "d", "design", "height", *COSTS]

    def run(batches):
        for batch in batches:
            for block in batch.column(0).to_pylist():
                a = block * BLOCK
                at = space.chosen(a, min(a + BLOCK, space.count))
                c = space.costs(at, measure)
                if measure:
                    keep = skyline(*(c[k] for k in MEASURES[measure]))
                    at, c = at[keep], {k: v[keep] for k, v in c.items()}
                sep = " " if space.cls == "band" else ","
                designs = [sep.join(space.labels[i] for i in row) for row in at.tolist()]
                m = len(at)
                cols = [pa.array([space.cls] * m, pa.string()), pa.array(np.full(m, space.n, np.int32)), pa.array(np.full(m, space.d, np.int32)), pa.array(designs, pa.string()), pa.array(c["height"].astype(np.int32))]
                yield pa.RecordBatch.from_arrays([*cols, *[pa.array(c[k], from_pandas=True) for k in COSTS]], names)

    return run


def options(cls: str, d: int, which: str = "all") -> list:
    """Per-axis choices: radix lists that don't increase, or block sizes."""
    return radix_lists(d) if cls == "band" else block_sizes(d, which)


def space_of(cls: str, n: int, d: int, picks: list) -> Space:
    s = Space(cls, n, d, picks)
    if cls == "blocked":  # constants as tables, so that products take one table an axis
        s.table["half"], s.table["whole"] = np.full(len(picks), d * (d + 1) / 2), np.full(len(picks), float(d))
    return s


def design_space(spark: SparkSession, cls: str, n: int, d: int, picks: list | None = None, measure: str | None = None) -> DataFrame:
    """Every design of a class with its costs, or with `measure` what is left of it in
    the tasks' skylines. Worst changes of bands need a search: see `worst_optima`."""
    ship(spark)
    space = space_of(cls, n, d, picks or options(cls, d))
    blocks = -(-space.count // BLOCK)
    parts = min(blocks, 4 * spark.sparkContext.defaultParallelism)
    return spark.range(0, blocks, 1, max(1, parts)).mapInArrow(_costed(space, measure), SCHEMA)


def tradeoff(spark: SparkSession, measure: str, n: int, d: int, which: str = "all", classes: tuple[str, ...] = ("blocked", "rect", "band")) -> DataFrame:
    """The optimal designs of each class: expected or worst cells of queries against
    those of changes, or memory against changes outside the buffer."""
    out = None
    for cls in classes:
        if measure == "worst" and cls == "band":
            from .designs import _table

            df = _table(spark, "band", n, d, _bands(n, d, worst_optima(n, d)))
        else:
            picks = None
            if measure == "memory":
                picks = [(x,) if x == d else (-(-d // x), x) for x in buffer_sizes(d)] if cls == "band" else buffer_sizes(d)
            elif cls != "band":
                picks = options(cls, d, which)
            df = design_space(spark, cls, n, d, picks, measure)
        out = df if out is None else out.unionByName(df)
    return pareto(out, *MEASURES[measure])


def layers(spark: SparkSession, n: int, d: int) -> DataFrame:
    """The graph of the prefix class: cells of its k outermost layers against what a
    change touches beyond them, for every k."""
    rows = [(k, float(cells), float(touched)) for k in range(1, d + 1) for cells, touched in [costs.prefix_layers(n, d, k)]]
    return spark.createDataFrame(rows, "k int, min_cell double, b_update double")
