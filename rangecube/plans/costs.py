"""Cells that queries and changes touch, in closed form, over the uniform population
of all boxes and all single-cell changes. Exact integers and fractions throughout."""

from __future__ import annotations

import itertools
import math
from fractions import Fraction
from functools import lru_cache

import numpy as np

from ..spec import CubeSpec


def _ceil(a: int, b: int) -> int:
    return -(-a // b)


def _ends(d: int) -> Fraction:
    """Expected ends of an interval: two, or one where it starts at 0."""
    return Fraction(2 * d, d + 1)


def base_costs(spec: CubeSpec) -> dict:
    return {"space": spec.cells, "e_query": math.prod(Fraction(d + 2, 3) for d in spec.sizes), "w_query": spec.cells, "e_update": Fraction(1), "w_update": 1}


def prefix_costs(spec: CubeSpec) -> dict:
    return {
        "space": spec.cells,
        "e_query": math.prod(_ends(d) for d in spec.sizes),
        "w_query": math.prod(min(2, d) for d in spec.sizes),
        "e_update": math.prod(Fraction(d + 1, 2) for d in spec.sizes),
        "w_update": spec.cells,
    }


def band_update_count(spec: CubeSpec, u) -> int:
    """Cells that a change of u touches: those it precedes, less those whose parent it
    precedes too."""
    n = math.prod(d - x for d, x in zip(spec.sizes, u))
    for k in range(1, spec.height):
        below, own = 1, 1
        for d, s, x in zip(spec.sizes, spec.strides, u):
            first = _ceil(x, s[k]) * s[k]  # the least anchor that u precedes
            below *= _ceil(max(0, d - first), s[k - 1])
            own *= _ceil(max(0, d - first), s[k])
        n -= below - own
    return n


@lru_cache(maxsize=None)
def _band_axis(d: int, s: tuple[int, ...], r: tuple[int, ...]) -> tuple:
    """What an axis adds to the band costs for each step k: values with digit k zero,
    reach below and at the anchors, and the places where the worst change may lie with
    the cells it precedes there."""
    m = len(r)
    zero = [sum(1 for v in range(d) if v // s[k - 1] % r[m - k] == 0) for k in range(1, m)]
    below = [sum(v - v % s[k] + 1 for v in range(0, d, s[k - 1])) for k in range(1, m)]
    own = [sum(v + 1 for v in range(0, d, s[k])) for k in range(1, m)]
    places = sorted({0, *(t * s[k] + 1 for k in range(1, m) for t in range(2) if t * s[k] + 1 < d)})
    left = [max(0, d - _ceil(x, s[k]) * s[k]) for k in range(1, m) for x in places]
    at = [left[i * len(places) : (i + 1) * len(places)] for i in range(m - 1)]
    counts = [([_ceil(y, s[k - 1]) for y in at[k - 1]], [_ceil(y, s[k]) for y in at[k - 1]]) for k in range(1, m)]
    return zero, below, own, [d - x for x in places], counts


def _band_worst(spec: CubeSpec, axes: list[tuple]) -> int:
    """The most cells that a change at one of the candidate places touches. Axes that
    are alike are taken up to their order."""
    groups: dict[int, list[int]] = {}
    for i, a in enumerate(axes):
        groups.setdefault(id(a), []).append(i)
    picks = [list(itertools.combinations_with_replacement(range(len(axes[g[0]][3])), len(g))) for g in groups.values()]
    order = [i for g in groups.values() for i in g]
    at = np.array([sum(c, ()) for c in itertools.product(*picks)])
    kind = np.int64 if spec.cells < 1 << 62 else object

    def product(values) -> np.ndarray:
        out = np.ones(len(at), kind)
        for col, i in enumerate(order):
            out = out * np.array(values(axes[i]), kind)[at[:, col]]
        return out

    n = product(lambda a: a[3])
    for k in range(spec.height - 1):
        n = n - product(lambda a, k=k: a[4][k][0]) + product(lambda a, k=k: a[4][k][1])
    return int(n.max())


def band_costs(spec: CubeSpec) -> dict:
    m = spec.height
    axes = [_band_axis(d, s, r) for d, s, r in zip(spec.sizes, spec.strides, spec.radices)]
    # cells whose chain is shorter by the step k
    zero = sum(math.prod(a[0][k] for a in axes) for k in range(m - 1))
    e_query = math.prod(Fraction(2, d + 1) for d in spec.sizes) * (spec.cells * m - zero)
    total = math.prod(d * (d + 1) // 2 for d in spec.sizes)
    total -= sum(math.prod(a[1][k] for a in axes) - math.prod(a[2][k] for a in axes) for k in range(m - 1))
    worst = _band_worst(spec, axes) if m > 1 else spec.cells
    return {"space": spec.cells, "e_query": e_query, "w_query": m * math.prod(min(2, d) for d in spec.sizes), "e_update": Fraction(total, spec.cells), "w_update": worst}


def rect_update_count(spec: CubeSpec, u) -> int:
    """Cells that a change of u touches: per level those between u and the end of its
    block whose parent precedes u, and u itself if it is a root."""
    n = int(all(x % s[spec.height - 1] == 0 for x, s in zip(u, spec.strides)))
    for k in range(1, spec.height):
        cells, is_anchor = 1, True
        for d, s, x in zip(spec.sizes, spec.strides, u):
            end = min(x - x % s[k] + s[k], d)
            cells *= max(0, _ceil(end, s[k - 1]) - _ceil(x, s[k - 1]))
            is_anchor = is_anchor and x % s[k] == 0
        n += cells - is_anchor
    return n


@lru_cache(maxsize=None)
def _rect_axis(d: int, b: int) -> tuple[int, int]:
    """Ends that all intervals of an axis give with blocks of b, and the most of one."""
    hits = sum((lo % b != 0) * (d - lo) + sum(hi // b - lo // b + 1 for hi in range(lo, d)) for lo in range(d))
    return hits, max((d - 1) // b - lo // b + 1 + (lo % b != 0) for lo in range(min(b + 1, d)))


def rect_costs(spec: CubeSpec) -> dict:
    """Queries of height 2 in closed form, None for taller ones; changes of any."""
    e_query = w_query = None
    if spec.height <= 2:
        e_query, w_query = Fraction(1), 1
        for d, s in zip(spec.sizes, spec.strides):
            b = s[1] if spec.height == 2 else 1
            boxes = d * (d + 1) // 2
            hits, most = _rect_axis(d, b)
            e_query *= Fraction(hits, boxes)
            w_query *= most
    total = math.prod(_ceil(d, s[spec.height - 1]) for d, s in zip(spec.sizes, spec.strides))
    for k in range(1, spec.height):
        # cells c of multiples of s[k-1] in a block less the anchor, changes u between
        pairs = at_anchor = 1
        for d, s in zip(spec.sizes, spec.strides):
            pairs *= sum(c % s[k] + 1 for c in range(0, d, s[k - 1]))
            at_anchor *= _ceil(d, s[k])
        total += pairs - at_anchor
    # the worst change lies in the first top block: at 0, or just behind a stride
    places = [sorted({0, *(x + 1 for x in s[:-1] if x + 1 < d)}) for d, s in zip(spec.sizes, spec.strides)]
    w_update = max(rect_update_count(spec, u) for u in itertools.product(*places))
    return {"space": spec.cells, "e_query": e_query, "w_query": w_query, "e_update": Fraction(total, spec.cells), "w_update": w_update}


def blocked_update_count(sizes, boxes, u) -> int:
    """Local cells, anchors and face entries that a change of u touches."""
    rest = [min(x - x % b + b, d) - x for d, b, x in zip(sizes, boxes, u)]
    later = [[a for a in range(0, d, b) if a >= x] for d, b, x in zip(sizes, boxes, u)]
    at_start = [x % b == 0 for b, x in zip(boxes, u)]
    n = math.prod(rest) + math.prod(map(len, later)) - all(at_start)
    for j, (d, b, x) in enumerate(zip(sizes, boxes, u)):
        face = less = sum(a > x for a in range(0, d, b))
        for i, y in enumerate(u):
            if i != j:
                box = [min(a + boxes[i], sizes[i]) - a for a in later[i]]
                face *= rest[i] if i < j else sizes[i] - y
                less *= (at_start[i] and box[0]) if i < j else sum(box)
        n += face - less
    return n


def blocked_costs(sizes: tuple[int, ...], boxes: tuple[int, ...], zeros: bool = False) -> dict:
    """Boxes of any sizes. Anchors and faces that are always zero, those with nothing
    before the box on their axis, are neither stored nor read, unless `zeros`. One box
    of everything is the prefix grid."""
    n, cells, boxes = len(sizes), math.prod(sizes), tuple(min(b, d) for b, d in zip(boxes, sizes))
    starts = [range(0, d, b) for d, b in zip(sizes, boxes)]
    first = [Fraction(0) if zeros else Fraction(b, d) for d, b in zip(sizes, boxes)]
    on = [Fraction(len(s), d) for d, s in zip(sizes, starts)]
    if boxes == tuple(sizes):
        return prefix_costs(CubeSpec(tuple(sizes)))
    reads = 2 - math.prod(first) + sum((1 - first[j]) * (1 - math.prod(on[i] for i in range(n) if i != j)) for j in range(n))
    box = [[min(a + b, d) - a for a in s] for s, b, d in zip(starts, boxes, sizes)]
    rest = [sum(x * (x + 1) // 2 for x in y) for y in box]
    le = [sum(a + 1 for a in s) for s in starts]
    total = math.prod(rest) + math.prod(le) - math.prod(map(len, starts))
    for j in range(n):
        face = less = sum(starts[j])
        for i, d in enumerate(sizes):
            if i != j:
                face *= rest[i] if i < j else d * (d + 1) // 2
                less *= d if i < j else sum((a + 1) * x for a, x in zip(starts[i], box[i]))
        total += face - less
    worst = max(blocked_update_count(sizes, boxes, u) for u in itertools.product(*[sorted({0, min(1, d - 1)}) for d in sizes]))
    most = (n + 2) * math.prod(min(2, d) for d in sizes)  # a bound: reached where boxes have two places off their start
    return {"space": cells + min_cell("blocked", sizes, boxes, zeros), "e_query": math.prod(_ends(d) for d in sizes) * reads, "w_query": most, "e_update": Fraction(total, cells), "w_update": worst}


def min_cell(cls: str, sizes, boxes, zeros: bool = False) -> int:
    """Cells to keep in memory so that a query reads at most 2**n others. Overlays have
    no entries that are always zero, unless `zeros`."""
    n, r = len(sizes), [_ceil(d, b) for d, b in zip(sizes, boxes)]
    if cls == "blocked":
        faces = sum((r[j] - (not zeros)) * (math.prod(sizes[i] for i in range(n) if i != j) - math.prod(r[i] for i in range(n) if i != j)) for j in range(n))
        return math.prod(r) - (not zeros) + faces
    if cls == "rect":
        return math.prod(sizes) - math.prod(d - x for d, x in zip(sizes, r))
    return math.prod(r)


def megabytes(cells: float) -> float:
    """Memory of cells of four bytes."""
    return 4 * cells / 2**20


def b_update(cls: str, sizes, boxes) -> Fraction:
    """Expected cells outside the buffer that a change touches, height-2 designs."""
    if cls in ("blocked", "rect"):  # what lies behind the change in its box, or of that what isn't an end
        out = Fraction(1)
        for d, b in zip(sizes, boxes):
            ends = [min(u - u % b + b, d) - (cls == "rect") for u in range(d)]
            out *= Fraction(sum(max(0, e - u) for u, e in zip(range(d), ends)), d)
        return out
    # the leaves whose parent the change doesn't precede
    spec = CubeSpec(tuple(sizes), tuple((b,) for b in boxes))
    roots = math.prod(sum(v + 1 for v in range(0, d, b)) for d, b in zip(sizes, boxes))
    return band_costs(spec)["e_update"] - Fraction(roots, spec.cells)


def prefix_layers(n: int, d: int, k: int) -> tuple[int, Fraction]:
    """Cells of the k outermost layers, and what a change touches outside them."""
    return d**n - (d - k) ** n, Fraction((d - k) * (d - k + 1), 2 * d) ** n
