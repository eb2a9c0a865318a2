"""Design spaces against brute force and the reference points."""

import itertools

import numpy as np
import pytest

from rangecube.plans import costs
from rangecube.plans import space as S
from rangecube.plans.designs import radix_lists
from rangecube.spec import CubeSpec


@pytest.mark.parametrize("cls,n,d", [("rect", 2, 7), ("rect", 3, 4), ("blocked", 2, 7), ("blocked", 3, 4), ("blocked", 2, 12), ("band", 2, 8), ("band", 3, 4)])
def test_costs_of_every_design(cls, n, d):
    space = S.space_of(cls, n, d, S.options(cls, d))
    at = space.chosen(0, space.count)
    assert [tuple(x) for x in sorted(at.tolist())] == list(itertools.combinations_with_replacement(range(len(space.options)), n))
    found = space.costs(at)
    for row, pick in enumerate(at):
        axes = [space.options[i] for i in pick]
        if cls == "blocked":
            closed = costs.blocked_costs((d,) * n, tuple(axes))
        else:
            spec = CubeSpec((d,) * n, tuple(x[1:] if cls == "band" else (x,) for x in axes))
            closed = costs.band_costs(spec) if cls == "band" else costs.rect_costs(spec)
        for m in ("e_query", "e_update", *([] if cls == "band" else ["w_update"]), *(["w_query"] if cls != "blocked" else [])):
            assert found[m][row] == pytest.approx(float(closed[m]))


def blocked_reads(box, b):
    out = 0
    for corner in itertools.product(*[[h] + ([lo - 1] if lo else []) for lo, h in box]):
        start = [x - x % q for x, q in zip(corner, b)]
        out += 1 + any(start) + sum(s > 0 and any(x != y for i, (x, y) in enumerate(zip(corner, start)) if i != j) for j, s in enumerate(start))
    return out


@pytest.mark.parametrize("d", [6, 9])
def test_blocked_worst_and_expected(d):
    space = S.space_of("blocked", 2, d, S.block_sizes(d))
    at = space.chosen(0, space.count)
    found = space.costs(at)
    boxes = list(itertools.product([(a, b) for a in range(d) for b in range(a, d)], repeat=2))
    for row, pick in enumerate(at):
        b = tuple(space.options[i] for i in pick)
        reads = [blocked_reads(x, b) for x in boxes]
        assert found["w_query"][row] == max(reads) and found["e_query"][row] == pytest.approx(np.mean(reads))
        if b != (d, d):
            touched = [costs.blocked_update_count((d, d), b, u) for u in itertools.product(range(d), repeat=2)]
            assert found["w_update"][row] == max(touched) and found["e_update"][row] == pytest.approx(np.mean(touched))


def test_reference_points():
    four = (128,) * 4
    # the overlay with entries that are always zero, by box sizes
    for boxes, q, u in (((1, 1, 1, 2), 54.3, 8.72e6), ((1, 1, 1, 4), 65.92, 4.629e6), ((1, 1, 2, 8), 81.43, 2.081e6), ((2, 2, 2, 4), 88.21, 9.124e5), ((16,) * 4, 93.04, 4.270e5)):
        c = costs.blocked_costs(four, boxes, zeros=True)
        assert float(c["e_query"]) == pytest.approx(q, rel=1e-3) and float(c["e_update"]) == pytest.approx(u, rel=1e-3)
        assert costs.blocked_costs(four, boxes)["e_query"] < c["e_query"]
    for n, d, best in ((4, 128, (7.94e6, 2.50e6)), (4, 512, (2.130e9, 7.275e8)), (5, 128, (7.878e8, 3.789e8)), (7, 128, (4.437e12, 3.402e12))):
        picks = [(x,) if x == d else (-(-d // x), x) for x in S.buffer_sizes(d)]
        space = S.space_of("band", n, d, picks)
        c = space.costs(space.chosen(0, space.count))
        for cells, want in zip((2048, 262_144), best):
            assert np.nanmin(np.where(c["min_cell"] <= cells, c["b_update"], np.inf)) <= want * 1.001


def test_skyline():
    rng = np.random.default_rng(2)
    x, y = rng.integers(0, 12, 200).astype(float), rng.integers(0, 12, 200).astype(float)
    x[5] = np.nan
    want = [i for i in range(200) if x[i] == x[i] and not any((x[j] <= x[i] and y[j] <= y[i]) and (x[j] < x[i] or y[j] < y[i]) for j in range(200))]
    assert sorted(S.skyline(x, y).tolist()) == want
    assert len(radix_lists(128)) == 15
