"""Optima of the registered design queries."""

from rangecube import design_queries, workloads  # noqa: F401
from rangecube.plans import designs as D
from rangecube.queries import QUERIES


def test_memory_points(spark):
    rows = QUERIES["pareto_memory"](spark, "").collect()
    assert {r.cls for r in rows} == {"blocked", "rect", "band"}
    best = lambda cells: min(r.b_update for r in rows if r.cls == "band" and r.min_cell <= cells)
    # 8 KB and 1 MB at 4 bytes a cell
    assert 7.9e6 < best(2048) < 8e6
    assert 2.45e6 < best(262_144) < 2.55e6


def test_no_block_is_missed(spark):
    whole = sorted([(-(-12 // b), b) for b in range(1, 12)] + [(12,)])
    points = [sorted((r.min_cell, r.b_update, r.design) for r in D.pareto(D.designs(spark, "band", 3, 12, lists=x), "min_cell", "b_update").collect()) for x in (whole, D.block_lists(12))]
    assert points[0] == points[1] and len(D.block_lists(12)) < len(whole)


def test_worst_optima_over_all_lists(spark):
    best = {}
    for name, spec, c in D.enumerate_designs("band", 3, 32):
        best.setdefault(spec.height, []).append((c["w_update"], name))
    want = sorted(name for x in best.values() for w, name in x if w == min(x)[0])
    assert want == sorted(" ".join(",".join(map(str, x)) for x in axes) for axes in D.worst_optima(3, 32))
    found = {q: {r.height: r.w_update for r in QUERIES[q](spark, "/root/testdata/sf0.001" if q == "band_orderings" else "").collect() if "cls" not in r or r.cls == "band"} for q in ("pareto_worst", "band_orderings", "worst_band_n4_d512")}
    assert found["pareto_worst"][2] == found["band_orderings"][2] == 19_849_474
    assert found["worst_band_n4_d512"][3] == 727_409_203
