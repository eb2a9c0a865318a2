"""Plans and choices of the operators around a cube."""

import pytest

from rangecube.operators import layouts as L
from rangecube.operators import query as Q
from rangecube.operators import update as U
from rangecube.operators.regions import mapped_region
from rangecube.queries import EXAMPLE
from rangecube.sources import store
from rangecube.sources.cubes import literal_grid
from rangecube.spec import CubeSpec

SPEC = CubeSpec((8, 8), ((2, 2), (2, 2)))


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_tile_filter_reaches_the_scan(spark, tmp_path):
    store.save_cube(literal_grid(spark, EXAMPLE), SPEC, str(tmp_path), "base", 0, width=2)
    got = store.tile_filter(store.load_cube(spark, str(tmp_path)), SPEC, [2, -3], [5, 99], 2)
    assert "GreaterThanOrEqual(tile,4)" in plan(got) and ", LessThanOrEqual(tile," in plan(got)  # the plan cuts long lists
    assert {(r.x1, r.x2) for r in got.collect()} == {(a, b) for a in range(2, 6) for b in range(8)}


def test_bucketed_lookups_do_not_move_the_cube(spark, tmp_path):
    spark.sql("DROP TABLE IF EXISTS stored_cells")
    store.save_bucketed(literal_grid(spark, EXAMPLE), SPEC, "stored_cells", 4)
    try:
        reads = Q.reads_of("prefix", spark.createDataFrame([(0, [1, 1], [5, 5])], "qid long, lo array<int>, hi array<int>"), SPEC)
        got = Q.fetch(reads, spark.table("stored_cells").hint("merge"), SPEC.axes)
        assert got.count() == 4 and plan(got).count("Exchange hashpartitioning") <= 1
    finally:
        spark.sql("DROP TABLE IF EXISTS stored_cells")


def test_way_of_updating():
    assert U.choose_way("prefix", CubeSpec((100, 100)), 2) == "cells"
    assert U.choose_way("prefix", CubeSpec((100, 100)), 100) == "delta_cube"
    assert U.choose_way("band", CubeSpec((128, 128), ((2, 2, 2), (2, 2, 2))), 5) == "cells"


def test_facts_off_the_grid(spark):
    new = spark.createDataFrame([(-1, 0, 9), (8, 0, 9), (None, 0, 9), (0, None, 9), (3, 3, None), (2, 2, 5)], "x1 int, x2 int, v long")
    deltas = U.facts_to_deltas(new, new.where("x1 = 2"), SPEC).collect()
    assert [tuple(r) for r in deltas] == [(3, 3, 0, 1)]
    grid = literal_grid(spark, EXAMPLE)
    old, want = L.build_prefix(grid, SPEC), L.build_prefix(L.densify(L.build_base(grid.select("x1", "x2", "v").unionByName(new), SPEC), SPEC), SPEC)
    for how in ("cells", "delta_cube", "auto"):
        got = U.apply_updates("prefix", old, U.facts_to_deltas(new, None, SPEC), SPEC, how)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_regions_are_for_small_cubes(spark):
    wide = CubeSpec((1 << 12, 1 << 12))
    with pytest.raises(ValueError):
        mapped_region("prefix", L.grid(spark, wide), L.grid(spark, wide), wide)


def test_scratch_is_shared(spark, monkeypatch):
    class Cluster:
        conf = type("C", (), {"get": staticmethod(lambda *a: None)})
        sparkContext = type("S", (), {"master": "spark://host:7077"})

    with pytest.raises(ValueError):
        store.shared_dir(Cluster, "x")
