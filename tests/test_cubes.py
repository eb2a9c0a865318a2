import itertools

import pytest

from rangecube.functions.decompose import digits, parent_of, reach_of, undigits
from rangecube.operators import layouts as L
from rangecube.operators import query as Q
from rangecube.operators import update as U
from rangecube.plans import costs
from rangecube.plans import designs as D
from rangecube.queries import EXAMPLE
from rangecube.sources.cubes import literal_grid
from rangecube.spec import CubeSpec, NotInvertible
from pyspark.sql import functions as F

TALL, LOW = CubeSpec((8, 8), ((2, 2), (2, 2))), CubeSpec((8, 8), ((4,), (4,)))
# The band grid of the example under bases 2,2,2 on both axes.
BAND = """3 5 6 2 13 4 10 3|7 15 12 20 26 37 34 39|9 12 26 11 40 14 65 10|3 17 6 22 14 33 21 39
|19 16 23 19 80 23 43 19|2 21 8 33 15 46 28 48|6 24 42 32 34 40 102 23|2 30 8 42 13 54 23 47"""


@pytest.fixture(scope="module")
def grid(spark):
    return literal_grid(spark, EXAMPLE).cache()


@pytest.fixture(scope="module")
def boxes(spark):
    ends = [(a, b) for a in range(8) for b in range(a, 8)]
    rows = [(i, [a[0], b[0]], [a[1], b[1]]) for i, (a, b) in enumerate(itertools.product(ends, ends))]
    return spark.createDataFrame(rows, "qid long, lo array<int>, hi array<int>").cache()


@pytest.fixture(scope="module")
def truth(boxes):
    out = {}
    for r in boxes.collect():
        out[r.qid] = sum(EXAMPLE[i][j] for i in range(r.lo[0], r.hi[0] + 1) for j in range(r.lo[1], r.hi[1] + 1))
    return out


def cells(df):
    return {(r.x1, r.x2): r.v for r in df.collect()}


def test_hierarchy_examples(spark, grid):
    row = spark.range(22, 23).select(digits(F.col("id"), (4, 6)).alias("a"), digits(F.col("id"), (2, 3, 4)).alias("b"), undigits(digits(F.col("id"), (2, 3, 4)), (2, 3, 4)).alias("c")).first()
    assert (row.a, row.b, row.c) == ([3, 4], [1, 2, 2], 22)
    got = {(r.x1, r.x2): ((r.p1, r.p2), (r.r1, r.r2)) for r in grid.select("x1", "x2", *[c.alias(f"p{i + 1}") for i, c in enumerate(parent_of(TALL))], *[c.alias(f"r{i + 1}") for i, c in enumerate(reach_of(TALL))]).collect()}
    assert got[0, 2][0] == got[2, 0][0] == got[2, 2][0] == (0, 0) and got[2, 3][0] == (2, 2) and got[0, 0][0] == (None, None)
    assert got[0, 0][1] == (3, 3) and got[4, 2][1] == (5, 3) and got[6, 3][1] == (6, 3)
    assert TALL.census() == [48, 12, 4]


def test_stored_values(grid):
    assert cells(L.build_band(grid, TALL)) == {(i, j): int(v) for i, r in enumerate(BAND.replace("\n", "").split("|")) for j, v in enumerate(r.split())}
    prefix = cells(L.build_prefix(grid, TALL))
    assert (prefix[7, 7], prefix[6, 5], prefix[0, 1]) == (229, 154, 8)
    assert cells(L.tiled_scan(grid, TALL, 3)) == prefix
    local = cells(L.build_local(grid, TALL, (4, 4)))
    assert (local[1, 7], local[3, 3], local[4, 4]) == (33, 51, 3)
    over = {(r.face, r.y1, r.y2): r.v for r in L.build_overlay(L.build_prefix(grid, TALL), TALL, (4, 4)).collect()}
    assert (over[0, 0, 4], over[0, 4, 0], over[0, 4, 4]) == (11, 15, 77)
    assert sorted([over[1, 4, y] for y in (5, 6, 7)] + [over[2, y, 4] for y in (5, 6, 7)]) == sorted([19, 32, 50, 14, 32, 42])


@pytest.mark.parametrize("spec", [TALL, LOW, CubeSpec((8, 8), ((2, 2), (3, 1))), CubeSpec((8, 8), ((2,), (2, 2)))])
@pytest.mark.parametrize("layout", ["base", "prefix", "rect", "band"])
def test_all_boxes(grid, boxes, truth, layout, spec):
    rows = Q.range_sum(layout, L.build(layout, grid, spec), boxes, spec).collect()
    assert {r.qid: r.total for r in rows} == truth
    if spec is TALL and layout in ("rect", "band"):
        mean, most = sum(r.cells_read for r in rows) / 1296, max(r.cells_read for r in rows)
        assert (round(mean, 4), most) == {"rect": (6.6296, 25), "band": (7.9012, 12)}[layout]


def test_blocked_boxes(grid, boxes, truth):
    local, over = L.build_local(grid, TALL, (4, 2)), L.build_overlay(L.build_prefix(grid, TALL), TALL, (4, 2))
    rows = Q.range_sum_blocked(local, over, boxes, TALL, (4, 2)).collect()
    assert {r.qid: r.total for r in rows} == truth
    assert abs(sum(r.cells_read for r in rows) / 1296 - float(costs.blocked_costs((8, 8), (4, 2))["e_query"])) < 1e-9


@pytest.mark.parametrize("layout", ["prefix", "rect", "band"])
def test_every_change(spark, grid, layout):
    changes = spark.createDataFrame([(i, j, 5, 0) for i in range(8) for j in range(8)], "u1 int, u2 int, delta long, dcnt long")
    for spec in (TALL, CubeSpec((8, 8), ((2, 2), (3, 1)))):
        touched = U.affected(layout, changes, spec).select("u1", "u2", "x1", "x2").collect()
        assert len(touched) == len(set(touched))
        got = {}
        for r in touched:
            got[r.u1, r.u2] = got.get((r.u1, r.u2), 0) + 1
        closed = {"prefix": costs.prefix_costs, "rect": costs.rect_costs, "band": costs.band_costs}[layout](spec)
        assert abs(sum(got.values()) / 64 - float(closed["e_update"])) < 1e-9
        if closed["w_update"] is not None:
            assert max(got.values()) == closed["w_update"]
        if layout == "band":
            assert set(touched) == set(U.affected_band_descent(changes, spec).select("u1", "u2", "x1", "x2").collect())
        some = changes.where("(u1 * 3 + u2) % 5 = 0")
        new = grid.join(some.withColumnRenamed("u1", "x1").withColumnRenamed("u2", "x2"), ["x1", "x2"], "left").selectExpr("x1", "x2", "v + coalesce(delta, 0) as v", "cnt")
        for how in ("cells", "delta_cube"):
            assert cells(U.apply_updates(layout, L.build(layout, grid, spec), some, spec, how)) == cells(L.build(layout, new, spec))
    assert (0, 3, 0, 3) in [tuple(r) for r in U.affected("rect", changes, TALL).select("u1", "u2", "x1", "x2").collect()]


def test_costs_as_reported():
    near = lambda x, y: abs(float(x) - y) < 1e-4
    a, b = costs.band_costs(TALL), costs.band_costs(LOW)
    assert near(a["e_query"], 7.9012) and near(a["e_update"], 6.5625) and a["w_update"] == 19 and a["w_query"] == 12
    assert near(b["e_query"], 6.1235) and near(b["e_update"], 11.8125) and b["w_update"] == 34 and b["w_query"] == 8
    r = costs.rect_costs(LOW)
    assert near(r["e_query"], 4.4568) and r["w_query"] == 9 and near(r["e_update"], 6.25) and r["w_update"] == 16
    assert near(costs.rect_costs(TALL)["e_update"], 3.0)
    assert round(float(costs.prefix_costs(CubeSpec((128,) * 4))["e_update"])) == 17307680
    assert (costs.min_cell("rect", (8, 8), (4, 2)), costs.min_cell("band", (8, 8), (4, 2))) == (40, 8)
    assert near(costs.b_update("rect", (8, 8), (4, 2)), 0.75) and near(costs.b_update("band", (8, 8), (4, 2)), 8.25)
    assert [(n, float(x)) for n, x in (costs.prefix_layers(2, 8, 1), costs.prefix_layers(2, 8, 3))] == [(15, 12.25), (39, 3.515625)]
    # buffers of 1 MB and 8 KB at 4 bytes a cell, n = 4, D = 128
    assert near(float(costs.b_update("band", (128,) * 4, (6, 6, 6, 6))) / 1e6, 2.5) or abs(float(costs.b_update("band", (128,) * 4, (6,) * 4)) - 2.5e6) < 6e4


def test_designs(spark):
    rows = D.designs(spark, "band", 4, 128)
    best = {r.design for r in D.pareto(rows, "e_query", "e_update").collect()}
    assert "128 128 128 128" in best and len(best) == 10
    by_height = D.pareto(D.designs(spark, "band", 4, 128, equal_axes=True), "w_query", "w_update").groupBy("height").count().collect()
    assert sorted((r.height, r["count"]) for r in by_height) == [(h, 1) for h in range(1, 8)]
    assert D.choose_design(rows, 1e6).first().e_update <= 1e6


def test_only_invertible(grid, boxes):
    with pytest.raises(NotInvertible):
        Q.range_agg("prefix", L.build_prefix(grid, TALL), boxes, TALL, "max")


def test_stream_equals_batch(spark, grid, tmp_path):
    from rangecube.streaming.maintain import current_layout, maintain

    grid.select("x1", "x2", "v").repartition(4).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("x1 int, x2 int, v long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    maintain(stream, TALL, str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination()
    assert cells(current_layout(spark, "band", TALL, str(tmp_path / "out"))) == cells(L.build_band(grid, TALL))
