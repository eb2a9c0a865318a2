import pytest
from pyspark.sql import functions as F

from rangecube.functions.sql_api import register_cube, register_sql
from rangecube.operators import layouts as L
from rangecube.operators import query as Q
from rangecube.queries import EXAMPLE
from rangecube.sources import store
from rangecube.sources.cubes import literal_grid
from rangecube.spec import CubeSpec

SPEC = CubeSpec((8, 8), ((2, 2), (2, 2)))


def cells(df):
    return {(r.x1, r.x2): (r.v, r.cnt) for r in df.collect()}


def test_versions(spark, tmp_path):
    grid, path = literal_grid(spark, EXAMPLE), str(tmp_path / "cube")
    at = lambda day: F.lit(f"2024-01-0{day} 00:00:00").cast("timestamp")
    assert store.versions(spark, path).count() == 0
    store.save_cube(L.build_band(grid, SPEC), SPEC, path, "band", 0, at=at(1), width=4)
    more = grid.where("x1 = 3").selectExpr("x1", "x2", "v * 2 as v", "cnt")
    change = L.build_band(L.densify(more, SPEC), SPEC)
    for _ in range(2):  # a retried batch counts once
        store.append_deltas(change, SPEC, path, "band", 1, at=at(2), width=4)
    store.compact(spark, path, 2, at=at(3), width=4)
    new = grid.selectExpr("x1", "x2", "if(x1 = 3, v * 3, v) as v", "if(x1 = 3, 2, 1) as cnt")
    assert cells(store.load_cube(spark, path, "2024-01-01 12:00:00")) == cells(L.build_band(grid, SPEC))
    for when in ("2024-01-02 12:00:00", None):
        assert cells(store.load_cube(spark, path, when)) == cells(L.build_band(new, SPEC))
    assert store.load_spec(store.versions(spark, path).first().spec) == SPEC
    assert {r.tile for r in store.load_cube(spark, path).select("tile").distinct().collect()} == {0, 1, 2, 3}
    with pytest.raises(ValueError):
        store.load_cube(spark, path, "2023-01-01 00:00:00")


def test_sql_reads(spark):
    register_sql(spark)
    register_cube("example", L.build_band(literal_grid(spark, EXAMPLE), SPEC))
    boxes = [(0, [1, 2], [6, 5]), (1, [0, 0], [7, 7]), (2, [3, 3], [3, 3]), (3, [5, 0], [4, 7]), (4, [-2, 1], [90, 4])]
    q = spark.createDataFrame(boxes, "qid long, lo array<int>, hi array<int>")
    q.createOrReplaceTempView("asked")
    got = spark.sql(f"""SELECT qid, sum(r.w * c.v) AS total FROM asked, LATERAL range_reads(lo, hi, '{store.dump_spec(SPEC)}') r
        JOIN example_cells c ON c.x1 = r.at[0] AND c.x2 = r.at[1] GROUP BY qid""").collect()
    want = Q.range_sum("band", spark.table("example_cells"), q, SPEC).where("cells_read > 0").collect()
    assert {r.qid: r.total for r in got} == {r.qid: r.total for r in want} and {r.qid: r.total for r in got}[0] == 96
