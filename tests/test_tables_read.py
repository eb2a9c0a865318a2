"""Queries whose data were made up read a given table now: they follow its rows."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from rangecube import queries as Q
from rangecube.operators import update as U
from rangecube.queries import K1_TALL
from rangecube.spec import CubeSpec
from test_workloads import SF, ordered

ORDERS = ["affected_prefix", "affected_rect", "affected_band", "affected_band_descent", "affected_blocked"]
LINES = ["band_cube_fig5", "band_heights_n2_d16", "buffer_costs", "buffered_reads", "buffered_reads_blocked"]


@pytest.fixture(scope="module")
def fewer(spark, tmp_path_factory):
    """The tables with a part of their rows."""
    out = tmp_path_factory.mktemp("fewer")
    for t in ("orders", "lineitem"):
        spark.read.parquet(f"{SF}/{t}.parquet").where(f"{t[0]}_orderkey % 7 = 3").write.parquet(f"{out}/{t}.parquet")
    return str(out)


def twin(name, path):
    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        at = f"{path}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{at}{'/*.parquet' if os.path.isdir(at) else ''}'")
    got = con.execute(Q.ORACLES[name])
    names = [c[0] for c in got.description]
    return ordered(got.fetchall(), names), names


@pytest.mark.parametrize("name", ORDERS + LINES)
def test_follows_the_table(spark, fewer, name):
    seen = []
    for path in (SF, fewer):
        df = entry.queries()[name](spark, path)
        want, names = twin(name, path)
        assert sorted(names) == sorted(df.columns)
        rows = ordered(df.collect(), df.columns)
        assert rows == want
        seen.append(rows)
    assert seen[0] != seen[1]


def test_touched_in_closed_form(spark):
    for spec in (K1_TALL, CubeSpec((11, 7), ((3, 2), (4,))), CubeSpec((16, 16), ((2, 2, 2), (8,))), CubeSpec((9, 5))):
        at = spark.range(60).selectExpr("id AS qid", *[f"cast(id * {p} % {d} as int) AS u{i + 1}" for i, (p, d) in enumerate(zip((7, 5, 3), spec.sizes))])
        want = {r.qid: r["count"] for r in U.affected_band(at, spec).groupBy("qid").count().collect()}
        assert {r.qid: r.k for r in at.select("qid", U.touched_band(spec).alias("k")).collect()} == want


def test_orderings_follow_the_lines(spark, fewer):
    whole, part = ({r.height: r for r in entry.queries()["band_orderings"](spark, path).collect()} for path in (SF, fewer))
    assert whole.keys() == part.keys() and all(whole[h].touched > part[h].touched > 0 for h in whole)
    assert all(r.most <= r.w_update for r in whole.values())
    spec = CubeSpec((128,) * 4, tuple(tuple(map(int, axis.split(",")))[1:] for axis in whole[2].design.split(" ")))
    places = entry._more.line_places(spark, SF).selectExpr("monotonically_increasing_id() AS qid", "*").limit(20).localCheckpoint()
    want = U.affected_band(places, spec).groupBy("qid").count().agg({"count": "max"}).first()[0]
    assert places.agg({"qid": "max"}).first()[0] >= 0 and places.select(U.touched_band(spec).alias("k")).agg({"k": "max"}).first()[0] == want <= whole[2].most
