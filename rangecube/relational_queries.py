"""Registered queries: stored cubes, readers, streams, user functions and the relational
operators around a cube."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from .functions import tiles as T
from .functions.sql_api import register_cube, register_sql
from .operators import layouts as L
from .operators import query as Q
from .operators import update as U
from .queries import BOXES, EXAMPLE, HELD_OUT, K1_TALL, ORACLES, TOUCHED, _add, _band_sql, _base_sql, _box_total_sql, _changes, _dense_sql, _example_sql, _le, _region_sql, _same_box, dense
from .sources import readers as R
from .sources import store
from .sources.cubes import CATALOGUE, EVENT_TYPES, box_queries, box_sql, facts, literal_grid, read_table
from .spec import CubeSpec
from .streaming import windows as W
from .streaming.maintain import current_base, maintain

_K0, _K1, _K3, _K6, _K7 = CubeSpec((8, 8), ((2, 2), (2, 2))), *(CATALOGUE[k].spec for k in ("k1", "k3", "k6", "k7"))

# stored cubes -------------------------------------------------------------------------


def _stored(s: SparkSession, d: str) -> DataFrame:
    """Boxes over a cube that was written, changed by a delta version and read back."""
    path = store.shared_dir(s, "cube")
    store.save_cube(L.build_band(dense(s, d, "k1", f"NOT ({HELD_OUT})"), _K1), _K1, path, "band", 0)
    store.append_deltas(L.build_band(dense(s, d, "k1", HELD_OUT), _K1), _K1, path, "band", 1)
    store.compact(s, path, 2)
    reads = Q.reads_of("band", box_queries(s, _K1, BOXES), _K1)
    return Q.combine(store.fetch_stored(reads, store.load_cube(s, path), _K1), box_queries(s, _K1, BOXES)).drop("cells_read")


_add("stored_cube_k1", _stored, _box_total_sql("k1"))


def _tile_filter(s: SparkSession, d: str) -> DataFrame:
    path = store.shared_dir(s, "cube")
    store.save_cube(dense(s, d, "k7"), _K7, path, "base", 0)
    return store.tile_filter(store.load_cube(s, path), _K7, [30, 40], [70, 50]).drop("tile")


_add("tile_filter_k7", _tile_filter, f"SELECT x1, x2, v, cnt FROM ({_dense_sql('k7')}) WHERE x1 BETWEEN 30 AND 70 AND x2 BETWEEN 40 AND 50")


def _versions(s: SparkSession, d: str) -> DataFrame:
    path = store.shared_dir(s, "cube")
    g, at = literal_grid(s, EXAMPLE), lambda day: F.lit(f"2024-01-0{day} 00:00:00").cast("timestamp")
    store.save_cube(g, _K0, path, "base", 0, at=at(1))
    for _ in range(2):  # a batch that is run again counts once
        store.append_deltas(g.where("x1 = 3"), _K0, path, "base", 1, at=at(2))
    return store.load_cube(s, path, "2024-01-01 12:00:00").selectExpr("'first' as seen", "x1", "x2", "v").unionByName(store.load_cube(s, path).selectExpr("'last' as seen", "x1", "x2", "v"))


_add("versions_k0", _versions, f"SELECT 'first' AS seen, x1, x2, v FROM ({_example_sql()}) UNION ALL SELECT 'last', x1, x2, CASE WHEN x1 = 3 THEN 2 * v ELSE v END FROM ({_example_sql()})")

# readers --------------------------------------------------------------------------------


def _read_queries(s: SparkSession, d: str) -> DataFrame:
    """Boxes and changes that go through files of each format."""
    path, q, out = store.shared_dir(s, "boxes"), box_queries(s, _K3, 60), []
    for fmt in ("json", "parquet", "csv"):
        rows = q if fmt != "csv" else q.select("qid", *[c for i in range(_K3.n) for c in (F.col("lo")[i].alias(f"l{i + 1}"), F.col("hi")[i].alias(f"h{i + 1}"))])
        rows.write.format(fmt).options(**({"header": True} if fmt == "csv" else {})).save(f"{path}/{fmt}")
        out.append(R.read_queries(s, f"{path}/{fmt}", _K3, fmt).withColumn("qid", F.col("qid") % 20))
    boxes = reduce(DataFrame.unionByName, out).distinct()
    boxes = boxes.groupBy("qid").agg(F.min_by("lo", F.struct("lo", "hi")).alias("lo"), F.min_by("hi", F.struct("lo", "hi")).alias("hi"))
    return Q.range_sum("prefix", L.build_prefix(dense(s, d, "k3"), _K3), boxes, _K3).select("qid", "total", "n")


_ends = ", ".join(f"l{i}, h{i}" for i in (1, 2, 3))
_order = "l1, l2, l3, h1, h2, h3"
_add(
    "read_queries_k3",
    _read_queries,
    f"WITH q AS (SELECT qid % 20 AS qid, {_ends}, row_number() OVER (PARTITION BY qid % 20 ORDER BY {_order}) AS place FROM ({box_sql(_K3, 60)})) "
    f"SELECT q.qid, CAST(coalesce(sum(v), 0) AS BIGINT) AS total, CAST(coalesce(sum(cnt), 0) AS BIGINT) AS n FROM q LEFT JOIN ({_base_sql('k3')}) b ON x1 BETWEEN l1 AND h1 AND x2 BETWEEN l2 AND h2 AND x3 BETWEEN l3 AND h3 WHERE place = 1 GROUP BY q.qid",
)


def _read_updates(s: SparkSession, d: str) -> DataFrame:
    path = store.shared_dir(s, "changes")
    s.range(20).selectExpr("cast(id * 3 % 8 as int) as u1", "cast(id * 5 % 8 as int) as u2", "id as delta").write.option("header", True).csv(path)
    return U.apply_updates("band", L.build_band(literal_grid(s, EXAMPLE), _K0), R.read_updates(s, path, _K0).groupBy("u1", "u2").agg(F.sum("delta").alias("delta"), F.sum("dcnt").alias("dcnt")), _K0, "cells")


_changed = f"SELECT x1, x2, CAST(v + coalesce(d, 0) AS BIGINT) AS v, cnt FROM ({_example_sql()}) LEFT JOIN (SELECT range * 3 % 8 AS x1, range * 5 % 8 AS x2, sum(range) AS d FROM range(20) GROUP BY 1, 2) USING (x1, x2)"
_add("read_updates_k0", _read_updates, _band_sql(_changed, _K0))


def _encoded(s: SparkSession, d: str) -> DataFrame:
    """A cube whose axes are the host of a page, by dictionary, and its length; read back
    with the hosts' names."""
    pages = read_table(s, d, "pages").select(F.split_part("url", F.lit("/"), F.lit(3)).alias("host"), F.length("html").alias("chars"))
    hosts = R.dictionary(pages, "host")
    dims = {"host": hosts, "chars": F.least(R.step("chars", 0, 1000), F.lit(31))}
    spec = CubeSpec((R.DICTIONARY, 32))
    base = L.build_base(R.encode_dims(pages.withColumn("v", F.col("chars")), dims).drop("host", "chars"), spec)
    return R.decode_dims(base, {"host": hosts, "chars": None}).select("host", F.col("x2").alias("thousand"), "v", "cnt")


_add("encode_dims_pages", _encoded, "SELECT split_part(url, '/', 3) AS host, CAST(least(length(html) // 1000, 31) AS INT) AS thousand, CAST(sum(length(html)) AS BIGINT) AS v, count(*) AS cnt FROM pages GROUP BY 1, 2")

# streams ----------------------------------------------------------------------------------


def _event_files(s: SparkSession, d: str, copies: int = 1) -> str:
    """Events as files of their days, as a stream would bring them."""
    path = store.shared_dir(s, "events")
    for k in range(copies):
        read_table(s, d, "events").withColumn("day", F.dayofmonth("ts")).repartition("day").write.mode("append").parquet(f"{path}/part={k}")
    return f"{path}/part=*"


def _facts_of(stream: DataFrame) -> DataFrame:
    src = CATALOGUE["k6"]
    return stream.selectExpr(*[f"cast({e} as int) as x{i + 1}" for i, e in enumerate(src.axes)], f"cast({src.measure} as bigint) as v", "ts")


def _upkeep(late: str | None = None, files: int = 3):
    def run(s: SparkSession, d: str) -> DataFrame:
        path = store.shared_dir(s, "cube")
        stream = _facts_of(R.event_stream(s, _event_files(s, d), files))
        maintain(stream, _K6, path, f"{path}/state", late).awaitTermination()
        return current_base(s, _K6, path)

    return run


_add("batch_k6", lambda s, d: L.build_base(facts(s, d, "k6"), _K6), _base_sql("k6"))
_add("stream_k6", _upkeep(), _base_sql("k6"))
_add("stream_late_k6", _upkeep("ts < timestamp'2024-01-11 00:00:00'"), _base_sql("k6"))


def _streamed(fn, keys: list[str], mode: str = "update", copies: int = 1):
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = W.run_available(fn(R.event_stream(s, _event_files(s, d, copies))), mode, store.shared_dir(s, "stream"))
        if mode == "append":
            return rows.drop("batch")
        out = W.latest(rows, keys, mode)
        return out.withColumn("start", F.unix_micros("start")) if "start" in keys else out

    return run


_v = "CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS v, count(*) AS cnt"
_add("stream_tumbling", _streamed(W.tumbling, ["start", "event_type"]), f"SELECT epoch_us(date_trunc('hour', ts)) AS start, event_type, {_v} FROM events GROUP BY 1, 2")
_add("stream_sliding", _streamed(W.sliding, ["start"]), f"SELECT epoch_us(date_trunc('hour', ts)) - 3600000000 * k.range AS start, {_v} FROM events, range(6) k GROUP BY 1")
_add(
    "stream_sessions",
    _streamed(W.sessions, ["start", "user_id"], "complete"),
    f"WITH e AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS first FROM events), g AS (SELECT *, sum(first) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e) SELECT min(epoch_us(ts)) AS start, user_id, {_v} FROM g GROUP BY user_id, k",
)
_add("stream_once", _streamed(lambda e: W.once(e).select("event_id", "user_id", "event_type"), [], "append", 2), "SELECT event_id, user_id, event_type FROM events")
_add("stream_running", _streamed(W.running, ["user_id"]), f"SELECT user_id, {_v}, max(epoch_us(ts)) AS last_micros FROM events GROUP BY user_id")
_add("stream_followed", _streamed(W.followed, [], "append"), "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")


def _named(s: SparkSession, d: str) -> DataFrame:
    kinds = s.createDataFrame(list(zip(EVENT_TYPES, range(5))), "event_type string, ordinal int")
    rows = W.run_available(W.named(R.event_stream(s, _event_files(s, d)), kinds).select("event_id", "ordinal"), "append", store.shared_dir(s, "stream"))
    return rows.drop("batch")


_add("stream_named", _named, "SELECT event_id, CAST(CASE event_type " + " ".join(f"WHEN '{k}' THEN {i}" for i, k in enumerate(EVENT_TYPES)) + " END AS INT) AS ordinal FROM events")

# user functions -----------------------------------------------------------------------------
_add(
    "tile_prefix_k7",
    lambda s, d: T.tile_cells(T.tile_cumsum(T.tile_build(dense(s, d, "k7"), _K7, (16, 16)), _K7, (16, 16)), _K7, (16, 16)),
    f"WITH a AS (SELECT x1, x2, sum(v) OVER w AS v, sum(cnt) OVER w AS cnt FROM ({_dense_sql('k7')}) WINDOW w AS (PARTITION BY x2, x1 // 16 ORDER BY x1)) SELECT x1, x2, CAST(sum(v) OVER w AS BIGINT) AS v, CAST(sum(cnt) OVER w AS BIGINT) AS cnt FROM a WINDOW w AS (PARTITION BY x1, x2 // 16 ORDER BY x2)",
)
_add(
    "tile_sums_k7",
    lambda s, d: T.tile_build(dense(s, d, "k7"), _K7, (16, 16)).groupBy("t1").agg(T.grid_sum("v").alias("v")).select("t1", F.posexplode("v").alias("at", "v")),
    f"SELECT CAST(x1 // 16 AS INT) AS t1, CAST(x1 % 16 * 16 + x2 % 16 AS INT) AS at, CAST(sum(v) AS BIGINT) AS v FROM ({_dense_sql('k7')}) GROUP BY 1, 2",
)


def _sql_reads(s: SparkSession, d: str) -> DataFrame:
    """Boxes answered in SQL: the table function of reads beside a view of the cells."""
    register_sql(s)
    register_cube("k3", L.build_band(dense(s, d, "k3"), _K3), _K3)
    box_queries(s, _K3, 60).createOrReplaceTempView("k3_boxes")
    return s.sql(f"SELECT qid, CAST(sum(r.w * c.v) AS BIGINT) AS total FROM k3_boxes, LATERAL range_reads(lo, hi, '{store.dump_spec(_K3)}') r JOIN k3_cells c ON c.x1 = r.at[0] AND c.x2 = r.at[1] AND c.x3 = r.at[2] GROUP BY qid")


def _prefix_view(s: SparkSession, d: str) -> DataFrame:
    register_cube("k3", L.build_band(dense(s, d, "k3"), _K3), _K3)
    return s.sql("SELECT x1, x2, x3, v FROM k3_prefix_at")


_add("sql_range_reads_k3", _sql_reads, f"SELECT qid, total FROM ({_box_total_sql('k3', 60)})")
_add("sql_prefix_at_k3", _prefix_view, f"SELECT x1, x2, x3, v FROM ({ORACLES['prefix_cube_k3']})")

# joins, aggregates, windows and sets around a cube ---------------------------------------------


def _theta(s: SparkSession, d: str) -> DataFrame:
    """The definition of a box sum as a join on inequalities, for a small cube only."""
    g = literal_grid(s, EXAMPLE)
    q = s.range(60).selectExpr("id as qid", "cast(least(id * 7 % 8, id * 5 % 8) as int) as a", "cast(greatest(id * 7 % 8, id * 5 % 8) as int) as b", "cast(id % 4 as int) as c", "cast(id % 4 + id % 5 as int) as e")
    return q.join(F.broadcast(g), F.expr("x1 between a and b and x2 between c and e")).groupBy("qid").agg(F.sum("v").alias("total"))


_add("theta_boxes_k0", _theta, f"SELECT q.range AS qid, CAST(sum(v) AS BIGINT) AS total FROM range(60) q JOIN ({_example_sql()}) ON x1 BETWEEN least(q.range * 7 % 8, q.range * 5 % 8) AND greatest(q.range * 7 % 8, q.range * 5 % 8) AND x2 BETWEEN q.range % 4 AND q.range % 4 + q.range % 5 GROUP BY 1")


def _distinct(s: SparkSession, d: str) -> DataFrame:
    """Different cells that changes touch, counted and estimated."""
    parts = []
    for x in ("prefix", "rect", "band"):
        cell = F.struct(*K1_TALL.axes)
        df = U.affected(x, _changes(s), K1_TALL).agg(F.countDistinct(cell).alias("cells"), F.approx_count_distinct(cell, 0.02).alias("about"))
        parts.append(df.select(F.lit(x).alias("cls"), "cells", (F.abs(F.col("about") - F.col("cells")) <= 0.1 * F.col("cells")).alias("near")))
    return reduce(DataFrame.unionByName, parts)


_add("distinct_touched", _distinct, " UNION ALL ".join(f"SELECT '{x}' AS cls, count(DISTINCT (x1, x2, x3)) AS cells, TRUE AS near FROM ({TOUCHED[x]})" for x in ("prefix", "rect", "band")))
_add(
    "cell_percentiles_k3",
    lambda s, d: L.build_base(facts(s, d, "k3"), _K3).groupBy("x2").agg(*[F.round(F.percentile("v", F.lit(p)), 2).alias(f"p{int(100 * p)}") for p in (0.25, 0.5, 0.95)], F.median("cnt").alias("middle"), F.mode("cnt", True).alias("usual")),
    f"SELECT x2, " + ", ".join(f"round(quantile_cont(v, {p}), 2) AS p{int(100 * p)}" for p in (0.25, 0.5, 0.95)) + f", median(cnt) AS middle, (SELECT any_value(m.cnt) FROM (SELECT x2, cnt, row_number() OVER (PARTITION BY x2 ORDER BY count(*) DESC, cnt) AS k FROM ({_base_sql('k3')}) GROUP BY x2, cnt) m WHERE m.x2 = b.x2 AND k = 1) AS usual FROM ({_base_sql('k3')}) b GROUP BY x2",
)


def _rollup_boxes(s: SparkSession, d: str) -> DataFrame:
    """Roll-ups as boxes: an axis that is rolled up spans its whole range."""
    g = s.range(3 * 5).select((F.col("id") / 5).cast("int").alias("a"), (F.col("id") % 5).cast("int").alias("b"))
    rows = g.select("a", "b").unionByName(g.select("a", F.lit(None).cast("int").alias("b"))).unionByName(g.select(F.lit(None).cast("int").alias("a"), F.lit(None).cast("int").alias("b"))).distinct()
    qid = F.coalesce("a", F.lit(3)) * 6 + F.coalesce("b", F.lit(5))
    lo, hi = (F.array(F.lit(x), F.coalesce("a", F.lit(y)), F.coalesce("b", F.lit(z))) for x, y, z in ((0, 0, 0), (79, 2, 4)))
    boxes = rows.select(qid.cast("long").alias("qid"), lo.alias("lo"), hi.alias("hi"), F.col("a").alias("x2"), F.col("b").alias("x3"))
    got = Q.range_sum("band", L.build_band(dense(s, d, "k3"), _K3), boxes, _K3)
    return got.join(boxes, "qid").where("n <> 0").select("x2", "x3", F.col("total").alias("v"), F.col("n").alias("cnt"))


_add("rollup_boxes_k3", _rollup_boxes, ORACLES["rollup_k3"])
_add(
    "window_analytic_k3",
    lambda s, d: L.build_base(facts(s, d, "k3"), _K3).select(
        *_K3.axes,
        F.first_value("v").over(w := Window.partitionBy("x2", "x3").orderBy("x1")).alias("first"),
        F.last_value("v").over(w.rowsBetween(0, Window.unboundedFollowing)).alias("last"),
        F.nth_value("v", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"),
        F.lead("v").over(w).alias("next"),
        F.sum("v").over(w.rangeBetween(-2, 0)).alias("three"),
    ),
    f"SELECT x1, x2, x3, first_value(v) OVER w AS first, last_value(v) OVER (w ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS last, nth_value(v, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second, lead(v) OVER w AS next, CAST(sum(v) OVER (w RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS three FROM ({_base_sql('k3')}) WINDOW w AS (PARTITION BY x2, x3 ORDER BY x1)",
)
_add(
    "window_ranking_k3",
    lambda s, d: L.build_base(facts(s, d, "k3"), _K3).select(*_K3.axes, F.dense_rank().over(w := Window.partitionBy("x2").orderBy("cnt")).alias("dense"), F.round(F.percent_rank().over(w), 9).alias("share"), F.round(F.cume_dist().over(w), 9).alias("upto")),
    f"SELECT x1, x2, x3, CAST(dense_rank() OVER w AS INT) AS dense, round(percent_rank() OVER w, 9) AS share, round(cume_dist() OVER w, 9) AS upto FROM ({_base_sql('k3')}) WINDOW w AS (PARTITION BY x2 ORDER BY cnt)",
)


def _sets(s: SparkSession, d: str) -> DataFrame:
    a, b = (U.affected(x, _changes(s), K1_TALL).select(*K1_TALL.axes) for x in ("rect", "band"))
    found = {"union": a.union(b).distinct(), "union_all": a.unionAll(b), "both": a.intersect(b), "both_all": a.intersectAll(b), "more": b.subtract(a), "more_all": b.exceptAll(a)}
    return reduce(DataFrame.unionByName, [df.agg(F.count("*").alias("cells")).select(F.lit(k).alias("op"), "cells") for k, df in found.items()])


_sets_of = {"union": "a UNION {b}", "union_all": "a UNION ALL {b}", "both": "a INTERSECT {b}", "both_all": "a INTERSECT ALL {b}", "more": "b EXCEPT {a}", "more_all": "b EXCEPT ALL {a}"}
_add(
    "cell_sets",
    _sets,
    "WITH a AS (SELECT x1, x2, x3 FROM (" + TOUCHED["rect"] + ")), b AS (SELECT x1, x2, x3 FROM (" + TOUCHED["band"] + ")) " + " UNION ALL ".join(f"SELECT '{k}' AS op, count(*) AS cells FROM (SELECT * FROM {v.format(a='SELECT * FROM a', b='SELECT * FROM b')})" for k, v in _sets_of.items()),
)


def _melted(s: SparkSession, d: str) -> DataFrame:
    wide = literal_grid(s, EXAMPLE).groupBy("x1").pivot("x2", list(range(8))).agg(F.first("v")).toDF("x1", *[f"c{i}" for i in range(8)])
    return wide.unpivot(["x1"], [f"c{i}" for i in range(8)], "axis", "v").select("x1", F.substring("axis", 2, 1).cast("int").alias("x2"), "v")


_add("unpivot_grid", _melted, f"SELECT x1, x2, v FROM ({_example_sql()})")
_add("modular_sample_k1", lambda s, d: L.build_base(facts(s, d, "k1", "(l_orderkey * 7 + l_linenumber) % 20 = 3"), _K1), _base_sql("k1", "(l_orderkey * 7 + l_linenumber) % 20 = 3"))


def _subqueries(s: SparkSession, d: str) -> DataFrame:
    """Cells over the average of all, of months that have a cell of the first status."""
    L.build_base(facts(s, d, "k3"), _K3).createOrReplaceTempView("k3_base")
    return s.sql("SELECT b.x1, b.x2, b.x3, b.v, m.most FROM k3_base b, LATERAL (SELECT max(cnt) AS most FROM k3_base o WHERE o.x1 = b.x1) m WHERE b.v > (SELECT avg(v) FROM k3_base) AND EXISTS (SELECT 1 FROM k3_base e WHERE e.x1 = b.x1 AND e.x2 = 0 AND e.x3 = b.x3)")


_add(
    "subqueries_k3",
    _subqueries,
    f"WITH k AS ({_base_sql('k3')}) SELECT b.x1, b.x2, b.x3, b.v, (SELECT max(cnt) FROM k o WHERE o.x1 = b.x1) AS most FROM k b WHERE b.v > (SELECT avg(v) FROM k) AND EXISTS (SELECT 1 FROM k e WHERE e.x1 = b.x1 AND e.x2 = 0 AND e.x3 = b.x3)",
)


def _observed(s: SparkSession, d: str) -> DataFrame:
    """Cells read, taken from the same pass that answers the boxes."""
    seen = Observation("reads")
    reads = Q.reads_of("band", box_queries(s, _K1, BOXES), _K1).observe(seen, F.count("*").alias("cells"), F.max("w").alias("w"))
    Q.combine(Q.fetch(reads, L.build_band(dense(s, d, "k1"), _K1), _K1.axes), box_queries(s, _K1, BOXES)).write.format("noop").mode("overwrite").save()
    return s.createDataFrame([(seen.get["cells"], seen.get["w"])], "cells long, w int")


def _observed_sql() -> str:
    ends = [f"(1 + CAST(l{i} > 0 AS INT))" for i in (1, 2, 3)]
    flat = [f"(CAST(h{i} % {b} = 0 AS INT) + CAST(l{i} > 0 AND (l{i} - 1) % {b} = 0 AS INT))" for i, b in zip((1, 2, 3), (4, 4, 3))]
    return f"SELECT CAST(sum(2 * {' * '.join(ends)} - {' * '.join(flat)}) AS BIGINT) AS cells, 1 AS w FROM ({box_sql(_K1, BOXES)})"


_add("observed_reads_k1", _observed, _observed_sql())
_add(
    "local_by_tiles_k3",
    lambda s, d: T.tile_cells(T.tile_cumsum(T.tile_build(dense(s, d, "k3"), _K3, (20, 3, 5)), _K3, (20, 3, 5)), _K3, (20, 3, 5)),
    _region_sql(_dense_sql("k3"), _K3, f"{_le(_K3)} AND {_same_box(_K3, (20, 3, 5))}"),
)
