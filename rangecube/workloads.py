"""Further registered workloads: changes of the blocked layout, other aggregates,
buffers, cost comparisons and the relational operators around a cube."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.decompose import level_of
from .operators import algebra as A
from .operators import buffering as B
from .operators import layouts as L
from .operators import query as Q
from .operators import update as U
from .plans import costs
from .plans import designs as D
from .queries import BOXES, EXAMPLE, HELD_OUT, K1_BOXES, K1_TALL, ORACLES, QUERIES, TOUCHED, _add, _base_sql, _box_total_sql, _changes, _changes_sql, _dense_sql, _example_sql, _grid_sql, _le, _level, _overlay, _overlay_sql, _region_sql, _same_box, dense, order_changes, order_changes_sql
from .sources.cubes import CATALOGUE, box_queries, box_sql, facts, literal_grid, read_table
from .spec import CubeSpec

_K1, _K3 = CATALOGUE["k1"].spec, CATALOGUE["k3"].spec

# the blocked layout under changes ------------------------------------------------


def _faces_sql(spec: CubeSpec, boxes, changes: str, more: str = "") -> str:
    """Overlay entries whose region holds the changed cell, from the regions' bounds."""
    n, start = spec.n, [f"(c.{x} - c.{x} % {b})" for x, b in zip(spec.axes, boxes)]
    anchor = " AND ".join(f"c.{x} % {b} = 0" for x, b in zip(spec.axes, boxes))
    ys = ", ".join(f"c.{x} AS y{i + 1}" for i, x in enumerate(spec.axes))

    def region(j, at):
        return " AND ".join(f"u{i + 1} BETWEEN {start[i]} AND {at[i]}" if i < j else f"u{i + 1} < {start[i]}" if i == j else f"u{i + 1} <= {at[i]}" for i in range(n))

    own = [f"c.{x}" for x in spec.axes]
    parts = [f"SELECT qid, 0 AS face, {ys}{more} FROM u, g c WHERE {anchor} AND (" + " OR ".join(f"({region(j, start)})" for j in range(n)) + ")"]
    parts += [f"SELECT qid, {j + 1}, {ys}{more} FROM u, g c WHERE c.{spec.axes[j]} % {boxes[j]} = 0 AND NOT ({anchor}) AND {region(j, own)} AND NOT ({region(j, start)})" for j in range(n)]
    return f"WITH u AS ({changes}), g AS ({_grid_sql(spec)}) " + " UNION ALL ".join(parts)


_ys = [f"y{i + 1}" for i in range(3)]
_K3_BOXES = (10, 2, 2)
_add(
    "affected_blocked",
    lambda s, d: U.affected_blocked(order_changes(s, d), _K3, _K3_BOXES)[1].select("qid", "face", *_ys, "delta", "dcnt"),
    _faces_sql(_K3, _K3_BOXES, order_changes_sql, ", delta, dcnt"),
)


def _update_blocked(s: SparkSession, d: str) -> DataFrame:
    old = dense(s, d, "k1", f"NOT ({HELD_OUT})")
    deltas = U.facts_to_deltas(facts(s, d, "k1", HELD_OUT), None, _K1)
    local, over = U.apply_updates_blocked(L.build_local(old, _K1, K1_BOXES), _overlay(old, _K1, K1_BOXES), deltas, _K1, K1_BOXES)
    at = local.select(F.lit(-1).alias("face"), *[F.col(x).alias(y) for x, y in zip(_K1.axes, _ys)], "v", "cnt")
    return at.unionByName(over.select("face", *_ys, "v", "cnt"))


_local_k1 = _region_sql(_dense_sql("k1"), _K1, f"{_le(_K1)} AND {_same_box(_K1, K1_BOXES)}")
_add("update_blocked", _update_blocked, f"SELECT -1 AS face, x1 AS y1, x2 AS y2, x3 AS y3, v, cnt FROM ({_local_k1}) UNION ALL SELECT face, y1, y2, y3, v, cnt FROM ({_overlay_sql(_dense_sql('k1'), _K1, K1_BOXES)})")

# other aggregates -----------------------------------------------------------------
_ALL = {"xors": ("v", A.XOR), "n": ("1L", A.SUM), "total": ("cast(v as decimal(38,0))", A.SUM), "squares": ("cast(cast(v as decimal(18,0)) * v as decimal(38,0))", A.SUM)}


def _boxes_of(names: list[str], layout: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        some = {k: _ALL[k] for k in names}
        cube = A.build_measures(facts(s, d, "k1"), _K1, some, layout)
        return A.box_measures(cube, box_queries(s, _K1, BOXES), _K1, some, layout)

    return run


def _box_facts_sql(what: str) -> str:
    on = " AND ".join(f"f.{x} BETWEEN q.l{i + 1} AND q.h{i + 1}" for i, x in enumerate(_K1.axes))
    return f"SELECT q.qid, {what} FROM ({box_sql(_K1, BOXES)}) q LEFT JOIN ({CATALOGUE['k1'].plain_sql()}) f ON {on} GROUP BY q.qid"


for _layout in ("prefix", "band"):
    _add(f"range_xor_{_layout}", _boxes_of(["xors"], _layout), _box_facts_sql("CAST(coalesce(bit_xor(f.v), 0) AS BIGINT) AS xors"))
_add(
    "range_var",
    lambda s, d: _boxes_of(["n", "total", "squares"], "band")(s, d).select("qid", F.round(A.variance(F.col("n"), F.col("total"), F.col("squares")) / 10000, 2).alias("variance")),
    "SELECT qid, CASE WHEN n <> 0 THEN round(CAST(n * squares - total * total AS DOUBLE) / (CAST(n AS DOUBLE) * CAST(n AS DOUBLE)) / 10000, 2) END AS variance FROM ("
    + _box_facts_sql("CAST(count(f.v) AS HUGEINT) AS n, coalesce(sum(CAST(f.v AS HUGEINT)), 0) AS total, coalesce(sum(CAST(f.v AS HUGEINT) * f.v), 0) AS squares")
    + ")",
)
_add(
    "rolling_avg",
    lambda s, d: Q.rolling(L._scan(dense(s, d, "k6"), CATALOGUE["k6"].spec, (744, 1, 1)), CATALOGUE["k6"].spec, 0, 24).select("x1", "x2", "x3", F.when(F.col("cnt") != 0, F.col("v").cast("double") / F.col("cnt")).alias("value")),
    f"SELECT x1, x2, x3, CASE WHEN sum(cnt) OVER w <> 0 THEN CAST(sum(v) OVER w AS DOUBLE) / CAST(sum(cnt) OVER w AS BIGINT) END AS value FROM ({_dense_sql('k6')}) WINDOW w AS (PARTITION BY x2, x3 ORDER BY x1 ROWS BETWEEN 23 PRECEDING AND CURRENT ROW)",
)


def _prefix_boxes(s: SparkSession) -> DataFrame:
    return L.grid(s, _K3).select((F.col("x1") * 15 + F.col("x2") * 5 + F.col("x3")).cast("bigint").alias("qid"), F.array(F.lit(0), F.lit(0), F.lit(0)).alias("lo"), F.array("x1", "x2", "x3").alias("hi"))


_add(
    "prefix_sum_band_k3",
    lambda s, d: Q.range_sum("band", L.build_band(dense(s, d, "k3"), _K3), _prefix_boxes(s), _K3).select("qid", "total", "n"),
    f"SELECT CAST(c.x1 * 15 + c.x2 * 5 + c.x3 AS BIGINT) AS qid, CAST(sum(b.v) AS BIGINT) AS total, CAST(sum(b.cnt) AS BIGINT) AS n FROM ({_grid_sql(_K3)}) c JOIN ({_dense_sql('k3')}) b ON {_le(_K3)} GROUP BY 1",
)

# buffers --------------------------------------------------------------------------


def _buffered(layout: str, spec: CubeSpec, layers: int = 0):
    def run(s: SparkSession, d: str) -> DataFrame:
        hot, cold = B.split(L.build(layout, dense(s, d, "k1"), spec), B.buffer_plan(layout, spec, layers))
        return B.range_sum_buffered(layout, hot, cold, box_queries(s, spec, BOXES), spec, layers).select("qid", "total", "n")

    return run


for _layout, _spec, _k in (("band", K1_TALL, 0), ("rect", _K1, 0), ("prefix", _K1, 3)):
    _add(f"range_sum_buffered_{_layout}", _buffered(_layout, _spec, _k), _box_total_sql("k1"))
def _buffered_reads(s: SparkSession, d: str) -> DataFrame:
    """Box sums over the stored bands, with the cells that each reads and those of them
    that aren't held."""
    hot, cold = B.split(L.build("band", dense(s, d, "k1"), K1_TALL), B.buffer_plan("band", K1_TALL))
    found = B.range_sum_buffered("band", hot, cold, box_queries(s, K1_TALL, BOXES), K1_TALL)
    return found.select("qid", "unbuffered", F.col("cells_read").alias("cells"), "total", "n")


_add(
    "buffered_reads",
    _buffered_reads,
    f"SELECT qid, unbuffered, cells, total, n FROM (SELECT qid, CAST(sum(CASE WHEN {_level(K1_TALL, 'r.')} = 1 THEN 1 ELSE 0 END) AS BIGINT) AS unbuffered, count(*) AS cells FROM ({ORACLES['signed_reads_band']}) r GROUP BY qid) JOIN ({_box_total_sql('k1')}) USING (qid)",
)


def _buffered_update(s: SparkSession, d: str) -> DataFrame:
    old = L.build("band", dense(s, d, "k1", f"NOT ({HELD_OUT})"), _K1)
    hot, cold = B.split(old, B.buffer_plan("band", _K1))
    return B.flush(*B.update_buffered("band", hot, cold, U.facts_to_deltas(facts(s, d, "k1", HELD_OUT), None, _K1), _K1))


_add("update_buffered_band", _buffered_update, ORACLES["band_cube_h2_k1"])
_add(
    "buffered_update_cost",
    lambda s, d: U.affected("band", _changes(s), K1_TALL).withColumn("far", (~B.buffer_plan("band", K1_TALL)).cast("int")).groupBy("qid").agg(F.sum("far").alias("unbuffered"), F.count("*").alias("cells")),
    f"SELECT qid, CAST(sum(CASE WHEN {_level(K1_TALL, 'r.')} = 1 THEN 1 ELSE 0 END) AS BIGINT) AS unbuffered, count(*) AS cells FROM ({TOUCHED['band']}) r GROUP BY qid",
)
_D8 = [(4, 2), (4, 4), (2, 2), (2, 8)]
_add(
    "min_cell",
    lambda s, d: s.createDataFrame([(c, b[0], b[1], costs.min_cell(c, (8, 8), b)) for c in ("rect", "band") for b in _D8], "cls string, b1 int, b2 int, cells long"),
    "SELECT cls, CAST(b1 AS INT) AS b1, CAST(b2 AS INT) AS b2, count(*) AS cells FROM (VALUES " + ", ".join(f"({a}, {b})" for a, b in _D8) + ") t(b1, b2), range(8) i(i), range(8) j(j), (VALUES ('rect'), ('band')) k(cls) "
    "WHERE CASE cls WHEN 'rect' THEN i % b1 = b1 - 1 OR j % b2 = b2 - 1 ELSE i % b1 = 0 AND j % b2 = 0 END GROUP BY ALL",
)

# costs ------------------------------------------------------------------------------
_DIV = [(4, 2), (2, 4), (4, 4), (2, 2)]


def _cost_rows(cls: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = []
        for b in _DIV:
            c = costs.rect_costs(CubeSpec((8, 8), ((b[0],), (b[1],)))) if cls == "rect" else costs.blocked_costs((8, 8), b)
            rows.append((*b, round(float(c["e_query"]), 6), round(float(c["e_update"]), 6)))
        return s.createDataFrame(rows, "b1 int, b2 int, e_query double, e_update double")

    return run


_pairs = "(SELECT b1, b2 FROM (VALUES " + ", ".join(f"({a}, {b})" for a, b in _DIV) + ") t(b1, b2))"
_ends = "(SELECT l.range AS l, h.range AS h FROM range(8) l, range(8) h WHERE l.range <= h.range)"
_add(
    "cost_rect",
    _cost_rows("rect"),
    f"WITH p AS {_pairs}, e AS {_ends}, c AS (SELECT r1.range AS c1, r2.range AS c2 FROM range(8) r1, range(8) r2) "
    "SELECT CAST(q.b1 AS INT) AS b1, CAST(q.b2 AS INT) AS b2, e_query, e_update FROM (SELECT b1, b2, round(avg(CAST((y1.h // b1 - y1.l // b1 + 1 + CAST(y1.l % b1 <> 0 AS INT)) * (y2.h // b2 - y2.l // b2 + 1 + CAST(y2.l % b2 <> 0 AS INT)) AS DOUBLE)), 6) AS e_query FROM p, e y1, e y2 GROUP BY b1, b2) q "
    "JOIN (SELECT b1, b2, round(count(*) / 64.0, 6) AS e_update FROM p, c u, c x WHERE u.c1 <= x.c1 AND u.c2 <= x.c2 AND u.c1 // b1 = x.c1 // b1 AND u.c2 // b2 = x.c2 // b2 GROUP BY b1, b2) w USING (b1, b2)",
)
# a face entry off the anchor's place is read whenever the cell differs from the anchor there
_add(
    "cost_blocked",
    _cost_rows("blocked"),
    f"WITH p AS {_pairs}, c AS (SELECT r1.range AS c1, r2.range AS c2 FROM range(8) r1, range(8) r2), "
    "o AS (SELECT b1, b2, x.c1 - x.c1 % b1 AS s1, x.c2 - x.c2 % b2 AS s2, x.c1, x.c2 FROM p, c x), "
    "t AS (SELECT b1, b2, count(*) AS k FROM o, c u WHERE u.c1 // b1 = o.c1 // b1 AND u.c2 // b2 = o.c2 // b2 AND u.c1 <= o.c1 AND u.c2 <= o.c2 GROUP BY b1, b2 "
    "UNION ALL SELECT b1, b2, count(*) FROM o, c u WHERE o.c1 = s1 AND o.c2 = s2 AND u.c1 <= s1 AND u.c2 <= s2 AND NOT (u.c1 = s1 AND u.c2 = s2) GROUP BY b1, b2 "
    "UNION ALL SELECT b1, b2, count(*) FROM o, c u WHERE o.c1 = s1 AND o.c2 > s2 AND u.c1 < s1 AND u.c2 > s2 AND u.c2 <= o.c2 GROUP BY b1, b2 "
    "UNION ALL SELECT b1, b2, count(*) FROM o, c u WHERE o.c2 = s2 AND o.c1 > s1 AND u.c2 < s2 AND u.c1 > s1 AND u.c1 <= o.c1 GROUP BY b1, b2) "
    "SELECT CAST(q.b1 AS INT) AS b1, CAST(q.b2 AS INT) AS b2, e_query, e_update FROM (SELECT b1, b2, round(sum(CAST(1 + CAST(s1 + s2 > 0 AS INT) + CAST(s2 > 0 AND c1 <> s1 AS INT) + CAST(s1 > 0 AND c2 <> s2 AS INT) AS DOUBLE)) / 64 * (16.0 / 9) * (16.0 / 9), 6) AS e_query FROM o GROUP BY b1, b2) q "
    "JOIN (SELECT b1, b2, round(CAST(sum(k) AS DOUBLE) / 64, 6) AS e_update FROM t GROUP BY b1, b2) w USING (b1, b2)",
)


#: Places of lineitem rows on four axes of 128.
LINE_PLACES = ("l_orderkey % 128", "l_partkey % 128", "l_suppkey % 128", "datediff(l_shipdate, DATE '1992-01-01') % 128")


def line_places(s: SparkSession, d: str) -> DataFrame:
    places = read_table(s, d, "lineitem").select(*[F.expr(e).cast("int").alias(f"u{i + 1}") for i, e in enumerate(LINE_PLACES)])
    return places.where(" AND ".join(f"u{i + 1} BETWEEN 0 AND 127" for i in range(4)))


def _touched_by_lines(s: SparkSession, d: str, designs: list[str]) -> DataFrame:
    """design, most, touched: the most cells that a row of lineitem touches as a change,
    and those of all rows together."""
    specs = [CubeSpec((128,) * 4, tuple(tuple(map(int, axis.split(",")))[1:] for axis in x.split(" "))) for x in designs]
    rows = line_places(s, d).select(*[U.touched_band(p).alias(f"k{i}") for i, p in enumerate(specs)])
    sums = rows.agg(*[f(f"k{i}").alias(f"{n}{i}") for i in range(len(specs)) for n, f in (("most", F.max), ("touched", F.sum))])
    each = F.array(*[F.struct(F.lit(x).alias("design"), F.col(f"most{i}").alias("most"), F.coalesce(f"touched{i}", F.lit(0)).alias("touched")) for i, x in enumerate(designs)])
    return sums.select(F.explode(each).alias("x")).select("x.*")


def _orderings(s: SparkSession, d: str) -> DataFrame:
    """Of the band designs the best of each height, worst case, and what the rows of
    lineitem touch of each as changes."""
    df = D.worst_designs(s, 4, 128)
    w = Window.partitionBy("height").orderBy("w_query", "w_update", "design")
    best = df.withColumn("place", F.row_number().over(w)).where("place = 1").select("height", "design", "w_query", "w_update")
    return best.join(F.broadcast(_touched_by_lines(s, d, [r.design for r in best.select("design").collect()])), "design").select("height", "design", "w_query", "w_update", "most", "touched")


_add("band_orderings", _orderings)
for _n, _d in ((4, 512), (4, 1024), (5, 128), (7, 128)):
    _add(f"worst_band_n{_n}_d{_d}", lambda s, d, n=_n, z=_d: D.pareto(D.worst_designs(s, n, z), "w_query", "w_update"))

# relational operators around the cubes ---------------------------------------------
_add(
    "grouping_sets_k3",
    lambda s, d: s.sql("SELECT x1, x2, x3, CAST(sum(v) AS BIGINT) AS v, CAST(sum(cnt) AS BIGINT) AS cnt FROM {b} GROUP BY GROUPING SETS ((x1), (x2, x3), ())", b=L.build_base(facts(s, d, "k3"), _K3)),
    f"SELECT x1, x2, x3, CAST(sum(v) AS BIGINT) AS v, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({_base_sql('k3')}) GROUP BY GROUPING SETS ((x1), (x2, x3), ())",
)
_add(
    "topk_slices_k4",
    lambda s, d: L.build_base(facts(s, d, "k4"), CATALOGUE["k4"].spec).groupBy("x2").agg(F.sum("v").alias("v")).orderBy(F.col("v").desc(), "x2").limit(10),
    f"SELECT x2, CAST(sum(v) AS BIGINT) AS v FROM ({_base_sql('k4')}) GROUP BY x2 ORDER BY v DESC, x2 LIMIT 10",
)


def _touched_sets(s: SparkSession, d: str) -> DataFrame:
    cells = {x: U.affected(x, _changes(s), K1_TALL).select(*K1_TALL.axes) for x in ("rect", "band")}
    return cells["band"].exceptAll(cells["rect"]).groupBy(*K1_TALL.axes).agg(F.count("*").alias("more"))


_cells = "SELECT x1, x2, x3 FROM ({})"
_add("setops_touched", _touched_sets, f"SELECT x1, x2, x3, count(*) AS more FROM ({_cells.format(TOUCHED['band'])} EXCEPT ALL {_cells.format(TOUCHED['rect'])}) GROUP BY x1, x2, x3")
_add(
    "semi_anti_cells",
    lambda s, d: L.grid(s, _K3).join(base := L.build_base(facts(s, d, "k3"), _K3), _K3.axes, "left_anti").withColumn("held", F.lit(False)).unionByName(base.join(L.grid(s, _K3).where("x1 < 40"), _K3.axes, "left_semi").select(*_K3.axes, F.lit(True).alias("held"))),
    f"SELECT x1, x2, x3, FALSE AS held FROM ({_grid_sql(_K3)}) g ANTI JOIN ({_base_sql('k3')}) b USING (x1, x2, x3) UNION ALL SELECT x1, x2, x3, TRUE FROM ({_base_sql('k3')}) WHERE x1 < 40",
)
_add(
    "pivot_grid",
    lambda s, d: literal_grid(s, EXAMPLE).groupBy("x1").pivot("x2", list(range(8))).agg(F.first("v")).toDF("x1", *[f"c{i}" for i in range(8)]),
    "SELECT x1, " + ", ".join(f"max(CASE WHEN x2 = {i} THEN v END) AS c{i}" for i in range(8)) + f" FROM ({_example_sql()}) GROUP BY x1",
)
_add(
    "window_rank_cells",
    lambda s, d: L.build_base(facts(s, d, "k3"), _K3).select("x1", "x2", "x3", F.rank().over(w := Window.partitionBy("x2", "x3").orderBy(F.col("v").desc(), "x1")).alias("place"), F.ntile(4).over(w).alias("quarter")),
    f"SELECT x1, x2, x3, CAST(rank() OVER w AS INT) AS place, CAST(ntile(4) OVER w AS INT) AS quarter FROM ({_base_sql('k3')}) WINDOW w AS (PARTITION BY x2, x3 ORDER BY v DESC, x1)",
)


def _interval_boxes(s: SparkSession, d: str) -> DataFrame:
    """How many events each time interval holds: an equi join by day, then the ends."""
    spans = s.range(200).select(F.col("id").alias("qid"), (F.col("id") * 13 % 700).alias("a"), (F.col("id") * 13 % 700 + F.col("id") % 40).alias("b")).withColumn("day", F.explode(F.sequence(F.floor(F.col("a") / 24), F.floor(F.col("b") / 24))))
    hours = read_table(s, d, "events").select(F.expr("(dayofmonth(ts) - 1) * 24 + hour(ts)").cast("bigint").alias("h")).groupBy("h").count().withColumn("day", F.floor(F.col("h") / 24))
    return spans.join(hours, "day").where("h between a and b").groupBy("qid").agg(F.sum("count").alias("n"))


_add("interval_boxes_events", _interval_boxes, "SELECT q.range AS qid, count(*) AS n FROM range(200) q JOIN (SELECT (day(ts) - 1) * 24 + hour(ts) AS h FROM events) e ON h BETWEEN q.range * 13 % 700 AND q.range * 13 % 700 + q.range % 40 GROUP BY 1")


def _asof(s: SparkSession, d: str) -> DataFrame:
    """For each question the last version of its cell that isn't later."""
    e = read_table(s, d, "events").select(F.col("user_id") % 16, "ts", "event_id").toDF("cell", "ts", "event_id")
    asked = s.range(16).select(F.col("id").alias("cell"), F.expr("timestamp'2024-01-15 00:00:00'").alias("at"))
    return e.join(F.broadcast(asked), "cell").where("ts <= at").groupBy("cell").agg(F.max_by("event_id", F.struct("ts", "event_id")).alias("event_id"))


_add("asof_version", _asof, "SELECT user_id % 16 AS cell, arg_max(event_id, (ts, event_id)) AS event_id FROM events WHERE ts <= TIMESTAMP '2024-01-15 00:00:00' GROUP BY 1")
_add(
    "labels_k10",
    lambda s, d: read_table(s, d, "documents").join(read_table(s, d, "labels"), "doc_id").groupBy("lang", "source").agg(F.sum("quality").alias("quality"), F.sum("toxic").alias("toxic"), F.count("*").alias("n")),
    "SELECT lang, source, CAST(sum(quality) AS BIGINT) AS quality, CAST(sum(toxic) AS BIGINT) AS toxic, count(*) AS n FROM documents JOIN labels USING (doc_id) GROUP BY lang, source",
)
