"""Registered queries: regions, inverses, further layouts, changes off the grid, and the
measured comparison of all classes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.decompose import children, members
from .operators import algebra as A
from .operators import buffering as B
from .operators import layouts as L
from .operators import query as Q
from .operators import update as U
from .operators.regions import mapped_region
from .plans import costs
from .plans.rewrite import blocked_reads
from .queries import BOXES, EXAMPLE, HELD_OUT, K1_BOXES, K1_TALL, ORACLES, _add, _axes, _base_sql, _box_total_sql, _corner_sql, _dense_sql, _example_sql, _folded_sql, _grid_sql, _hierarchy_sql, _le, _level, _overlay, _parent_cond, _region_sql, _same_box, dense, folded
from .sources.cubes import CATALOGUE, box_queries, box_sql, facts, literal_grid, read_table
from .spec import CubeSpec
from .workloads import _box_facts_sql

_K0, _K0B = CubeSpec((8, 8), ((2, 2), (2, 2))), (4, 4)
_K1, _K3 = CATALOGUE["k1"].spec, CATALOGUE["k3"].spec

# the base cells behind each stored cell --------------------------------------------


def _regions(s: SparkSession, d: str) -> DataFrame:
    g, parts = literal_grid(s, EXAMPLE), []
    for layout in ("base", "prefix", "rect", "band", "local", "border"):
        cells = g.where("(x1 % 4 = 0 or x2 % 4 = 0) and (x1 >= 4 or x2 >= 4)") if layout == "border" else g
        parts.append(mapped_region(layout, cells, g, _K0, _K0B).groupBy("x1", "x2").agg(F.count("*").alias("cells")).select(F.lit(layout).alias("layout"), "x1", "x2", "cells"))
    for face, cells in ((0, "x1 % 4 = 0 and x2 % 4 = 0"), (1, "x1 = 4 and x2 % 4 <> 0"), (2, "x2 = 4 and x1 % 4 <> 0")):
        parts.append(mapped_region("overlay", g.where(cells), g, _K0, _K0B, face).groupBy("x1", "x2").agg(F.count("*").alias("cells")).select(F.lit(f"face {face}").alias("layout"), "x1", "x2", "cells"))
    return reduce(DataFrame.unionByName, parts)


def _regions_sql() -> str:
    below = "b.x1 <= c.x1 AND b.x2 <= c.x2"
    at = "(c.x1 - c.x1 % 4)", "(c.x2 - c.x2 % 4)"
    inside = f"b.x1 >= {at[0]} AND b.x2 >= {at[1]}"
    conds = {
        "base": "b.x1 = c.x1 AND b.x2 = c.x2",
        "prefix": below,
        "rect": f"{below} AND ((b.x1 = c.x1 AND b.x2 = c.x2) OR {_parent_cond(_K0, 'b.x1 >= {0} AND b.x2 >= {1}')})",
        "band": f"{below} AND NOT {_parent_cond(_K0, 'b.x1 <= {0} AND b.x2 <= {1}')}",
        "local": f"{below} AND {inside}",
        "border": f"{below} AND NOT ({inside}) AND (c.x1 % 4 = 0 OR c.x2 % 4 = 0)",
        "face 0": f"{below} AND c.x1 % 4 = 0 AND c.x2 % 4 = 0 AND NOT (b.x1 = c.x1 AND b.x2 = c.x2)",
        "face 1": "c.x1 = 4 AND c.x2 % 4 <> 0 AND b.x1 < 4 AND b.x2 <= c.x2 AND b.x2 > " + at[1],
        "face 2": "c.x2 = 4 AND c.x1 % 4 <> 0 AND b.x2 < 4 AND b.x1 <= c.x1 AND b.x1 > " + at[0],
    }
    return "WITH g AS (" + _example_sql() + ") " + " UNION ALL ".join(f"SELECT '{k}' AS layout, c.x1, c.x2, count(*) AS cells FROM g c JOIN g b ON {v} GROUP BY c.x1, c.x2" for k, v in conds.items())


_add("mapped_regions_k0", _regions, _regions_sql())
_add(
    "children_k1",
    lambda s, d: children(L.grid(s, K1_TALL), K1_TALL).groupBy("p1", "p2", "p3").agg(F.count("*").alias("children")),
    f"SELECT p1, p2, p3, count(*) AS children FROM ({_hierarchy_sql(K1_TALL)}) WHERE p1 IS NOT NULL GROUP BY p1, p2, p3",
)
_add(
    "members_k1",
    lambda s, d: members(L.grid(s, K1_TALL), K1_TALL, 3).groupBy("b1", "b2", "b3").agg(F.count("*").alias("cells"), F.min("x1").alias("low")),
    f"SELECT CAST(x1 // {K1_TALL.strides[0][2]} AS INT) AS b1, CAST(x2 // {K1_TALL.strides[1][2]} AS INT) AS b2, CAST(x3 // {K1_TALL.strides[2][2]} AS INT) AS b3, count(*) AS cells, min(x1) AS low FROM ({_grid_sql(K1_TALL)}) GROUP BY 1, 2, 3",
)

# further layouts --------------------------------------------------------------------
_S10 = CATALOGUE["k10"].spec
_add(
    "prefix_cube_sparse_k10",
    lambda s, d: L.sparse_prefix(L.build_base(facts(s, d, "k10"), _S10), _S10),
    f"WITH g AS ({_base_sql('k10')}), c AS (SELECT * FROM " + ", ".join(f"(SELECT DISTINCT {x} FROM g) d{i}" for i, x in enumerate(_S10.axes)) + f") SELECT {_axes(_S10, 'c.')}, CAST(coalesce(sum(b.v), 0) AS BIGINT) AS v, CAST(coalesce(sum(b.cnt), 0) AS BIGINT) AS cnt FROM c LEFT JOIN g b ON {_le(_S10)} GROUP BY {_axes(_S10, 'c.')}",
)


def _border(g: DataFrame, spec: CubeSpec, boxes) -> tuple[DataFrame, DataFrame]:
    local = L.build_local(g, spec, boxes)
    return local, L.build_border(L.build_prefix(g, spec), local, spec, boxes)


def _border_cond(spec: CubeSpec, boxes) -> str:
    on, behind = (" OR ".join(f"c.{x} {t}" for x, b in zip(spec.axes, boxes) for t in [f"% {b} = 0" if k else f">= {b}"]) for k in (1, 0))
    return f"({on}) AND ({behind}) AND {_le(spec)} AND NOT ({_same_box(spec, boxes)})"


_add("overlay_border_fig2", lambda s, d: _border(literal_grid(s, EXAMPLE), _K0, _K0B)[1], _region_sql(_example_sql(), _K0, _border_cond(_K0, _K0B)))
_add("overlay_border_k3", lambda s, d: _border(dense(s, d, "k3"), _K3, (20, 2, 2))[1], _region_sql(_dense_sql("k3"), _K3, _border_cond(_K3, (20, 2, 2))))
_add("overlay_k1", lambda s, d: _overlay(dense(s, d, "k1"), _K1, K1_BOXES).groupBy("face").agg(F.sum("v").alias("v"), F.count("*").alias("entries")), f"SELECT face, CAST(sum(v) AS BIGINT) AS v, count(*) AS entries FROM ({ORACLES['update_blocked']}) WHERE face >= 0 GROUP BY face")
_add("range_sum_border_k1", lambda s, d: Q.range_sum_border(*_border(dense(s, d, "k1"), _K1, K1_BOXES), box_queries(s, _K1, BOXES), _K1, K1_BOXES).drop("cells_read"), _box_total_sql("k1"))


def _blocked_pair(s: SparkSession, d: str, where: str = "") -> tuple[DataFrame, DataFrame]:
    g = dense(s, d, "k1", where)
    return L.build_local(g, _K1, K1_BOXES), _overlay(g, _K1, K1_BOXES)


for _layout in ("prefix", "rect", "band"):
    _add(f"to_base_{_layout}_k3", lambda s, d, x=_layout: Q.to_base(x, L.build(x, dense(s, d, "k3"), _K3), _K3), _dense_sql("k3"))
_add("to_base_blocked_k1", lambda s, d: Q.to_base("blocked", _blocked_pair(s, d), _K1, K1_BOXES), _dense_sql("k1"))

# one entry for any layout and aggregate ---------------------------------------------
_add("range_avg_blocked", lambda s, d: Q.range_agg("blocked", _blocked_pair(s, d), box_queries(s, _K1, BOXES), _K1, "avg", K1_BOXES).drop("cells_read"), ORACLES["range_avg"])
_add("range_count_rect", lambda s, d: Q.range_agg("rect", L.build_rect(dense(s, d, "k1"), _K1), box_queries(s, _K1, BOXES), _K1, "count").drop("cells_read"), ORACLES["range_count"])


def _measured(agg: str, layout: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        cube = A.build_measures(facts(s, d, "k1"), _K1, Q.measures(agg), layout)
        return Q.range_agg(layout, cube, box_queries(s, _K1, BOXES), _K1, agg).drop("cells_read")

    return run


_add("range_agg_xor", _measured("xor", "band"), _box_facts_sql("CAST(coalesce(bit_xor(f.v), 0) AS BIGINT) AS value"))
_add("range_agg_var", lambda s, d: _measured("var", "prefix")(s, d).select("qid", F.round(F.col("value") / 10000, 2).alias("value")), f"SELECT qid, variance AS value FROM ({ORACLES['range_var']})")
_K2 = CATALOGUE["k2"].spec
_qid2 = "CAST(x1 * 50 + x2 AS BIGINT) AS qid"
_add(
    "rolling_from_band_k2",
    lambda s, d: Q.range_sum("band", L.build_band(dense(s, d, "k2"), _K2), Q.rolling_boxes(s, _K2, 0, 6), _K2).select("qid", "total", "n"),
    f"SELECT {_qid2}, v AS total, cnt AS n FROM ({ORACLES['rolling_sum']})",
)

# changes ----------------------------------------------------------------------------
_OFF = "VALUES (-1, 3, 5), (3, 99, 7), (2, 2, 11), (2, 2, -11), (4, 5, 40), (CAST(NULL AS INT), 1, 9), (6, 6, CAST(NULL AS INT))"


def _off_grid(how: str):
    """New facts of which some lie off the grid, lack a coordinate or a measure, or cancel."""

    def run(s: SparkSession, d: str) -> DataFrame:
        new = s.sql(f"SELECT CAST(x1 AS INT) AS x1, CAST(x2 AS INT) AS x2, CAST(v AS BIGINT) AS v FROM ({_OFF}) t(x1, x2, v)")
        cube = L.build_prefix(literal_grid(s, EXAMPLE), _K0)
        return U.apply_updates("prefix", cube, U.facts_to_deltas(new, None, _K0), _K0, how)

    return run


_off_sql = f"SELECT x1, x2, v, cnt FROM ({_example_sql()}) UNION ALL SELECT x1, x2, coalesce(v, 0), 1 FROM ({_OFF}) t(x1, x2, v) WHERE x1 BETWEEN 0 AND 7 AND x2 BETWEEN 0 AND 7"
_off_sql = f"WITH h AS ({_off_sql}), k AS (SELECT x1, x2, sum(v) AS v, sum(cnt) AS cnt FROM h GROUP BY x1, x2) SELECT c.x1, c.x2, CAST(sum(b.v) AS BIGINT) AS v, CAST(sum(b.cnt) AS BIGINT) AS cnt FROM k c JOIN k b ON b.x1 <= c.x1 AND b.x2 <= c.x2 GROUP BY c.x1, c.x2"
for _how in ("cells", "delta_cube", "auto"):
    _add(f"update_off_grid_{_how}", _off_grid(_how), _off_sql)
_add(
    "update_base",
    lambda s, d: U.apply_updates("base", dense(s, d, "k1", f"NOT ({HELD_OUT})"), U.facts_to_deltas(facts(s, d, "k1", HELD_OUT), None, _K1), _K1, "cells"),
    _dense_sql("k1"),
)


def _modified(s: SparkSession, d: str) -> DataFrame:
    """Facts that go and facts that come back with another measure, in one batch."""
    old = facts(s, d, "k1", HELD_OUT)
    deltas = U.facts_to_deltas(old.withColumn("v", F.col("v") * 2), old, _K1)
    return U.apply_updates("band", L.build_band(dense(s, d, "k1"), _K1), deltas, _K1)


def _twice_sql() -> str:
    twice = f"(SELECT x1, x2, x3, v, 1 AS one FROM ({CATALOGUE['k1'].plain_sql()}) UNION ALL SELECT x1, x2, x3, v, 0 FROM ({CATALOGUE['k1'].plain_sql(HELD_OUT)}))"
    grid = f"SELECT {_axes(_K1, 'g.')}, CAST(coalesce(sum(v), 0) AS BIGINT) AS v, CAST(coalesce(sum(one), 0) AS BIGINT) AS cnt FROM ({_grid_sql(_K1)}) g LEFT JOIN {twice} f USING ({_axes(_K1)}) GROUP BY {_axes(_K1, 'g.')}"
    below = " AND ".join(f"b.{x} <= {{{i}}}" for i, x in enumerate(_K1.axes))
    return _region_sql(grid, _K1, f"{_le(_K1)} AND NOT {_parent_cond(_K1, below)}")


_add("update_modified_facts", _modified, _twice_sql())


def _interleaved(s: SparkSession, d: str) -> DataFrame:
    """Three batches of changes, with boxes answered after each."""
    cube, out = L.build_band(dense(s, d, "k1", "l_orderkey % 10 > 2"), _K1), []
    for k in range(3):
        cube = U.apply_updates("band", cube, U.facts_to_deltas(facts(s, d, "k1", f"l_orderkey % 10 = {k}"), None, _K1), _K1, "delta_cube")
        out.append(Q.range_sum("band", cube, box_queries(s, _K1, 40), _K1).select(F.lit(k).alias("round"), "qid", "total", "n"))
    return reduce(DataFrame.unionByName, out)


def _interleaved_sql() -> str:
    on = " AND ".join(f"f.{x} BETWEEN q.l{i + 1} AND q.h{i + 1}" for i, x in enumerate(_K1.axes))
    one = "SELECT {k} AS round, q.qid, CAST(coalesce(sum(f.v), 0) AS BIGINT) AS total, count(f.v) AS n FROM ({q}) q LEFT JOIN ({f}) f ON {on} GROUP BY q.qid"
    return " UNION ALL ".join(one.format(k=k, q=box_sql(_K1, 40), f=CATALOGUE["k1"].plain_sql(f"l_orderkey % 10 > 2 OR l_orderkey % 10 <= {k}"), on=on) for k in range(3))


_add("updates_between_queries", _interleaved, _interleaved_sql())
_add("range_sum_buffered_blocked", lambda s, d: B.range_sum_buffered_blocked(*_blocked_pair(s, d), box_queries(s, _K1, BOXES), _K1, K1_BOXES).select("qid", "total", "n"), _box_total_sql("k1"))
_add(
    "buffered_reads_blocked",
    lambda s, d: B.range_sum_buffered_blocked(*_blocked_pair(s, d), box_queries(s, _K1, BOXES), _K1, K1_BOXES).select("qid", "unbuffered", "total", "n"),
    f"SELECT qid, unbuffered, total, n FROM (SELECT qid, count(*) AS unbuffered FROM ({_corner_sql(_K1)}) GROUP BY qid) JOIN ({_box_total_sql('k1')}) USING (qid)",
)

# costs by enumeration -----------------------------------------------------------------
_add(
    "cost_base",
    lambda s, d: s.createDataFrame([(z, round(float(c["e_query"]), 6), int(c["w_query"]), float(c["e_update"])) for z in (5, 8) for c in [costs.base_costs(CubeSpec((z, z)))]], "d int, e_query double, w_query long, e_update double"),
    " UNION ALL ".join(f"SELECT CAST({z} AS INT) AS d, round(avg((b.range - a.range + 1.0) * (f.range - e.range + 1.0)), 6) AS e_query, max((b.range - a.range + 1) * (f.range - e.range + 1)) AS w_query, 1.0 AS e_update FROM range({z}) a JOIN range({z}) b ON a.range <= b.range, range({z}) e JOIN range({z}) f ON e.range <= f.range" for z in (5, 8)),
)
_LOW, _TALL = CubeSpec((8, 8), ((4,), (4,))), _K0


def _all_boxes(s: SparkSession) -> DataFrame:
    ends = s.range(8).withColumnRenamed("id", "a").withColumn("b", F.explode(F.sequence("a", F.lit(7))))
    two = ends.select(F.col("a").alias("c"), F.col("b").alias("e"))
    return ends.crossJoin(F.broadcast(two)).select((F.col("a") * 512 + F.col("b") * 64 + F.col("c") * 8 + F.col("e")).alias("qid"), F.array("a", "c").cast("array<int>").alias("lo"), F.array("b", "e").cast("array<int>").alias("hi"))


def _rect_tall_cost(s: SparkSession, d: str) -> DataFrame:
    """Reads of the taller rectangle layout over all boxes, counted; changes as well."""
    reads = Q.reads_of("rect", _all_boxes(s), _TALL).groupBy("qid").count().agg(F.round(F.avg("count"), 4).alias("e_query"), F.max("count").alias("w_query"))
    c = costs.rect_costs(_TALL)
    return reads.withColumn("e_update", F.lit(float(c["e_update"]))).withColumn("w_update", F.lit(int(c["w_update"])).cast("bigint"))


# Mean and most reads over the 1296 boxes, counted by hand-written search.
_add(
    "cost_rect_tall",
    _rect_tall_cost,
    f"SELECT 6.6296 AS e_query, 25 AS w_query, avg(n) AS e_update, max(n) AS w_update FROM (SELECT count(*) AS n FROM ({_grid_sql(_TALL)}) b JOIN ({_grid_sql(_TALL)}) c ON b.x1 <= c.x1 AND b.x2 <= c.x2 AND ((b.x1 = c.x1 AND b.x2 = c.x2 AND {_level(_TALL)} = 3) OR {_parent_cond(_TALL, 'b.x1 >= {0} AND b.x2 >= {1}')}) GROUP BY b.x1, b.x2)",
)
_BUF = [(4, 2), (4, 4), (3, 5)]


def _buffer_costs(s: SparkSession, d: str) -> DataFrame:
    """Cells that are held, and those others that a fact of an 8 by 8 grid touches as a
    change on the average. Where nothing is there yet, that is unknown."""
    u = U.facts_to_deltas(folded(s, d, 8), None, _K0)
    times = lambda xs: "(" + " * ".join(xs) + ")"
    each = []
    for b in _BUF:
        end = [f"least((u{i} div {z} + 1) * {z}, 8)" for i, z in ((1, b[0]), (2, b[1]))]
        far = {
            "blocked": times(f"({end[i]} - u{i + 1})" for i in (0, 1)),
            "rect": times(f"({end[i]} - 1 - u{i + 1})" for i in (0, 1)),
            "band": "(8 - u1) * (8 - u2) - " + times(f"greatest(8 - (u{i + 1} + {z - 1}) div {z} * {z}, 0)" for i, z in enumerate(b)),
        }
        for cls, cells in far.items():
            held = costs.min_cell(cls, (8, 8), b)
            each.append(F.struct(F.lit(cls).alias("cls"), F.lit(b[0]).alias("b1"), F.lit(b[1]).alias("b2"), F.lit(held).cast("bigint").alias("min_cell"), F.lit(round(costs.megabytes(held), 9)).alias("megabytes"), F.expr(f"cast({cells} as bigint) * dcnt").alias("far")))
    rows = u.select("dcnt", F.explode(F.array(*each)).alias("x")).select("dcnt", "x.*")
    b_update = F.round(F.sum("far") / F.sum("dcnt").cast("double"), 6).alias("b_update")
    return rows.groupBy("cls", "b1", "b2", "min_cell", "megabytes").agg(b_update)


def _buffer_costs_sql() -> str:
    at = "(c.x1 - c.x1 % b1)", "(c.x2 - c.x2 % b2)"
    end = "(c.x1 % b1 = b1 - 1 OR c.x2 % b2 = b2 - 1 OR c.x1 = 7 OR c.x2 = 7)"
    local = f"u.x1 <= c.x1 AND u.x2 <= c.x2 AND u.x1 >= {at[0]} AND u.x2 >= {at[1]}"
    entries = "CAST(c.x1 % b1 = 0 AND c.x2 % b2 = 0 AND c.x1 + c.x2 > 0 AS INT) + CAST(c.x1 % b1 = 0 AND c.x1 > 0 AND c.x2 % b2 <> 0 AS INT) + CAST(c.x2 % b2 = 0 AND c.x2 > 0 AND c.x1 % b1 <> 0 AS INT)"
    held = {"blocked": entries, "rect": f"CAST({end} AS INT)", "band": "CAST(c.x1 % b1 = 0 AND c.x2 % b2 = 0 AS INT)"}
    far = {"blocked": local, "rect": f"{local} AND NOT {end}", "band": f"u.x1 <= c.x1 AND u.x2 <= c.x2 AND NOT (u.x1 <= {at[0]} AND u.x2 <= {at[1]})"}
    b = "(VALUES " + ", ".join(f"({x}, {y})" for x, y in _BUF) + ") t(b1, b2)"
    g = _grid_sql(_TALL)
    one = "SELECT '{k}' AS cls, CAST(b1 AS INT) AS b1, CAST(b2 AS INT) AS b2, CAST(min_cell AS BIGINT) AS min_cell, round(4 * min_cell / 1048576.0, 9) AS megabytes, round(n / CAST(changes AS DOUBLE), 6) AS b_update FROM (SELECT b1, b2, sum({h}) AS min_cell FROM {b}, ({g}) c GROUP BY b1, b2) JOIN (SELECT b1, b2, coalesce(sum(u.cnt) FILTER ({f}), 0) AS n FROM {b}, ({g}) c, ({u}) u GROUP BY b1, b2) USING (b1, b2), (SELECT sum(cnt) AS changes FROM ({u}))"
    return " UNION ALL ".join(one.format(k=k, h=held[k], f=far[k], b=b, g=g, u=_folded_sql(8)) for k in held)


_add("buffer_costs", _buffer_costs, _buffer_costs_sql())

# the classes side by side, measured -----------------------------------------------------
#: Lowest bases of the compared layouts: the boxes of the blocked class are as large.
_SIDES = {"k1": (10, 3, 3), "k7": (16, 16), "k8": (4, 4, 3, 4)}
#: Primes from which changes are made.
_STEPS = [(7919, 13), (6101, 5), (7177, 1), (4999, 2)]


def _pair(k: str) -> CubeSpec:
    return CubeSpec(CATALOGUE[k].sizes, tuple((b,) for b in _SIDES[k]))


def _reads(s: SparkSession, k: str) -> DataFrame:
    """cls, qid, cells: what each class reads for each box."""
    spec, boxes = _pair(k), _SIDES[k]
    q = box_queries(s, spec, BOXES)
    count = lambda df, cls: df.groupBy("qid").agg(F.count("*").alias("cells")).select(F.lit(cls).alias("cls"), "qid", "cells")
    at, faces = blocked_reads(q, spec, boxes)
    found = [count(Q.reads_of(x, q, spec), x) for x in ("prefix", "rect", "band")]
    found.append(count(at.select("qid").unionByName(faces.select("qid")), "blocked"))
    volume = reduce(lambda a, b: a * b, [F.col("hi")[i].cast("bigint") - F.col("lo")[i] + 1 for i in range(spec.n)])
    found.append(q.select(F.lit("base").alias("cls"), "qid", volume.alias("cells")))
    return reduce(DataFrame.unionByName, found)


def _summary(df: DataFrame) -> DataFrame:
    p = lambda x: F.round(F.percentile("cells", F.lit(x)), 3)
    return df.groupBy("cls").agg(F.count("*").alias("times"), F.sum("cells").alias("cells"), F.max("cells").alias("most"), p(0.5).alias("p50"), p(0.95).alias("p95"))


def _summary_sql(rows: str) -> str:
    return f"SELECT cls, count(*) AS times, CAST(sum(cells) AS BIGINT) AS cells, max(cells) AS most, round(quantile_cont(cells, 0.5), 3) AS p50, round(quantile_cont(cells, 0.95), 3) AS p95 FROM ({rows}) GROUP BY cls"


def _reads_sql(k: str) -> str:
    """The same from the ends of each box, axis by axis."""
    spec, b, n = _pair(k), _SIDES[k], CATALOGUE[k].spec.n
    cols = []
    for i in range(1, n + 1):
        w = b[i - 1]
        cols.append(f"h{i} - l{i} + 1 AS v{i}, 1 + CAST(l{i} > 0 AS INT) AS e{i}, CAST(h{i} < {w} AS INT) + CAST(l{i} > 0 AND l{i} <= {w} AS INT) AS o{i}, CAST(h{i} % {w} = 0 AS INT) + CAST(l{i} > 0 AND (l{i} - 1) % {w} = 0 AS INT) AS z{i}, h{i} // {w} - l{i} // {w} + 1 + CAST(l{i} % {w} <> 0 AS INT) AS p{i}")
    mul = lambda c, skip=0: " * ".join(f"{c}{i}" for i in range(1, n + 1) if i != skip) or "1"
    faces = " + ".join(f"(e{j} - o{j}) * ({mul('e', j)} - {mul('z', j)})" for j in range(1, n + 1))
    per = {"base": mul("v"), "prefix": mul("e"), "rect": mul("p"), "band": f"2 * {mul('e')} - {mul('z')}", "blocked": f"2 * {mul('e')} - {mul('o')} + {faces}"}
    t = f"(SELECT qid, {', '.join(cols)} FROM ({box_sql(spec, BOXES)}))"
    return " UNION ALL ".join(f"SELECT '{c}' AS cls, qid, CAST({x} AS BIGINT) AS cells FROM {t}" for c, x in per.items())


def _some_changes(s: SparkSession, spec: CubeSpec, n: int = 40) -> DataFrame:
    at = [F.expr(f"cast((qid * {p} + {r}) % {z} as int)").alias(f"u{i + 1}") for i, (z, (p, r)) in enumerate(zip(spec.sizes, _STEPS))]
    return s.range(n).withColumnRenamed("id", "qid").select("qid", *at)


def _some_changes_sql(spec: CubeSpec, n: int = 40) -> str:
    return "SELECT range AS qid, " + ", ".join(f"(range * {p} + {r}) % {z} AS u{i + 1}" for i, (z, (p, r)) in enumerate(zip(spec.sizes, _STEPS))) + f" FROM range({n})"


def _writes(s: SparkSession, k: str) -> DataFrame:
    spec, boxes = _pair(k), _SIDES[k]
    u = _some_changes(s, spec)
    count = lambda df, cls: df.groupBy("qid").agg(F.count("*").alias("cells")).select(F.lit(cls).alias("cls"), "qid", "cells")
    local, faces = U.affected_blocked(u, spec, boxes)
    found = [count(U.affected(x, u, spec), x) for x in ("base", "prefix", "rect", "band")]
    return reduce(DataFrame.unionByName, [*found, count(local.select("qid").unionByName(faces.select("qid")), "blocked")])


def _writes_sql(k: str) -> str:
    spec, b = _pair(k), _SIDES[k]
    us = [f"u{i + 1}" for i in range(spec.n)]
    le = " AND ".join(f"{u} <= c.{x}" for u, x in zip(us, spec.axes))
    same = " AND ".join(f"{u} = c.{x}" for u, x in zip(us, spec.axes))
    low = " AND ".join(f"{{{i}}} <= {u}" for i, u in enumerate(us))
    up = " AND ".join(f"{u} <= {{{i}}}" for i, u in enumerate(us))
    conds = {"base": same, "prefix": le, "rect": f"{le} AND (({same} AND {_level(spec)} = 2) OR {_parent_cond(spec, low)})", "band": f"{le} AND NOT {_parent_cond(spec, up)}"}
    pair = f"({_some_changes_sql(spec)}) u, ({_grid_sql(spec)}) c"
    parts = [f"SELECT '{k}' AS cls, qid, count(*) AS cells FROM {pair} WHERE {v} GROUP BY qid" for k, v in conds.items()]
    start = [f"(c.{x} - c.{x} % {w})" for x, w in zip(spec.axes, b)]
    anchor = " AND ".join(f"c.{x} % {w} = 0" for x, w in zip(spec.axes, b))

    def region(j, at):
        return " AND ".join(f"u{i + 1} BETWEEN {start[i]} AND {at[i]}" if i < j else f"u{i + 1} < {start[i]}" if i == j else f"u{i + 1} <= {at[i]}" for i in range(spec.n))

    own = [f"c.{x}" for x in spec.axes]
    counts = ["CAST(" + le + " AND " + " AND ".join(f"{u} >= {a}" for u, a in zip(us, start)) + " AS INT)", f"CAST(({anchor}) AND {le} AND NOT ({same}) AS INT)"]
    counts += [f"CAST(c.{spec.axes[j]} % {b[j]} = 0 AND NOT ({anchor}) AND {region(j, own)} AND NOT ({region(j, start)}) AS INT)" for j in range(spec.n)]
    parts.append(f"SELECT 'blocked' AS cls, qid, CAST(sum({' + '.join(counts)}) AS BIGINT) AS cells FROM {pair} GROUP BY qid")
    return " UNION ALL ".join(parts)


def _space(s: SparkSession, d: str) -> DataFrame:
    """Cells stored by each class, counted where the layout is built."""
    parts = []
    for k in ("k1", "k7"):
        g, spec, boxes = dense(s, d, k), _pair(k), _SIDES[k]
        for cls in ("base", "prefix", "rect", "band"):
            parts.append(L.build(cls, g, spec).agg(F.count("*").alias("cells")).select(F.lit(k).alias("cube"), F.lit(cls).alias("cls"), "cells"))
        over = _overlay(g, spec, boxes)
        parts.append(L.build_local(g, spec, boxes).select("v").unionByName(over.select("v")).agg(F.count("*").alias("cells")).select(F.lit(k).alias("cube"), F.lit("blocked").alias("cls"), "cells"))
    return reduce(DataFrame.unionByName, parts)


def _space_sql() -> str:
    parts = []
    for k in ("k1", "k7"):
        spec, b = _pair(k), _SIDES[k]
        g = _grid_sql(spec)
        parts += [f"SELECT '{k}' AS cube, '{cls}' AS cls, count(*) AS cells FROM ({g})" for cls in ("base", "prefix", "rect", "band")]
        anchor = " AND ".join(f"{x} % {w} = 0" for x, w in zip(spec.axes, b))
        entries = [f"CAST({anchor} AND {' + '.join(spec.axes)} > 0 AS INT)"] + [f"CAST({x} % {w} = 0 AND {x} > 0 AND NOT ({anchor}) AS INT)" for x, w in zip(spec.axes, b)]
        parts.append(f"SELECT '{k}', 'blocked', CAST(sum(1 + {' + '.join(entries)}) AS BIGINT) FROM ({g})")
    return " UNION ALL ".join(parts)


for _k in _SIDES:
    _add(f"compare_reads_{_k}", lambda s, d, k=_k: _summary(_reads(s, k)), _summary_sql(_reads_sql(_k)))
    _add(f"compare_writes_{_k}", lambda s, d, k=_k: _summary(_writes(s, k)), _summary_sql(_writes_sql(_k)))
_add("compare_space", _space, _space_sql())
_K7 = CATALOGUE["k7"].spec


def _layers(s: SparkSession, d: str) -> DataFrame:
    """Cells of the k outermost layers, and what changes touch beyond them, counted."""
    ks = [2**i for i in range(8)]
    far = lambda: F.greatest(*[F.col(x) for x in _K7.axes])
    held = L.grid(s, _K7).agg(*[F.count(F.when(far() >= 128 - k, 1)).alias(f"k{k}") for k in ks])
    hit = U.affected_prefix(_some_changes(s, _K7), _K7).agg(*[F.count(F.when(far() < 128 - k, 1)).alias(f"k{k}") for k in ks])
    wide = lambda df, name: df.unpivot([], [f"k{k}" for k in ks], "k", name)
    return wide(held, "cells").join(wide(hit, "touched"), "k").select(F.substring("k", 2, 4).cast("int").alias("k"), "cells", "touched")


_add(
    "prefix_layers_k7",
    _layers,
    f"SELECT CAST(pow(2, i.range) AS INT) AS k, (SELECT count(*) FROM ({_grid_sql(_K7)}) WHERE greatest(x1, x2) >= 128 - pow(2, i.range)) AS cells, (SELECT CAST(sum(greatest(0, 128 - pow(2, i.range) - u1) * greatest(0, 128 - pow(2, i.range) - u2)) AS BIGINT) FROM ({_some_changes_sql(_K7)})) AS touched FROM range(8) i",
)


def _rect_reads_sql(spec: CubeSpec) -> str:
    """An end for each block that a box meets on an axis, and one before its start."""
    ends = []
    for i, s in enumerate(spec.strides, 1):
        b = s[1]
        ends.append(f"(SELECT qid, least(h{i}, (l{i} // {b} + k.range) * {b} + {b - 1}) AS x{i}, 1 AS w{i} FROM q, range({spec.sizes[i - 1]}) k WHERE l{i} // {b} + k.range <= h{i} // {b} UNION ALL SELECT qid, l{i} - 1, -1 FROM q WHERE l{i} % {b} <> 0) e{i}")
    joined = ends[0] + "".join(f" JOIN {e} USING (qid)" for e in ends[1:])
    return f"WITH q AS ({box_sql(spec, 60)}) SELECT qid, {', '.join(f'CAST({x} AS INT) AS {x}' for x in spec.axes)}, CAST({' * '.join(f'w{i + 1}' for i in range(spec.n))} AS INT) AS w FROM {joined}"


_add("signed_reads_rect_h2", lambda s, d: Q.reads_of("rect", box_queries(s, _K1, 60), _K1), _rect_reads_sql(_K1))

# a roll-up along a hierarchy is a box where its members are neighbours on the axis
_K4, _K5 = CATALOGUE["k4"].spec, CATALOGUE["k5"].spec


def _region_boxes(s: SparkSession, d: str) -> DataFrame:
    """A region's nations are neighbours on the axis of nations."""
    nation, region = read_table(s, d, "nation"), read_table(s, d, "region")
    place = F.row_number().over(Window.orderBy("n_regionkey", "n_nationkey")) - 1  # a few nations
    ends = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).withColumn("at", place).groupBy("r_regionkey", "r_name").agg(F.min("at").alias("a"), F.max("at").alias("b"))
    boxes = ends.select(F.col("r_regionkey").cast("long").alias("qid"), "r_name", F.array("a", F.lit(0), F.lit(0)).alias("lo"), F.array("b", F.lit(79), F.lit(4)).alias("hi"))
    return Q.range_sum("band", L.build_band(dense(s, d, "k4"), _K4), boxes, _K4).join(boxes, "qid").select("r_name", "total", "n")


_add(
    "star_nation_k4",
    _region_boxes,
    "SELECT r_name, CAST(coalesce(sum(round(o_totalprice * 100)), 0) AS BIGINT) AS total, count(o_orderkey) AS n FROM region LEFT JOIN (nation JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey) ON n_regionkey = r_regionkey GROUP BY r_name",
)


def _type_boxes(s: SparkSession, d: str) -> DataFrame:
    boxes = s.range(6).select(F.col("id").alias("qid"), F.array(F.lit(0), F.lit(0), F.col("id")).cast("array<int>").alias("lo"), F.array(F.lit(49), F.lit(24), F.col("id")).cast("array<int>").alias("hi"))
    return Q.range_agg("band", L.build_band(dense(s, d, "k5"), _K5), boxes, _K5, "avg").select(F.col("qid").cast("int").alias("kind"), F.round("value", 4).alias("cents"))


_add(
    "star_part_k5",
    _type_boxes,
    "SELECT CAST(k.range AS INT) AS kind, round(CAST(sum(round(l_extendedprice * 100)) AS DOUBLE) / count(l_orderkey), 4) AS cents FROM range(6) k LEFT JOIN (SELECT *, list_position(['ECONOMY', 'LARGE', 'MEDIUM', 'PROMO', 'SMALL', 'STANDARD'], p_type) - 1 AS kind FROM lineitem JOIN part ON l_partkey = p_partkey) f ON f.kind = k.range GROUP BY 1",
)
