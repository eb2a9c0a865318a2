"""Registered queries of the range-aggregate methods, and their twins in plain SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.decompose import block_of, chain_of, digits, level_of, parent_of, reach_of
from .operators import layouts as L
from .operators import query as Q
from .operators import update as U
from .plans import costs
from .plans.rewrite import bag, corners
from .sources.cubes import CATALOGUE, box_queries, box_sql, facts, literal_grid
from .spec import CubeSpec

#: The worked 8 by 8 example grid.
EXAMPLE = [
    [3, 5, 1, 2, 2, 4, 6, 3],
    [7, 3, 2, 6, 8, 7, 1, 2],
    [2, 4, 2, 3, 3, 3, 4, 5],
    [3, 2, 1, 5, 3, 5, 2, 8],
    [4, 2, 1, 3, 3, 4, 7, 1],
    [2, 3, 3, 6, 1, 8, 5, 1],
    [4, 5, 2, 7, 1, 9, 3, 3],
    [2, 4, 2, 2, 3, 1, 9, 1],
]
BOXES = 400
K1_TALL = CubeSpec((50, 11, 9), ((5, 2), (2, 2), (3, 1)))
K1_BOXES = (10, 11, 3)
HELD_OUT = "l_orderkey % 10 = 0"

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def dense(spark: SparkSession, sf_dir: str, k: str, where: str = "") -> DataFrame:
    spec = CATALOGUE[k].spec
    return L.densify(L.build_base(facts(spark, sf_dir, k, where), spec), spec)


def _axes(spec: CubeSpec, p: str = "") -> str:
    return ", ".join(f"{p}{x}" for x in spec.axes)


def _base_sql(k: str, where: str = "") -> str:
    spec = CATALOGUE[k].spec
    on = " AND ".join(f"{x} BETWEEN 0 AND {d - 1}" for x, d in zip(spec.axes, spec.sizes))
    return f"SELECT {_axes(spec)}, CAST(coalesce(sum(v), 0) AS BIGINT) AS v, count(*) AS cnt FROM ({CATALOGUE[k].plain_sql(where)}) WHERE {on} GROUP BY {_axes(spec)}"


def _grid_sql(spec: CubeSpec) -> str:
    return "SELECT " + _axes(spec) + " FROM " + ", ".join(f"(SELECT CAST(range AS INT) AS {x} FROM range({d}))" for x, d in zip(spec.axes, spec.sizes))


def _dense_sql(k: str, where: str = "") -> str:
    spec = CATALOGUE[k].spec
    return f"SELECT {_axes(spec, 'g.')}, coalesce(v, 0) AS v, coalesce(cnt, 0) AS cnt FROM ({_grid_sql(spec)}) g LEFT JOIN ({_base_sql(k, where)}) b USING ({_axes(spec)})"


def _example_sql() -> str:
    rows = ", ".join(f"({i}, {j}, {v}, 1)" for i, r in enumerate(EXAMPLE) for j, v in enumerate(r))
    return f"SELECT CAST(x1 AS INT) AS x1, CAST(x2 AS INT) AS x2, CAST(v AS BIGINT) AS v, CAST(cnt AS BIGINT) AS cnt FROM (VALUES {rows}) t(x1, x2, v, cnt)"


def _region_sql(grid: str, spec: CubeSpec, inside: str) -> str:
    """Each cell c with the sum over the cells b of its region, by a self join."""
    return f"WITH g AS ({grid}) SELECT {_axes(spec, 'c.')}, CAST(sum(b.v) AS BIGINT) AS v, CAST(sum(b.cnt) AS BIGINT) AS cnt FROM g c JOIN g b ON {inside} GROUP BY {_axes(spec, 'c.')}"


def _le(spec: CubeSpec, a: str = "b", c: str = "c") -> str:
    return " AND ".join(f"{a}.{x} <= {c}.{x}" for x in spec.axes)


def _level(spec: CubeSpec, p: str = "c.") -> str:
    out = "1"
    for k in range(2, spec.height + 1):
        zero = " AND ".join(f"{p}{x} % {s[k - 1]} = 0" for x, s in zip(spec.axes, spec.strides))
        out = f"CASE WHEN {zero} THEN {k} ELSE {out} END"
    return out


def _anchors(spec: CubeSpec, k: int, p: str = "c.") -> list[str]:
    return [f"({p}{x} - {p}{x} % {s[k]})" for x, s in zip(spec.axes, spec.strides)]


def _parent_cond(spec: CubeSpec, test: str, p: str = "c.") -> str:
    """`test` with {i} for the i-th parent coordinate, by level; roots give false."""
    cases = "".join(f" WHEN {k} THEN " + test.format(*_anchors(spec, k, p)) for k in range(1, spec.height))
    return f"(CASE {_level(spec, p)}{cases} ELSE FALSE END)" if cases else "FALSE"


def _rect_sql(grid: str, spec: CubeSpec) -> str:
    above = " AND ".join(f"b.{x} >= {{{i}}}" for i, x in enumerate(spec.axes))
    same = " AND ".join(f"b.{x} = c.{x}" for x in spec.axes)
    return _region_sql(grid, spec, f"{_le(spec)} AND ({same} OR {_parent_cond(spec, above)})")


def _band_sql(grid: str, spec: CubeSpec) -> str:
    below = " AND ".join(f"b.{x} <= {{{i}}}" for i, x in enumerate(spec.axes))
    return _region_sql(grid, spec, f"{_le(spec)} AND NOT {_parent_cond(spec, below)}")


def _box_total_sql(k: str, count: int = BOXES) -> str:
    spec = CATALOGUE[k].spec
    on = " AND ".join(f"b.{x} BETWEEN q.l{i + 1} AND q.h{i + 1}" for i, x in enumerate(spec.axes))
    return f"SELECT q.qid, CAST(coalesce(sum(b.v), 0) AS BIGINT) AS total, CAST(coalesce(sum(b.cnt), 0) AS BIGINT) AS n FROM ({box_sql(spec, count)}) q LEFT JOIN ({_base_sql(k)}) b ON {on} GROUP BY q.qid"


def folded(s: SparkSession, d: str, z: int) -> DataFrame:
    """The facts of K7 on a grid of z by z cells."""
    return facts(s, d, "k7").selectExpr(f"x1 % {z} AS x1", f"x2 % {z} AS x2", "v")


def _folded_sql(z: int) -> str:
    rows = f"SELECT CAST(x1 % {z} AS INT) AS x1, CAST(x2 % {z} AS INT) AS x2, v FROM ({CATALOGUE['k7'].plain_sql()})"
    return f"SELECT x1, x2, CAST(coalesce(sum(v), 0) AS BIGINT) AS v, count(*) AS cnt FROM ({rows}) WHERE x1 BETWEEN 0 AND {z - 1} AND x2 BETWEEN 0 AND {z - 1} GROUP BY x1, x2"


def _folded_dense_sql(spec: CubeSpec) -> str:
    return f"SELECT {_axes(spec, 'g.')}, coalesce(v, 0) AS v, coalesce(cnt, 0) AS cnt FROM ({_grid_sql(spec)}) g LEFT JOIN ({_folded_sql(spec.sizes[0])}) b USING ({_axes(spec)})"


# cubes ------------------------------------------------------------------------
for _k, _src in CATALOGUE.items():
    _add(f"base_cube_{_k}", lambda s, d, k=_k: L.build_base(facts(s, d, k), CATALOGUE[k].spec), _base_sql(_k))
_add("dense_grid_k1", lambda s, d: dense(s, d, "k1"), _dense_sql("k1"))

_K0 = CubeSpec((8, 8), ((2, 2), (2, 2)))
_K0B = CubeSpec((8, 8), ((4,), (4,)))
_add("prefix_cube_fig1", lambda s, d: L.build_prefix(literal_grid(s, EXAMPLE), _K0), _region_sql(_example_sql(), _K0, _le(_K0)))
for _k in ("k1", "k3"):
    _add(f"prefix_cube_{_k}", lambda s, d, k=_k: L.build_prefix(dense(s, d, k), CATALOGUE[k].spec), _region_sql(_dense_sql(_k), CATALOGUE[_k].spec, _le(CATALOGUE[_k].spec)))
_add(
    "prefix_cube_tiled_k7",
    lambda s, d: L.build_prefix(dense(s, d, "k7"), CATALOGUE["k7"].spec, "tiled_scan", 16),
    f"WITH a AS (SELECT x1, x2, sum(v) OVER w AS v, sum(cnt) OVER w AS cnt FROM ({_dense_sql('k7')}) WINDOW w AS (PARTITION BY x2 ORDER BY x1)) "
    "SELECT x1, x2, CAST(sum(v) OVER w AS BIGINT) AS v, CAST(sum(cnt) OVER w AS BIGINT) AS cnt FROM a WINDOW w AS (PARTITION BY x1 ORDER BY x2)",
)
_same_box = lambda spec, boxes: " AND ".join(f"b.{x} // {b} = c.{x} // {b}" for x, b in zip(spec.axes, boxes))
_add("local_array_fig2", lambda s, d: L.build_local(literal_grid(s, EXAMPLE), _K0, (4, 4)), _region_sql(_example_sql(), _K0, f"{_le(_K0)} AND {_same_box(_K0, (4, 4))}"))


def _overlay_sql(grid: str, spec: CubeSpec, boxes) -> str:
    """Anchor and faces straight from the regions of base cells."""
    n, parts = spec.n, []
    start = [f"c.{x} - c.{x} % {b}" for x, b in zip(spec.axes, boxes)]

    def region(j, at):
        return " AND ".join((f"b.{x} BETWEEN {start[i]} AND {at[i]}" if i < j else f"b.{x} < {start[i]}" if i == j else f"b.{x} <= {at[i]}") for i, x in enumerate(spec.axes))

    own = [f"c.{x}" for x in spec.axes]
    ys = ", ".join(f"c.{x} AS y{i + 1}" for i, x in enumerate(spec.axes))
    grouped = ", ".join(f"c.{x}" for x in spec.axes)
    anchor = " AND ".join(f"c.{x} % {b} = 0" for x, b in zip(spec.axes, boxes))
    total = lambda cond, less: ", ".join(f"CAST(coalesce(sum(CASE WHEN {cond} THEN b.{c} ELSE 0 END) - sum(CASE WHEN {less} THEN b.{c} ELSE 0 END), 0) AS BIGINT) AS {c}" for c in ("v", "cnt"))
    outside = " OR ".join(f"({region(j, start)})" for j in range(n))
    parts.append(f"SELECT 0 AS face, {ys}, {total(outside, 'FALSE')} FROM g c, g b WHERE {anchor} AND {' + '.join(own)} > 0 GROUP BY {grouped}")
    for j in range(n):
        parts.append(f"SELECT {j + 1} AS face, {ys}, {total(region(j, own), region(j, start))} FROM g c, g b WHERE c.{spec.axes[j]} % {boxes[j]} = 0 AND c.{spec.axes[j]} > 0 AND NOT ({anchor}) GROUP BY {grouped}")
    return f"WITH g AS ({grid}) " + " UNION ALL ".join(parts)


def _overlay(dense_: DataFrame, spec: CubeSpec, boxes) -> DataFrame:
    return L.build_overlay(L.build_prefix(dense_, spec), spec, boxes)


_add("overlay_fig2", lambda s, d: _overlay(literal_grid(s, EXAMPLE), _K0, (4, 4)), _overlay_sql(_example_sql(), _K0, (4, 4)))
_add("overlay_k3", lambda s, d: _overlay(dense(s, d, "k3"), CATALOGUE["k3"].spec, (20, 3, 5)), _overlay_sql(_dense_sql("k3"), CATALOGUE["k3"].spec, (20, 3, 5)))
_K3M = CubeSpec((80, 3, 5), ((5, 4), (), (2,)))
for _name, _spec, _k in (("h2_k1", CATALOGUE["k1"].spec, "k1"), ("h3_k1", K1_TALL, "k1"), ("mixed_k3", _K3M, "k3")):
    _add(f"rect_cube_{_name}", lambda s, d, k=_k, p=_spec: L.build_rect(dense(s, d, k), p), _rect_sql(_dense_sql(_k), _spec))
    _add(f"band_cube_{_name}", lambda s, d, k=_k, p=_spec: L.build_band(dense(s, d, k), p), _band_sql(_dense_sql(_k), _spec))
_add("band_cube_fig5", lambda s, d: L.build_band(L.densify(L.build_base(folded(s, d, 8), _K0), _K0), _K0), _band_sql(_folded_dense_sql(_K0), _K0))


def _special_cases(s: SparkSession, d: str) -> DataFrame:
    g, spec = dense(s, d, "k3"), CATALOGUE["k3"].spec
    flat, h2 = spec.flat(), CubeSpec(spec.sizes, ((4,), (3,), (5,)))
    pair = lambda name, df: df.select(F.lit(name).alias("layout"), *spec.axes, "v", "cnt")
    return pair("rect_flat", L.build_rect(g, flat)).unionByName(pair("band_flat", L.build_band(g, flat))).unionByName(pair("rect_h2", L.build_rect(g, h2).where("not (x1 % 4 = 0 and x2 % 3 = 0 and x3 % 5 = 0)")))


_S3 = CATALOGUE["k3"].spec
_add(
    "special_cases_k3",
    _special_cases,
    f"SELECT 'rect_flat' AS layout, * FROM ({_dense_sql('k3')}) UNION ALL SELECT 'band_flat', * FROM ({_region_sql(_dense_sql('k3'), _S3, _le(_S3))}) "
    f"UNION ALL SELECT 'rect_h2', * FROM ({_region_sql(_dense_sql('k3'), _S3, _le(_S3) + ' AND ' + _same_box(_S3, (4, 3, 5)))}) WHERE NOT (x1 % 4 = 0 AND x2 % 3 = 0 AND x3 % 5 = 0)",
)
_add("to_base_k1", lambda s, d: L.prefix_to_base(L.band_to_prefix(L.build_band(dense(s, d, "k1"), K1_TALL), K1_TALL), K1_TALL), _dense_sql("k1"))

# hierarchy ----------------------------------------------------------------------
_r1 = K1_TALL.radices[0]
_add(
    "digits_k1",
    lambda s, d: s.range(50).select(F.col("id").cast("int").alias("x1"), *[digits(F.col("id"), _r1)[i].alias(f"d{i + 1}") for i in range(len(_r1))]),
    "SELECT CAST(range AS INT) AS x1, " + ", ".join(f"CAST(range // {K1_TALL.strides[0][len(_r1) - 1 - i]} % {_r1[i]} AS INT) AS d{i + 1}" for i in range(len(_r1))) + " FROM range(50)",
)


def _hierarchy(s: SparkSession, d: str) -> DataFrame:
    g, spec = L.grid(s, K1_TALL), K1_TALL
    return g.select(*spec.axes, level_of(spec).alias("level"), *[c.alias(f"p{i + 1}") for i, c in enumerate(parent_of(spec))], *[c.alias(f"r{i + 1}") for i, c in enumerate(reach_of(spec))], *[c.alias(f"b{i + 1}") for i, c in enumerate(block_of(spec, 2))])


def _hierarchy_sql(spec: CubeSpec) -> str:
    lv = _level(spec)
    pick = lambda f: "CASE " + lv + "".join(f" WHEN {k} THEN {f(k)}" for k in range(1, spec.height + 1)) + " END"
    cols = [f"CAST({lv} AS INT) AS level"]
    for i, (x, s, z) in enumerate(zip(spec.axes, spec.strides, spec.sizes)):
        cols.append(f"CAST({pick(lambda k, i=i: _anchors(spec, k)[i] if k < spec.height else 'NULL')} AS INT) AS p{i + 1}")
        cols.append(f"CAST(least(c.{x} + {pick(lambda k, s=s: s[k - 1])} - 1, {z - 1}) AS INT) AS r{i + 1}")
        cols.append(f"CAST(c.{x} // {s[1]} AS INT) AS b{i + 1}")
    return f"SELECT {_axes(spec, 'c.')}, {', '.join(cols)} FROM ({_grid_sql(spec)}) c"


_add("level_parent_reach_k1", _hierarchy, _hierarchy_sql(K1_TALL))
_add(
    "level_census_k1",
    lambda s, d: s.createDataFrame([(k + 1, n) for k, n in enumerate(K1_TALL.census())], "level int, cells long"),
    f"SELECT CAST({_level(K1_TALL)} AS INT) AS level, count(*) AS cells FROM ({_grid_sql(K1_TALL)}) c GROUP BY 1",
)
_add(
    "chain_k1",
    lambda s, d: L.grid(s, K1_TALL).select(*[F.col(x).alias(f"c{i + 1}") for i, x in enumerate(K1_TALL.axes)], F.explode(chain_of(K1_TALL)).alias("a")).select("c1", "c2", "c3", "a.*"),
    " UNION ".join(f"SELECT c.x1 AS c1, c.x2 AS c2, c.x3 AS c3, " + ", ".join(f"{a} AS x{i + 1}" for i, a in enumerate(_anchors(K1_TALL, k))) + f" FROM ({_grid_sql(K1_TALL)}) c" for k in range(K1_TALL.height)),
)

# queries ------------------------------------------------------------------------


def _answers(layout: str, k: str, spec: CubeSpec | None = None, **options):
    def run(s: SparkSession, d: str) -> DataFrame:
        p = spec or CATALOGUE[k].spec
        cube = L.build(layout, dense(s, d, k), p)
        return Q.range_sum(layout, cube, box_queries(s, p, BOXES), p, **options).drop("cells_read")

    return run


def _blocked(s: SparkSession, d: str) -> DataFrame:
    p = CATALOGUE["k1"].spec
    g = dense(s, d, "k1")
    return Q.range_sum_blocked(L.build_local(g, p, K1_BOXES), _overlay(g, p, K1_BOXES), box_queries(s, p, BOXES), p, K1_BOXES).drop("cells_read")


for _layout in ("base", "prefix", "rect", "band"):
    _add(f"range_sum_{_layout}_k1", _answers(_layout, "k1"), _box_total_sql("k1"))
for _layout in ("rect", "band"):
    _add(f"range_sum_{_layout}_h3_k1", _answers(_layout, "k1", K1_TALL), _box_total_sql("k1"))
_add("range_sum_band_cancelled_k1", _answers("band", "k1", K1_TALL, cancel_shared=True), _box_total_sql("k1"))
_add("range_sum_blocked_k1", _blocked, _box_total_sql("k1"))
for _k in [k for k in CATALOGUE if k != "k1"]:
    _add(f"range_sum_band_{_k}", _answers("band", _k), _box_total_sql(_k))


def _aggregate(agg: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        p = CATALOGUE["k1"].spec
        return Q.range_agg("band", L.build_band(dense(s, d, "k1"), p), box_queries(s, p, BOXES), p, agg).drop("cells_read")

    return run


_add("range_count", _aggregate("count"), f"SELECT qid, n AS value FROM ({_box_total_sql('k1')})")
_add("range_avg", _aggregate("avg"), f"SELECT qid, CASE WHEN n <> 0 THEN CAST(total AS DOUBLE) / n END AS value FROM ({_box_total_sql('k1')})")
_add(
    "rolling_sum",
    lambda s, d: Q.rolling(L._scan(dense(s, d, "k2"), CATALOGUE["k2"].spec, (83, 1)), CATALOGUE["k2"].spec, 0, 6),
    f"SELECT x1, x2, CAST(sum(v) OVER w AS BIGINT) AS v, CAST(sum(cnt) OVER w AS BIGINT) AS cnt FROM ({_dense_sql('k2')}) WINDOW w AS (PARTITION BY x2 ORDER BY x1 ROWS BETWEEN 5 PRECEDING AND CURRENT ROW)",
)


def _edge_boxes(s: SparkSession) -> DataFrame:
    rows = [(0, [0, 0, 0], [49, 10, 8]), (1, [5, 5, 5], [5, 5, 5]), (2, [9, 0, 0], [3, 10, 8]), (3, [-4, -1, -9], [99, 99, 99]), (4, [60, 0, 0], [70, 1, 1]), (5, [0, 3, 0], [49, 3, 8]), (6, [0, 0, 0], [20, 4, 4])]
    return s.createDataFrame(rows, "qid long, lo array<int>, hi array<int>")


_add(
    "degenerate_boxes",
    lambda s, d: Q.range_sum("band", L.build_band(dense(s, d, "k1"), K1_TALL), _edge_boxes(s), K1_TALL).drop("cells_read"),
    "SELECT q.qid, CAST(coalesce(sum(v), 0) AS BIGINT) AS total, CAST(coalesce(sum(cnt), 0) AS BIGINT) AS n FROM (VALUES (0,0,0,0,49,10,8),(1,5,5,5,5,5,5),(2,9,0,0,3,10,8),(3,-4,-1,-9,99,99,99),(4,60,0,0,70,1,1),(5,0,3,0,49,3,8),(6,0,0,0,20,4,4)) q(qid,a,b,c,e,f,g) "
    f"LEFT JOIN ({_base_sql('k1')}) k ON k.x1 BETWEEN a AND e AND k.x2 BETWEEN b AND f AND k.x3 BETWEEN c AND g GROUP BY q.qid",
)
_P1 = CATALOGUE["k1"].spec


def _corner_sql(spec: CubeSpec) -> str:
    ends = [f"(SELECT qid, h{i} AS x{i}, 1 AS w{i} FROM q UNION ALL SELECT qid, l{i} - 1, -1 FROM q WHERE l{i} > 0) e{i}" for i in range(1, spec.n + 1)]
    joined = ends[0] + "".join(f" JOIN {e} USING (qid)" for e in ends[1:])
    return f"WITH q AS ({box_sql(spec, BOXES)}) SELECT qid, {', '.join(f'CAST({x} AS INT) AS {x}' for x in spec.axes)}, CAST({' * '.join(f'w{i + 1}' for i in range(spec.n))} AS INT) AS w FROM {joined}"


_add("signed_reads_prefix", lambda s, d: corners(box_queries(s, _P1, BOXES), _P1), _corner_sql(_P1))
_add(
    "signed_reads_band",
    lambda s, d: Q.reads_of("band", box_queries(s, K1_TALL, BOXES), K1_TALL),
    f"WITH r AS ({_corner_sql(K1_TALL)}) SELECT qid, x1, x2, x3, w FROM ("
    + " UNION ".join("SELECT qid, x1 AS c1, x2 AS c2, x3 AS c3, w, " + ", ".join(f"CAST({a} AS INT) AS x{i + 1}" for i, a in enumerate(_anchors(K1_TALL, k, "r."))) + " FROM r" for k in range(K1_TALL.height))
    + ")",
)
_add("signed_reads_rect", lambda s, d: bag(Q.reads_of("rect", box_queries(s, K1_TALL, BOXES), K1_TALL), K1_TALL))

# changes ------------------------------------------------------------------------


def _changes(s: SparkSession, n: int = 40) -> DataFrame:
    spec = K1_TALL
    at = [F.expr(f"cast((qid * {p} + {r}) % {z} as int)").alias(f"u{i + 1}") for i, (z, p, r) in enumerate(zip(spec.sizes, (7919, 6101, 7177), (13, 5, 1)))]
    return s.range(n).withColumnRenamed("id", "qid").select("qid", *at)


_changes_sql = "SELECT range AS qid, (range * 7919 + 13) % 50 AS u1, (range * 6101 + 5) % 11 AS u2, (range * 7177 + 1) % 9 AS u3 FROM range(40)"


def _touched_sql(inside: str) -> str:
    return f"SELECT u.qid, c.x1, c.x2, c.x3 FROM ({_changes_sql}) u JOIN ({_grid_sql(K1_TALL)}) c ON u1 <= c.x1 AND u2 <= c.x2 AND u3 <= c.x3 AND {inside}"


def _by(spec: CubeSpec) -> dict[str, str]:
    same = "(u1 = c.x1 AND u2 = c.x2 AND u3 = c.x3)"
    return {
        "prefix": "TRUE",
        "rect": f"({same} AND {_level(spec)} = {spec.height} OR {_parent_cond(spec, '{0} <= u1 AND {1} <= u2 AND {2} <= u3')})",
        "band": f"NOT {_parent_cond(spec, 'u1 <= {0} AND u2 <= {1} AND u3 <= {2}')}",
    }


#: What made-up changes touch, by layout.
TOUCHED = {layout: _touched_sql(cond) for layout, cond in _by(K1_TALL).items()}


def order_changes(s: SparkSession, d: str) -> DataFrame:
    """All orders as one batch of changes to the grid of K3: a change a cell that they
    fall on, numbered by its place."""
    deltas = U.facts_to_deltas(facts(s, d, "k3"), None, _K3M)
    return deltas.select(F.expr("cast((u1 * 3 + u2) * 5 + u3 as bigint)").alias("qid"), "*")


order_changes_sql = f"SELECT CAST((x1 * 3 + x2) * 5 + x3 AS BIGINT) AS qid, x1 AS u1, x2 AS u2, x3 AS u3, v AS delta, cnt AS dcnt FROM ({_base_sql('k3')})"


def _order_touched_sql(inside: str) -> str:
    return f"SELECT u.qid, c.x1, c.x2, c.x3, u.delta, u.dcnt FROM ({order_changes_sql}) u JOIN ({_grid_sql(_K3M)}) c ON u1 <= c.x1 AND u2 <= c.x2 AND u3 <= c.x3 AND {inside}"


for _layout, _cond in _by(_K3M).items():
    _add(f"affected_{_layout}", lambda s, d, x=_layout: U.affected(x, order_changes(s, d), _K3M).select("qid", *_K3M.axes, "delta", "dcnt"), _order_touched_sql(_cond))
_add("affected_band_descent", lambda s, d: U.affected_band_descent(order_changes(s, d), _K3M).select("qid", *_K3M.axes, "delta", "dcnt"), _order_touched_sql(_by(_K3M)["band"]))


def _updated(layout: str, how: str = "cells"):
    def run(s: SparkSession, d: str) -> DataFrame:
        spec = CATALOGUE["k1"].spec
        old = L.build(layout, dense(s, d, "k1", f"NOT ({HELD_OUT})"), spec)
        return U.apply_updates(layout, old, U.facts_to_deltas(facts(s, d, "k1", HELD_OUT), None, spec), spec, how)

    return run


_add("update_prefix", _updated("prefix"), ORACLES["prefix_cube_k1"])
_add("update_rect", _updated("rect"), ORACLES["rect_cube_h2_k1"])
_add("update_band", _updated("band"), ORACLES["band_cube_h2_k1"])
_add("update_delta_cube", _updated("band", "delta_cube"), ORACLES["band_cube_h2_k1"])

# costs and designs ----------------------------------------------------------------
_SMALL = {"band_222": CubeSpec((8, 8), ((2, 2), (2, 2))), "band_24": CubeSpec((8, 8), ((4,), (4,))), "uneven": CubeSpec((11, 7), ((3, 2), (4,)))}


def _costs(cls: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = []
        for name, spec in _SMALL.items():
            c = {"band": costs.band_costs, "prefix": costs.prefix_costs}[cls](spec)
            rows.append((name, round(float(c["e_query"]), 6), round(float(c["e_update"]), 6), int(c["w_update"])))
        return s.createDataFrame(rows, "design string, e_query double, e_update double, w_update long")

    return run


def _cost_sql(cls: str) -> str:
    parts = []
    for name, spec in _SMALL.items():
        grid = _grid_sql(spec)
        one = {"prefix": "1", "band": " + ".join(["1"] + [f"(CASE WHEN {' OR '.join(f'{a} <> {b}' for a, b in zip(_anchors(spec, k), _anchors(spec, k - 1)))} THEN 1 ELSE 0 END)" for k in range(1, spec.height)])}[cls]
        cond = "TRUE" if cls == "prefix" else "NOT " + _parent_cond(spec, " AND ".join(f"b.{x} <= {{{i}}}" for i, x in enumerate(spec.axes)))
        # every prefix read at c is an upper end or a lower end of an axis in as many boxes
        weight = " * ".join(str(z) for z in spec.sizes)
        boxes = " * ".join(str(z * (z + 1) // 2) for z in spec.sizes)
        parts.append(
            f"SELECT '{name}' AS design, round((SELECT sum(CAST({one} AS DOUBLE)) FROM ({grid}) c) * ({weight}) / ({boxes}), 6) AS e_query, round(avg(n), 6) AS e_update, max(n) AS w_update "
            f"FROM (SELECT {_axes(spec, 'b.')}, count(*) AS n FROM ({grid}) b JOIN ({grid}) c ON {_le(spec)} AND {cond} GROUP BY {_axes(spec, 'b.')})"
        )
    return " UNION ALL ".join(parts)


_add("cost_band", _costs("band"), _cost_sql("band"))
_add("cost_prefix", _costs("prefix"), _cost_sql("prefix"))
_add(
    "measured_query_cost",
    lambda s, d: Q.reads_of("band", box_queries(s, K1_TALL, BOXES), K1_TALL).groupBy("qid").agg(F.count("*").alias("cells")).agg(F.sum("cells").alias("cells"), F.max("cells").alias("most"), F.count("*").alias("boxes")),
    f"SELECT CAST(sum(n) AS BIGINT) AS cells, max(n) AS most, count(*) AS boxes FROM (SELECT qid, count(*) AS n FROM ({ORACLES['signed_reads_band']}) GROUP BY qid)",
)
_add(
    "measured_update_cost",
    lambda s, d: U.affected_band(_changes(s), K1_TALL).groupBy("qid").agg(F.count("*").alias("cells")),
    f"SELECT qid, count(*) AS cells FROM ({TOUCHED['band']}) GROUP BY qid",
)
_add(
    "prefix_layers",
    lambda s, d: s.createDataFrame([(k, costs.prefix_layers(2, 128, k)[0], float(costs.prefix_layers(2, 128, k)[1])) for k in range(1, 129)], "k int, cells long, touched double"),
    "SELECT CAST(k AS INT) AS k, 128 * 128 - (128 - k) * (128 - k) AS cells, ((128 - k) * (129 - k) / 256.0) * ((128 - k) * (129 - k) / 256.0) AS touched FROM (SELECT range AS k FROM range(1, 129))",
)


def _native(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        base = L.build_base(facts(s, d, "k3"), _S3)
        g = base.rollup("x2", "x3") if kind == "rollup" else base.cube("x2", "x3")
        return g.agg(F.sum("v").alias("v"), F.sum("cnt").alias("cnt"))

    return run


for _kind in ("rollup", "cube"):
    _add(f"{_kind}_k3", _native(_kind), f"SELECT x2, x3, CAST(sum(v) AS BIGINT) AS v, CAST(sum(cnt) AS BIGINT) AS cnt FROM ({_base_sql('k3')}) GROUP BY {_kind.upper()} (x2, x3)")


def flagship(s: SparkSession, d: str) -> DataFrame:
    """Box sums over the band layout, with the cells that each reads."""
    p = CATALOGUE["k1"].spec
    return Q.range_sum("band", L.build_band(dense(s, d, "k1"), p), box_queries(s, p, BOXES), p)
