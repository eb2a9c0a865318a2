"""Registered design spaces and their optima, with twins that cost every design in SQL
from per-axis tables made by enumeration."""

from __future__ import annotations

import itertools
import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators import update as U
from .plans import costs
from .plans import designs as D
from .plans import space as S
from .queries import _add, _folded_sql, _grid_sql, _level, _parent_cond, folded
from .spec import CubeSpec

_RECT, _BLOCKED, _BAND = "rect", "blocked", "band"


def _numbered(picks: list) -> str:
    rows = ", ".join(f"({i}, '{x if isinstance(x, int) else ','.join(map(str, x))}', {x if isinstance(x, int) else 0})" for i, x in enumerate(picks))
    return f"SELECT * FROM (VALUES {rows}) t(i, label, b)"


def _rect_sql(d: int, picks: list) -> str:
    end = f"least(x // b * b + b, {d})"
    return (
        f"o AS ({_numbered(picks)}), v AS (SELECT range AS x FROM range({d})), "
        f"e AS (SELECT i, CAST(sum(h.x // b - l.x // b + 1 + CAST(l.x % b <> 0 AS INT)) AS DOUBLE) / {d * (d + 1) // 2} AS hits, CAST(max(h.x // b - l.x // b + 1 + CAST(l.x % b <> 0 AS INT)) AS DOUBLE) AS most FROM o, v l JOIN v h ON l.x <= h.x GROUP BY i), "
        f"a AS (SELECT i, label, 2.0 AS height, CAST(sum({end} - x) AS DOUBLE) / {d} AS rest, CAST(max({end} - x) AS DOUBLE) AS size, CAST(sum(CAST(x + 1 <> {end} AS INT)) AS DOUBLE) AS inner_, CAST(sum({end} - 1 - x) AS DOUBLE) / {d} AS far FROM o, v GROUP BY i, label), "
        "t AS (SELECT * FROM a JOIN e USING (i))"
    )


def _blocked_sql(d: int, picks: list) -> str:
    end, start = f"least(x // b * b + b, {d})", "x % b = 0"
    num = lambda e, name: f"CAST(sum({e}) AS DOUBLE) AS {name}"
    at = ", ".join(
        f"{num(f'CASE WHEN x = {u} THEN {end} - x END', f'rest{u}')}, {num(f'CAST({start} AND x >= {u} AS INT)', f'le{u}')}, {num(f'CAST({start} AND x > {u} AS INT)', f'lt{u}')}, {num(f'CAST({start} AND x = {u} AS INT)', f'is{u}')}, "
        f"{num(f'CASE WHEN {start} AND x = {u} THEN {end} - x ELSE 0 END', f'box{u}')}, {num(f'CASE WHEN {start} AND x >= {u} THEN {end} - x ELSE 0 END', f'after{u}')}, {num(f'CAST(x >= {u} AS INT)', f'up{u}')}"
        for u in (0, 1)
    )
    base = (
        f"{num(f'CAST({start} AS INT)', 'r')}, {num(f'{end} - x', 'rest')}, {num(f'CASE WHEN {start} THEN x + 1 ELSE 0 END', 'le')}, {num(f'CASE WHEN {start} THEN x ELSE 0 END', 'lt')}, {num(f'CASE WHEN {start} THEN (x + 1) * ({end} - x) ELSE 0 END', 'le_box')}, "
        f"CAST(sum(CAST(x < b AS INT)) AS DOUBLE) / {d} AS first_, CAST(sum(CAST({start} AS INT)) AS DOUBLE) / {d} AS on_, CAST(max(least(b, {d})) AS DOUBLE) AS size, CAST({d * (d + 1) / 2} AS DOUBLE) AS half, CAST({d} AS DOUBLE) AS whole"
    )
    return f"o AS ({_numbered(picks)}), v AS (SELECT range AS x FROM range({d})), t AS (SELECT i, label, {base}, {at} FROM o, v GROUP BY i, label)"


def _band_sql(d: int, picks: list, levels: int) -> str:
    rows = []
    for i, x in enumerate(picks):
        own = (1,) * (levels - len(x)) + tuple(x)
        strides = [math.prod(own[len(own) - k :]) for k in range(levels + 1)]
        rows += [f"({i}, '{','.join(map(str, x))}', {len(x)}, {k}, {strides[k - 1]}, {strides[k]}, {own[levels - k]}, {own[-1]})" for k in range(1, levels)]
    cols = ", ".join(
        f"CAST(sum(CASE WHEN k = {k} AND x // low % base = 0 THEN 1 ELSE 0 END) AS DOUBLE) AS zero{k}, CAST(sum(CASE WHEN k = {k} AND x % low = 0 THEN x - x % high + 1 ELSE 0 END) AS DOUBLE) AS below{k}, CAST(sum(CASE WHEN k = {k} AND x % high = 0 THEN x + 1 ELSE 0 END) AS DOUBLE) AS own{k}"
        for k in range(1, levels)
    )
    return f"o AS (SELECT * FROM (VALUES {', '.join(rows)}) t(i, label, height, k, low, high, base, last)), v AS (SELECT range AS x FROM range({d})), t AS (SELECT i, label, CAST(height AS DOUBLE) AS height, CAST({d} // max(last) + CAST({d} % max(last) > 0 AS INT) AS DOUBLE) AS roots, {cols} FROM o, v GROUP BY i, label, height)"


def _product(n: int, *names: str, skip: int = -1) -> str:
    return "(" + (" * ".join(f"a{i + 1}.{names[i if len(names) > 1 else 0]}" for i in range(n) if i != skip) or "CAST(1 AS DOUBLE)") + ")"


def _cost_sql(cls: str, n: int, d: int, measure: str, picks: list) -> str:
    """(cls, design, height, x, y) of every design, x and y as `measure` says."""
    cells = repr(float(d) ** n)
    p = lambda *names, skip=-1: _product(n, *names, skip=skip)
    height = "2.0"
    if cls == _RECT:
        tables = _rect_sql(d, picks)
        x, y = {"expected": (p("hits"), p("rest")), "worst": (p("most"), p("size")), "memory": (f"{cells} - {p('inner_')}", p("far"))}[measure]
    elif cls == _BAND:
        levels = max(2, *map(len, picks))
        tables, height = _band_sql(d, picks, levels), "greatest(" + ", ".join(f"a{i + 1}.height" for i in range(n)) + ")"
        total = repr((d * (d + 1) / 2) ** n)
        kept, touched = f"({height} * {cells})", total
        for k in range(1, levels):
            kept = f"({kept} - CASE WHEN {k} < {height} THEN {p(f'zero{k}')} ELSE 0 END)"
            touched = f"({touched} - CASE WHEN {k} < {height} THEN {p(f'below{k}')} - {p(f'own{k}')} ELSE 0 END)"
        flat = f"{height} = 1"
        x, y = {"expected": (f"{kept} * {(2 / (d + 1)) ** n!r}", f"{touched} / {cells}"), "memory": (f"CASE WHEN {flat} THEN NULL ELSE {p('roots')} END", f"CASE WHEN {flat} THEN NULL ELSE ({total} - {p('below1')}) / {cells} END")}[measure]
    else:
        tables = _blocked_sql(d, picks)
        flat = " AND ".join(f"a{i + 1}.size >= {d}" for i in range(n))
        height = f"CASE WHEN {flat} THEN 1.0 ELSE 2.0 END"
        if measure == "expected":
            reads, touched = f"(2 - {p('first_')})", f"({p('rest')} + ({p('le')} - {p('r')}))"
            for j in range(n):
                reads = f"({reads} + (1 - a{j + 1}.first_) * (1 - {p('on_', skip=j)}))"
                face = p(*["rest" if i < j else "lt" if i == j else "half" for i in range(n)])
                less = p(*["whole" if i < j else "lt" if i == j else "le_box" for i in range(n)])
                touched = f"({touched} + ({face} - {less}))"
            x, y = f"{(2 * d / (d + 1.0)) ** n!r} * {reads}", f"{touched} / {cells}"
        elif measure == "memory":
            held = f"({p('r')} - 1)"
            for j in range(n):
                held = f"({held} + (a{j + 1}.r - 1) * ({float(d) ** (n - 1)!r} - {p('r', skip=j)}))"
            x, y = f"CASE WHEN {flat} THEN NULL ELSE {held} END", f"CASE WHEN {flat} THEN NULL ELSE {p('rest')} / {cells} END"
        else:
            raise ValueError(measure)
    design = (" || ' ' || " if cls == _BAND else " || ',' || ").join(f"a{i + 1}.label" for i in range(n))
    joined = "t a1" + "".join(f" JOIN t a{i} ON a{i}.i >= a{i - 1}.i" for i in range(2, n + 1))
    return f"(WITH {tables} SELECT '{cls}' AS cls, {design} AS design, CAST({height} AS INT) AS height, {x} AS x, {y} AS y FROM {joined})"


def _optima_sql(designs: str, x: str, y: str) -> str:
    """What no other of its class beats: each x's least y that is under those before."""
    return (
        f"WITH d AS ({designs}), m AS (SELECT cls, x, min(y) AS y FROM d WHERE x IS NOT NULL AND y IS NOT NULL GROUP BY cls, x), "
        "r AS (SELECT *, min(y) OVER (PARTITION BY cls ORDER BY x ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS least FROM m) "
        f"SELECT d.cls, d.design, d.height, d.x AS {x}, d.y AS {y} FROM d JOIN r USING (cls, x, y) WHERE least IS NULL OR y < least"
    )


def _picks(cls: str, d: int, measure: str, which: str) -> list:
    if measure == "memory":
        sizes = S.buffer_sizes(d)
        return [(b,) if b == d else (-(-d // b), b) for b in sizes] if cls == _BAND else sizes
    return S.options(cls, d, which)


def _graph(measure: str, n: int, d: int, which: str = "all"):
    x, y = S.MEASURES[measure]
    return lambda s, _: S.tradeoff(s, measure, n, d, which).select("cls", "design", "height", x, y)


def _graph_sql(measure: str, n: int, d: int, which: str = "all") -> str:
    union = " UNION ALL ".join(f"SELECT * FROM {_cost_sql(cls, n, d, measure, _picks(cls, d, measure, which))}" for cls in (_BLOCKED, _RECT, _BAND))
    return _optima_sql(union, *S.MEASURES[measure])


# expected cells of queries against those of changes; block sizes that divide the axis
# where there are too many others
for _name, _n, _d, _which in (("pareto_expected", 4, 128, "all"), ("pareto_expected_n2_d128", 2, 128, "all"), ("pareto_expected_n7_d128", 7, 128, "divisors"), ("pareto_expected_n4_d1024", 4, 1024, "divisors")):
    _add(_name, _graph("expected", _n, _d, _which), _graph_sql("expected", _n, _d, _which))
# the other settings of the analysis, but for those with over two million band designs
for _n, _d in ((2, 512), (2, 1024), (3, 128), (3, 512), (3, 1024), (4, 512), (5, 128), (5, 512), (5, 1024), (6, 128), (6, 512)):
    _add(f"pareto_expected_n{_n}_d{_d}", _graph("expected", _n, _d, "divisors"), _graph_sql("expected", _n, _d, "divisors"))
# memory against changes outside the buffer, all block sizes
for _n, _d in ((4, 128), (4, 512), (4, 1024), (5, 128), (6, 128), (7, 128)):
    _add("pareto_memory" if (_n, _d) == (4, 128) else f"pareto_memory_n{_n}_d{_d}", _graph("memory", _n, _d), _graph_sql("memory", _n, _d))
# the worst case of all classes
for _name, _n, _d, _which in (("pareto_worst", 4, 128, "all"), ("pareto_worst_n7_d128", 7, 128, "divisors"), ("pareto_worst_n4_d1024", 4, 1024, "divisors")):
    _add(_name, _graph("worst", _n, _d, _which))


def _worst_designs_sql(d: int) -> str:
    """(cls, design, height, x, y) of two-axis designs, from every box and every change."""
    v, cells = f"(SELECT range AS x FROM range({d}))", f"(SELECT CAST(a.range AS INT) AS x1, CAST(b.range AS INT) AS x2 FROM range({d}) a, range({d}) b)"
    o = _numbered(S.block_sizes(d))
    ends = f"SELECT i, label, b, h.x // b - l.x // b + 1 + CAST(l.x % b <> 0 AS INT) AS blocks, 1 + CAST(l.x > 0 AS INT) AS e, CAST(h.x < b AS INT) + CAST(l.x > 0 AND l.x <= b AS INT) AS o, CAST(h.x % b = 0 AS INT) + CAST(l.x > 0 AND (l.x - 1) % b = 0 AS INT) AS z FROM o, {v} l JOIN {v} h ON l.x <= h.x"
    pair = "q.i <= r.i"
    reads = f"SELECT q.i AS i, r.i AS j, max(q.blocks * r.blocks) AS rect, max(2 * q.e * r.e - q.o * r.o + (q.e - q.o) * (r.e - r.z) + (r.e - r.o) * (q.e - q.z)) AS blocked FROM ends q JOIN ends r ON {pair} GROUP BY q.i, r.i"
    start = "c.x1 - c.x1 % q.b AS s1, c.x2 - c.x2 % r.b AS s2"
    touched = (
        "SELECT i, j, label1, label2, b1, b2, u1, u2, count(*) FILTER (u1 >= s1 AND u2 >= s2 AND u1 <= x1 AND u2 <= x2) AS local, "
        "count(*) FILTER (x1 = s1 AND x2 = s2 AND u1 <= x1 AND u2 <= x2 AND (u1 <> x1 OR u2 <> x2)) + count(*) FILTER (x1 = s1 AND x2 <> s2 AND u1 < s1 AND u2 > s2 AND u2 <= x2) + count(*) FILTER (x2 = s2 AND x1 <> s1 AND u2 < s2 AND u1 > s1 AND u1 <= x1) AS overlay "
        f"FROM (SELECT q.i, r.i AS j, q.label AS label1, r.label AS label2, q.b AS b1, r.b AS b2, c.x1, c.x2, u.x1 AS u1, u.x2 AS u2, {start} FROM o q JOIN o r ON {pair}, {cells} c, {cells} u WHERE u.x1 <= c.x1 AND u.x2 <= c.x2) GROUP BY ALL"
    )
    blocks = "SELECT {} AS cls, label1 || ',' || label2 AS design, {} AS height, CAST(any_value({}) AS DOUBLE) AS x, CAST(max({}) AS DOUBLE) AS y FROM touched JOIN reads USING (i, j) GROUP BY label1, label2, b1, b2"
    whole = f"CASE WHEN b1 = {d} AND b2 = {d} THEN 1 ELSE 2 END"
    parts = [f"(WITH o AS ({o}), ends AS ({ends}), reads AS ({reads}), touched AS ({touched}) " + blocks.format("'blocked'", whole, "blocked", "local + overlay") + " UNION ALL " + blocks.format("'rect'", "2", "rect", "local") + ")"]
    bands = []
    for pick in itertools.combinations_with_replacement(S.options(_BAND, d), 2):
        spec = CubeSpec((d, d), tuple(x[1:] for x in pick))
        inside = f"b.x1 <= c.x1 AND b.x2 <= c.x2 AND NOT {_parent_cond(spec, 'b.x1 <= {0} AND b.x2 <= {1}')}"
        bands.append(f"SELECT '{' '.join(','.join(map(str, x)) for x in pick)}' AS design, {spec.height} AS height, max(k) AS y FROM (SELECT count(*) AS k FROM {cells} b JOIN {cells} c ON {inside} GROUP BY b.x1, b.x2)")
    least = f"SELECT height, min(y) AS y FROM ({' UNION ALL '.join(bands)}) GROUP BY height"
    parts.append(f"(SELECT 'band' AS cls, design, height, CAST(4 * height AS DOUBLE) AS x, CAST(y AS DOUBLE) AS y FROM ({' UNION ALL '.join(bands)}) JOIN ({least}) USING (height, y))")
    return " UNION ALL ".join(f"SELECT * FROM {x}" for x in parts)


_add("pareto_worst_n2_d16", _graph("worst", 2, 16), _optima_sql(_worst_designs_sql(16), "w_query", "w_update"))


def _designs(cls: str):
    return lambda s, _: S.design_space(s, cls, 2, 128).select("cls", "design", "height", "e_query", "e_update", "min_cell", "b_update")


def _designs_sql(cls: str, n: int = 2, d: int = 128) -> str:
    parts = (_cost_sql(cls, n, d, m, S.options(cls, d)) for m in ("expected", "memory"))
    return "SELECT e.cls, design, e.height, e.x AS e_query, e.y AS e_update, m.x AS min_cell, m.y AS b_update FROM {} e JOIN {} m USING (design)".format(*parts)


for _cls in (_BLOCKED, _RECT, _BAND):
    _add(f"designs_{_cls}", _designs(_cls), _designs_sql(_cls))


def _choose(s: SparkSession, d: str) -> DataFrame:
    df = S.design_space(s, _BLOCKED, 3, 128, measure="expected").unionByName(S.design_space(s, _RECT, 3, 128, measure="expected")).unionByName(S.design_space(s, _BAND, 3, 128, measure="expected"))
    return D.choose_design(df, 20_000.0).select("cls", "design", "height", "e_query", "e_update")


_all_sql = " UNION ALL ".join(f"SELECT * FROM {_cost_sql(c, 3, 128, 'expected', S.options(c, 128))}" for c in (_BLOCKED, _RECT, _BAND))
_add("choose_design", _choose, f"SELECT cls, design, height, x AS e_query, y AS e_update FROM ({_all_sql}) WHERE y <= 20000 ORDER BY x, y, cls, design LIMIT 1")

# the knee of a graph: the point farthest under the line between its ends, both costs by their logarithms
_add(
    "knee_design",
    lambda s, d: D.knee(S.tradeoff(s, "expected", 2, 128), "e_query", "e_update").select("cls", "design", "e_query", "e_update"),
    "WITH g AS (" + _graph_sql("expected", 2, 128) + "), l AS (SELECT *, ln(e_query) AS a, ln(e_update) AS b FROM g), e AS (SELECT cls, min(a) AS a0, max(a) AS a1, min(b) AS b0, max(b) AS b1 FROM l GROUP BY cls) "
    "SELECT cls, arg_min(design, (round((a - a0) / (a1 - a0) + (b - b0) / (b1 - b0), 9), design)) AS design, arg_min(e_query, (round((a - a0) / (a1 - a0) + (b - b0) / (b1 - b0), 9), design)) AS e_query, arg_min(e_update, (round((a - a0) / (a1 - a0) + (b - b0) / (b1 - b0), 9), design)) AS e_update FROM l JOIN e USING (cls) GROUP BY cls",
)
# the ends of the graphs: the prefix grid is where queries are cheapest
_prefix = ", ".join(f"('{c}', {float(costs.prefix_costs(CubeSpec((128, 128)))['e_query'])!r}, {float(costs.prefix_costs(CubeSpec((128, 128)))['e_update'])!r})" for c in (_BAND, _BLOCKED))
_add(
    "prefix_is_first_point",
    lambda s, d: S.tradeoff(s, "expected", 2, 128).where("cls in ('band', 'blocked')").groupBy("cls").agg(F.round(F.min("e_query"), 6).alias("e_query"), F.round(F.max("e_update"), 6).alias("e_update")),
    f"SELECT cls, round(avg(q), 6) AS e_query, round(avg(u), 6) AS e_update FROM (VALUES ('band'), ('blocked')) k(cls), (SELECT (SELECT avg((1 + CAST(a.range > 0 AS INT)) * 1.0) FROM range(128) a JOIN range(128) b ON a.range <= b.range) AS q1, (SELECT avg(128.0 - range) FROM range(128)) AS u1), (SELECT q1 * q1 AS q, u1 * u1 AS u) GROUP BY cls",
)
# a taller rectangle layout with the same smallest blocks has dearer changes
_PAIRS = [((4, 2), (2, 2, 2)), ((4, 4), (2, 2, 4)), ((6, 2), (3, 2, 2))]


def _taller(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for pair in _PAIRS:
        z = math.prod(pair[0])
        rows.append((z, pair[0][-1], *[float(costs.rect_costs(CubeSpec((z, z), (x[1:], x[1:])))["e_update"]) for x in pair]))
    return s.createDataFrame(rows, "d int, block int, low double, tall double").selectExpr("d", "block", "round(low, 6) as low", "round(tall, 6) as tall")


def _taller_sql() -> str:
    parts = []
    for pair in _PAIRS:
        z, out = math.prod(pair[0]), []
        for x in pair:
            spec = CubeSpec((z, z), (x[1:], x[1:]))
            hit = f"(b.x1 = c.x1 AND b.x2 = c.x2 AND {_level(spec)} = {spec.height}) OR {_parent_cond(spec, 'b.x1 >= {0} AND b.x2 >= {1}')}"
            out.append(f"(SELECT round(count(*) / {float(z * z)}, 6) FROM ({_grid_sql(spec)}) b JOIN ({_grid_sql(spec)}) c ON b.x1 <= c.x1 AND b.x2 <= c.x2 AND ({hit}))")
        parts.append(f"SELECT CAST({z} AS INT) AS d, CAST({pair[0][-1]} AS INT) AS block, {out[0]} AS low, {out[1]} AS tall")
    return " UNION ALL ".join(parts)


_add("rect_taller_updates", _taller, _taller_sql())


# of each height the least worst change of any band among those that facts make, how many
# designs reach it, and the least that all facts touch together
def _height_designs(d: int) -> list[CubeSpec]:
    return [CubeSpec((d, d), tuple(x[1:] for x in pick)) for pick in itertools.combinations_with_replacement(S.options(_BAND, d), 2)]


def _heights(s: SparkSession, sf_dir: str, d: int) -> DataFrame:
    specs = _height_designs(d)
    u = U.facts_to_deltas(folded(s, sf_dir, d), None, CubeSpec((d, d)))
    each = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(p.height).alias("height"), U.touched_band(p).alias("k")) for i, p in enumerate(specs)])
    worst = u.select("dcnt", F.explode(each).alias("x")).groupBy("x.i", "x.height").agg(F.max("x.k").alias("y"), F.sum(F.col("x.k") * F.col("dcnt")).alias("t"))
    return worst.withColumn("least", F.min("y").over(Window.partitionBy("height"))).groupBy("height").agg(
        F.min("y").alias("w_update"), F.count(F.when(F.col("y") == F.col("least"), 1)).alias("designs"), F.min("t").alias("touched")
    )


def _height_sql(d: int) -> str:
    bands = []
    cells = f"(SELECT CAST(a.range AS INT) AS x1, CAST(b.range AS INT) AS x2 FROM range({d}) a, range({d}) b)"
    for spec in _height_designs(d):
        inside = f"b.x1 <= c.x1 AND b.x2 <= c.x2 AND NOT {_parent_cond(spec, 'b.x1 <= {0} AND b.x2 <= {1}')}"
        bands.append(f"SELECT {spec.height} AS height, max(k) AS y, sum(k * cnt) AS t FROM (SELECT count(*) AS k, any_value(b.cnt) AS cnt FROM f b JOIN {cells} c ON {inside} GROUP BY b.x1, b.x2)")
    return f"WITH f AS MATERIALIZED ({_folded_sql(d)}) SELECT height, min(y) AS w_update, count(*) FILTER (y = least) AS designs, CAST(min(t) AS BIGINT) AS touched FROM (SELECT *, min(y) OVER (PARTITION BY height) AS least FROM ({' UNION ALL '.join(bands)})) GROUP BY height"


_add("band_heights_n2_d16", lambda s, d: _heights(s, d, 16), _height_sql(16))
# cells of the outermost layers of a prefix grid against what changes touch beyond them
_add(
    "tradeoff_layers",
    lambda s, _: S.layers(s, 4, 128).selectExpr("k", "min_cell", "round(b_update, 3) as b_update"),
    "SELECT CAST(range AS INT) AS k, CAST(128 * 128 * 128 * 128 - (128 - range) * (128 - range) * (128 - range) * (128 - range) AS DOUBLE) AS min_cell, round(pow((128 - range) * (129 - range) / 256.0, 4), 3) AS b_update FROM range(1, 129)",
)
