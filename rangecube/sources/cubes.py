"""The cube catalogue: axes and measures over the given tables, as SQL expressions
that Spark and other SQL engines read alike."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import CubeSpec


@dataclass(frozen=True)
class CubeSource:
    tables: tuple[str, ...]
    joined: str  # FROM clause with {table} marks
    axes: tuple[str, ...]
    sizes: tuple[int, ...]
    measure: str
    lower: tuple[tuple[int, ...], ...] = ()
    other: tuple[tuple[str, str], ...] = ()  # what engines that count lists from one write instead

    @property
    def spec(self) -> CubeSpec:
        return CubeSpec(self.sizes, self.lower)

    def facts_sql(self, where: str = "") -> str:
        cols = ", ".join(f"CAST({e} AS INT) AS x{i + 1}" for i, e in enumerate(self.axes))
        return f"SELECT {cols}, CAST({self.measure} AS BIGINT) AS v FROM {self.joined}" + (f" WHERE {where}" if where else "")

    def plain_sql(self, where: str = "") -> str:
        text = self.facts_sql(where)
        for here, there in self.other:
            text = text.replace(here, there)
        return text.format(**{t: t for t in self.tables})


def _month(c: str) -> str:
    return f"(year({c}) - 1995) * 12 + month({c}) - 1"


def _dict(c: str, values: list[str]) -> str:
    return f"CASE {c} " + " ".join(f"WHEN '{v}' THEN {i}" for i, v in enumerate(values)) + " END"


_CENTS = "round(l_extendedprice * 100)"
_STATUS, _PRIORITY = ["F", "O", "P"], ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
_SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]
_LANGS = ["de", "en", "es", "fr"]

CATALOGUE: dict[str, CubeSource] = {
    "k1": CubeSource(("lineitem",), "{lineitem}", ("l_quantity - 1", "round(l_discount * 100)", "round(l_tax * 100)"), (50, 11, 9), _CENTS, ((4,), (4,), (3,))),
    "k2": CubeSource(("lineitem",), "{lineitem}", (_month("l_shipdate"), "l_quantity - 1"), (83, 50), _CENTS, ((4,), (4,))),
    "k3": CubeSource(("orders",), "{orders}", (_month("o_orderdate"), _dict("o_orderstatus", _STATUS), _dict("o_orderpriority", _PRIORITY)), (80, 3, 5), "round(o_totalprice * 100)", ((4,), (), (2,))),
    "k4": CubeSource(("orders", "customer", "nation", "region"), "{orders} o JOIN {customer} c ON o.o_custkey = c.c_custkey JOIN (SELECT n_nationkey, row_number() OVER (ORDER BY r_regionkey, n_nationkey) - 1 AS place FROM {nation} JOIN {region} ON n_regionkey = r_regionkey) n ON c.c_nationkey = n.n_nationkey", ("place", _month("o_orderdate"), _dict("c_mktsegment", _SEGMENTS)), (25, 80, 5), "round(o_totalprice * 100)", ((5,), (4,), ())),
    "k5": CubeSource(("lineitem", "part"), "{lineitem} l JOIN {part} p ON l.l_partkey = p.p_partkey", ("p_size - 1", "CAST(substring(p_brand, 7) AS INT) - 1", _dict("p_type", _TYPES)), (50, 25, 6), _CENTS, ((2,), (5,), (2,))),
    "k6": CubeSource(("events",), "{events}", ("(dayofmonth(ts) - 1) * 24 + hour(ts)", _dict("event_type", EVENT_TYPES), "user_id % 16"), (744, 5, 16), "round(value * 100)", ((24,), (), (4,))),
    "k7": CubeSource(("lineitem",), "{lineitem}", ("l_orderkey % 128", "l_partkey % 128"), (128, 128), _CENTS, ((2,), (2,))),
    "k8": CubeSource(("lineitem",), "{lineitem}", ("floor((l_quantity - 1) / 4)", "round(l_discount * 100)", "round(l_tax * 100)", "l_linenumber - 1"), (13, 11, 9, 7), _CENTS, ((2,), (2,), (2,), (2,))),
    "k9": CubeSource(("lineitem",), "{lineitem}", ("l_orderkey % 4", "l_partkey % 4", "l_suppkey % 4", "l_linenumber % 4", "(l_quantity - 1) % 4", "round(l_discount * 100) % 4", "round(l_tax * 100) % 4"), (4,) * 7, "1", ((2,),) * 7),
    "k10": CubeSource(("documents",), "{documents}", (_dict("lang", _LANGS), "substring(source, 4)", "length(bin(n_chars)) - 1"), (4, 20, 20), "n_chars", ((2,), (4,), (4,))),
    "k10q": CubeSource(("documents", "labels"), "{documents} d JOIN {labels} l ON d.doc_id = l.doc_id", (_dict("lang", _LANGS), "substring(source, 4)", "length(bin(n_chars)) - 1"), (4, 20, 20), "quality", ((2,), (4,), (4,))),
    "k10t": CubeSource(("documents", "labels"), "{documents} d JOIN {labels} l ON d.doc_id = l.doc_id", (_dict("lang", _LANGS), "substring(source, 4)"), (4, 20), "toxic", ((2,), (4,))),
    "k11": CubeSource(("conversations",), "{conversations}", ("turn", _dict("role", ["assistant", "system", "user"])), (8, 3), "length(text)", ((2,), ())),
    "k11e": CubeSource(("embeddings",), "{embeddings}", ("label", "floor((embedding[0] + 1) * 8)"), (10, 16), "1", ((5,), (4,)), (("embedding[0]", "embedding[1]"),)),
    "k11p": CubeSource(("pages",), "{pages}", (_dict("split_part(split_part(url, '/', 3), '.', -1)", ["com", "net", "org"]), "length(bin(length(html))) - 1"), (3, 20), "length(html)", ((), (4,))),
    "k11b": CubeSource(("benchmark",), "{benchmark}", ("floor(length(text) / 16.0)",), (32,), "length(text)", ((4,),)),
    "k12": CubeSource(("customer", "supplier"), "(SELECT c_nationkey AS nation, c_acctbal AS bal FROM {customer} UNION ALL SELECT s_nationkey, s_acctbal FROM {supplier}) a", ("nation", "floor((bal + 1000) / 750)"), (25, 16), "round(bal * 100)", ((5,), (4,))),
}


def read_table(spark: SparkSession, sf_dir: str, name: str, schema: str | None = None) -> DataFrame:
    """A table, with the schema that its files have or, where one is given, only the
    columns of that schema: files that differ then fail instead of passing."""
    reader = spark.read.schema(schema) if schema else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def facts(spark: SparkSession, sf_dir: str, name: str, where: str = "") -> DataFrame:
    """Coordinates and measure of each fact; only the columns used are read."""
    src = CATALOGUE[name]
    return spark.sql(src.facts_sql(where), **{t: read_table(spark, sf_dir, t) for t in src.tables})


def literal_grid(spark: SparkSession, rows: list[list[int]]) -> DataFrame:
    data = [(i, j, v, 1) for i, r in enumerate(rows) for j, v in enumerate(r)]
    return spark.createDataFrame(data, "x1 int, x2 int, v long, cnt long")


def box_queries(spark: SparkSession, spec: CubeSpec, count: int) -> DataFrame:
    """qid, lo, hi from fixed primes, so any engine can make the same boxes."""
    lo, hi = zip(*[(f"least({a}, {b})", f"greatest({a}, {b})") for a, b in _ends(spec)])
    ints = lambda xs: F.array(*[F.expr(x).cast("int") for x in xs])
    return spark.range(count).withColumnRenamed("id", "qid").select("qid", ints(lo).alias("lo"), ints(hi).alias("hi"))


_PRIMES = [(7919, 13, 104729, 7), (6101, 5, 15485863, 3), (7177, 1, 32452843, 11), (4999, 2, 49979687, 4), (3571, 8, 67867967, 9), (2741, 6, 86028121, 1), (1999, 3, 122949823, 2)]


def _ends(spec: CubeSpec) -> list[tuple[str, str]]:
    return [(f"(qid * {p} + {r}) % {d}", f"(qid * {s} + {t}) % {d}") for d, (p, r, s, t) in zip(spec.sizes, _PRIMES)]


def box_sql(spec: CubeSpec, count: int) -> str:
    cols = ", ".join(f"least({a}, {b}) AS l{i + 1}, greatest({a}, {b}) AS h{i + 1}" for i, (a, b) in enumerate(_ends(spec)))
    return f"SELECT qid, {cols} FROM (SELECT range AS qid FROM range({count}))"
