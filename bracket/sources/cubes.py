"""The experiments' cubes on the given tables, and the tables themselves.

Codes are SQL expressions shared by Spark and, for the oracles, by other engines; where dialects differ a name in braces
stands for the function, see DIALECTS.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bracket.model import CubeSpec, Dimension
from bracket.operators.cells import build_cells
from bracket.operators.tree import SummaryTree, build_tree

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables; only the columns and rows that a plan asks for are read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


@dataclass(frozen=True)
class Dialect:
    days: str
    json_k: str
    count_upto: str | Callable[[str, str], str]

    def fill(self, text: str) -> str:
        out = text
        for name in ("days", "json_k", "count_upto"):
            while (at := out.find("{" + name + " ")) >= 0:
                end = out.index("}", at)
                args = out[at + len(name) + 2 : end].split("; ")
                form = getattr(self, name)
                out = out[:at] + (form.format(*args) if isinstance(form, str) else form(*args)) + out[end + 1 :]
        return out


def bisected(value: str, thresholds: list[str], first: int = 0) -> str:
    """SQL of how many of the rising thresholds value reaches, by nested CASEs: a comparison for each halving."""
    if not thresholds:
        return str(first)
    k = len(thresholds) // 2
    return f"CASE WHEN {value} >= {thresholds[k]} THEN {bisected(value, thresholds[k + 1 :], first + k + 1)} ELSE {bisected(value, thresholds[:k], first)} END"


def spark_count(value: str, thresholds: str) -> str:
    """The value is bound once, by a lambda, and compared by bisection."""
    return f"transform(array({value}), v -> {bisected('v', thresholds.split(', '))})[0]"


SPARK = Dialect("datediff({0}, DATE '{1}')", "CAST(get_json_object({0}, '$.k') AS INT)", spark_count)
DUCK = Dialect("(CAST({0} AS DATE) - DATE '{1}')", "CAST(json_extract({0}, '$.k') AS INT)", "CAST(len(list_filter([{1}], lambda t: t <= {0})) AS INT)")


def ranked(column: str, values: list[str]) -> str:
    return "CASE " + " ".join(f"WHEN {column} = '{v}' THEN {k}" for k, v in enumerate(values)) + " END"


SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]
SHIP_MONTH = "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1"

#: Fixed values of the skewed cube: prime, row multipliers, one multiplier a dimension, and the domains.
PRIME = 2147483647
ROW_HASH = "(l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 1299709 + l_linenumber * 15485863 + CAST(l_quantity AS BIGINT) * 179424673)"
DIM_HASH = [48271, 69621, 39373, 16807, 41358, 44485, 30269, 62089, 65539, 40692, 53087]
SKEW_SIZES = [2, 4, 8, 16, 32, 64, 128, 128, 128, 128, 128]
SKEWED, SKEW_FROM, SKEW_STEP = 8, 1.8, 0.6 / 7


def zipf_thresholds(size: int, exponent: float) -> list[int]:
    """Ends of the first size-1 values' stretches of [0, PRIME) under a power law."""
    weight = [1 / (j + 1) ** exponent for j in range(size)]
    total, so_far, out = sum(weight), 0.0, []
    for w in weight[:-1]:
        so_far += w
        out.append(int(PRIME * (so_far / total)))
    return out


def _skewed_code(k: int) -> str:
    x = f"((({ROW_HASH} % {PRIME}) * {DIM_HASH[k]} + {(k + 1) * 32452843}) % {PRIME})"
    h = f"(({x} * {x}) % {PRIME})"
    if k >= SKEWED:
        return f"CAST(floor({h} / {PRIME / SKEW_SIZES[k]!r}) AS INT)"
    return "{count_upto " + h + "; " + ", ".join(f"CAST({t} AS BIGINT)" for t in zipf_thresholds(SKEW_SIZES[k], SKEW_FROM - SKEW_STEP * k)) + "}"


@dataclass(frozen=True)
class Cube:
    """tables: the fact first, then (table, fact key, table key) to join; codes: SQL for each dimension; measure: SQL of a bigint, or '' for COUNT."""

    spec: CubeSpec
    fact: str
    joins: tuple[tuple[str, str, str], ...]
    codes: tuple[str, ...]
    measure: str
    where: str = ""

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """Rows with dimension codes and the measure m. Dimension tables join by equality; Spark picks a broadcast where their size allows."""
        df = table(spark, sf_dir, self.fact)
        for name, own, other in self.joins:
            df = df.join(table(spark, sf_dir, name), F.col(own) == F.col(other))
        if self.where:
            df = df.where(self.where)
        return df.selectExpr(*[f"CAST({SPARK.fill(e)} AS INT) AS d{i + 1}" for i, e in enumerate(self.codes)], *([f"{self.measure} AS m"] if self.measure else []))

    def cells(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return build_cells(self.facts(spark, sf_dir), self.spec, "m" if self.measure else None)

    def tree(self, spark: SparkSession, sf_dir: str, **how: object) -> SummaryTree:
        return build_tree(self.cells(spark, sf_dir), self.spec, **how)

    def facts_sql(self) -> str:
        source = self.fact + "".join(f" JOIN {t} ON {a} = {b}" for t, a, b in self.joins)
        cols = [f"CAST({DUCK.fill(e)} AS INT) AS d{i + 1}" for i, e in enumerate(self.codes)]
        return f"SELECT {', '.join(cols)}, {self.measure or '1'} AS m FROM {source}" + (f" WHERE {self.where}" if self.where else "")


def _spec(name: str, **sizes: int) -> CubeSpec:
    return CubeSpec(name, tuple(Dimension(k, v) for k, v in sizes.items()))


def cents(column: str) -> str:
    return f"CAST(round({column} * 100) AS BIGINT)"


LINE_ORDERS = (("orders", "l_orderkey", "o_orderkey"), ("customer", "o_custkey", "c_custkey"))
CUBES: dict[str, Cube] = {
    "dense16": Cube(
        _spec("dense16", part=16, supp=16, quantity=16, ship=16),
        "lineitem",
        (),
        ("l_partkey % 16", "l_suppkey % 16", "floor((l_quantity - 1) * 16 / 50)", "floor({days l_shipdate; 1995-01-01} * 16 / 2500)"),
        f"CASE WHEN l_returnflag = 'R' THEN -{cents('l_extendedprice')} ELSE {cents('l_extendedprice')} END",
    ),
    "sparse10": Cube(
        _spec("sparse10", quantity=50, discount=11, tax=9, line=7, flag=3, status=2, month=83, nation=25, segment=5, priority=5),
        "lineitem",
        LINE_ORDERS,
        (
            "l_quantity - 1",
            "round(l_discount * 100)",
            "round(l_tax * 100)",
            "l_linenumber - 1",
            ranked("l_returnflag", ["A", "N", "R"]),
            ranked("l_linestatus", ["F", "O"]),
            SHIP_MONTH,
            "c_nationkey",
            ranked("c_mktsegment", SEGMENTS),
            "CAST(substring(o_orderpriority, 1, 1) AS INT) - 1",
        ),
        "",
    ),
    "skew11": Cube(CubeSpec("skew11", tuple(Dimension(f"x{k}", n) for k, n in enumerate(SKEW_SIZES))), "lineitem", (), tuple(_skewed_code(k) for k in range(11)), cents("l_extendedprice")),
    "events4": Cube(
        _spec("events4", day=30, hour=24, kind=5, k=100), "events", (), ("{days ts; 2024-01-01}", "hour(ts)", ranked("event_type", EVENT_TYPES), "{json_k props}"), cents("value")
    ),
    "acct3": Cube(_spec("acct3", nation=25, segment=5, slot=64), "customer", (), ("c_nationkey", ranked("c_mktsegment", SEGMENTS), "c_custkey % 64"), f"{cents('c_acctbal')} - 400000"),
    "orders3": Cube(
        _spec("orders3", day=2500, priority=5, price=500),
        "orders",
        (),
        ("{days o_orderdate; 1995-01-01}", "CAST(substring(o_orderpriority, 1, 1) AS INT) - 1", "floor(o_totalprice / 1000)"),
        cents("o_totalprice"),
    ),
}

#: Clusters: rows gather around CENTRES points of a 4 x 64 space, at distances that fall off by halving.
CENTRES = 12


def _clustered_code(k: int) -> str:
    x = f"((({ROW_HASH} % {PRIME}) * {DIM_HASH[k]} + {(k + 1) * 32452843}) % {PRIME})"
    h, centre = f"(({x} * {x}) % {PRIME})", f"((l_partkey % {CENTRES} + 1) * {DIM_HASH[k + 4]} % {PRIME} % 64)"
    away = f"({h} % (CASE WHEN {h} % 8 < 4 THEN 3 WHEN {h} % 8 < 6 THEN 7 WHEN {h} % 8 < 7 THEN 15 ELSE 31 END))"
    return f"({centre} + {away}) % 64"


CUBES["clusters4"] = Cube(_spec("clusters4", x=64, y=64, z=64, w=64), "lineitem", (), tuple(_clustered_code(k) for k in range(4)), cents("l_extendedprice"))

#: Orders by calendar (year, month and day as rungs of one dimension) and by plain days, for boxes that are calendar units.
CALENDAR = "(year(o_orderdate) - 1995) * 512 + month(o_orderdate) * 32 + day(o_orderdate)"
CUBES["orders_calendar"] = Cube(
    CubeSpec("orders_calendar", (Dimension("date", 4096, 12, (3, 4, 5)), Dimension("priority", 5)), splitter="hierarchy"), "orders", (), (CALENDAR, CUBES["orders3"].codes[1]), cents("o_totalprice")
)
CUBES["orders_days"] = Cube(_spec("orders_days", day=2500, priority=5), "orders", (), CUBES["orders3"].codes[:2], cents("o_totalprice"))

#: The worked example's cells (x, y, items) and its box.
TOY_CELLS = [(0, 0, 3), (1, 0, 1), (0, 1, 4), (2, 0, 3), (2, 1, 1), (3, 0, 1), (0, 2, 2), (1, 3, 5), (2, 2, 1), (3, 3, 4)]
TOY_BOX = [(0, 2), (0, 1)]
TOY_SPEC = _spec("toy4x4", x=4, y=4)


def toy_cells(spark: SparkSession, cells: list[tuple[int, int, int]] | None = None) -> DataFrame:
    """The worked example as facts of weight: item_cnt and val are the printed numbers."""
    from bracket.operators.cells import keyed

    rows = spark.createDataFrame([(x, y, n, n) for x, y, n in (cells or TOY_CELLS)], "d1 int, d2 int, item_cnt long, val long")
    return keyed(rows, TOY_SPEC)
