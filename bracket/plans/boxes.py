"""Boxes: one inclusive range of codes for each dimension. Relations of boxes have columns qid, lo_1, hi_1, ..."""

from __future__ import annotations

import re
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from bracket.model import CubeSpec, check_codes

#: Fixed values of the modular generator: a prime and three multipliers, alike in any SQL engine.
PRIME, STRIDE, FIELD, MIX = 2147483647, 48271, 16807, 69621
#: The mix of ranges in percent: prefix, interior, single value; the rest is the whole domain.
PREFIX, INTERIOR, POINT = 30, 10, 10


def draw(qid: str, dim: int, field: int, seed: int) -> str:
    """SQL of a number below PRIME from (qid, dimension, field); products stay below 2^63. `%` of positive numbers is the same everywhere."""
    first = f"(({qid} * {STRIDE} + {(dim * 3 + field + 1) * FIELD + seed * 7919}) % {PRIME})"
    second = f"(({first} * {MIX} + 12345) % {PRIME})"
    return f"(({second} * {second}) % {PRIME})"


def range_sql(qid: str, dim: int, size: int, seed: int) -> tuple[str, str]:
    """SQL of a random range's two ends."""
    u, x, y = f"({draw(qid, dim, 0, seed)} % 100)", f"({draw(qid, dim, 1, seed)} % {size})", f"({draw(qid, dim, 2, seed)} % {size})"
    a, b, c = PREFIX, PREFIX + INTERIOR, PREFIX + INTERIOR + POINT
    lo = f"CAST(CASE WHEN {u} < {a} THEN 0 WHEN {u} < {b} THEN least({x}, {y}) WHEN {u} < {c} THEN {x} ELSE 0 END AS INT)"
    hi = f"CAST(CASE WHEN {u} < {a} THEN {x} WHEN {u} < {b} THEN greatest({x}, {y}) WHEN {u} < {c} THEN {x} ELSE {size - 1} END AS INT)"
    return lo, hi


def random_boxes(spark: SparkSession, spec: CubeSpec, n: int, seed: int = 1) -> DataFrame:
    """n random boxes of the experiments' mix, generated in parallel."""
    cols = [e for i, d in enumerate(spec.dims) for s, e in zip(("lo", "hi"), range_sql("qid", i, d.size, seed), strict=True) for e in [f"{e} AS {s}_{i + 1}"]]
    return spark.range(n).withColumnRenamed("id", "qid").selectExpr("qid", *cols)


def kind_sql(spec: CubeSpec, seed: int) -> list[str]:
    """SQL of each dimension's kind of range."""
    return [f"CASE WHEN {u} < {PREFIX} THEN 'prefix' WHEN {u} < {PREFIX + INTERIOR} THEN 'interior' WHEN {u} < {PREFIX + INTERIOR + POINT} THEN 'point' ELSE 'full' END" for u in (f"({draw('qid', i, 0, seed)} % 100)" for i in range(spec.d))]


def box_mix(spark: SparkSession, spec: CubeSpec, n: int, seed: int = 1) -> DataFrame:
    """How often each kind of range is drawn: kind, ranges."""
    kinds = kind_sql(spec, seed)
    return spark.range(n).withColumnRenamed("id", "qid").select(F.explode(F.array(*map(F.expr, kinds))).alias("kind")).groupBy("kind").agg(F.count("*").alias("ranges"))


def boxes_of(spark: SparkSession, spec: CubeSpec, ranges: Sequence[Sequence[tuple[int, int]]]) -> DataFrame:
    """A relation of given boxes, numbered from 0."""
    for box in ranges:
        check_codes(spec, [a for a, _ in box], [b for _, b in box])
    names = [f"{s}_{i + 1} int" for i in range(spec.d) for s in ("lo", "hi")]
    return spark.createDataFrame([(k, *[x for r in box for x in r]) for k, box in enumerate(ranges)], ", ".join(["qid long", *names]))


def full(spec: CubeSpec) -> list[tuple[int, int]]:
    """The whole domain."""
    return [(0, d.size - 1) for d in spec.dims]


def normalised(boxes: DataFrame, spec: CubeSpec) -> DataFrame:
    """Boxes for classification (blo_i, bhi_i), clipped to the domain; one with an empty range meets nothing."""
    ends = [(F.greatest(F.col(f"lo_{i + 1}"), F.lit(0)), F.least(F.col(f"hi_{i + 1}"), F.lit(d.size - 1))) for i, d in enumerate(spec.dims)]
    empty = F.lit(False)
    for lo, hi in ends:
        empty = empty | (lo > hi)
    cols = []
    for i, (lo, hi) in enumerate(ends):
        cols += [F.when(empty, F.lit(1 << 30)).otherwise(lo).cast("int").alias(f"blo_{i + 1}"), F.when(empty, F.lit(-1)).otherwise(hi).cast("int").alias(f"bhi_{i + 1}")]
    return boxes.select("qid", *cols)


def box_from_predicate(spec: CubeSpec, text: str) -> list[list[tuple[int, int]]]:
    """Boxes of a conjunction over dimension names and codes: =, <, <=, >, >=, BETWEEN, <> and IN.

    <> and IN give several disjoint boxes, whose brackets add up; a dimension that isn't named keeps its whole domain.
    """
    ranges: dict[str, list[tuple[int, int]]] = {d.name: [(0, d.size - 1)] for d in spec.dims}
    text = re.sub(r"(?i)\bbetween\s+(-?\d+)\s+and\s+(-?\d+)", r"between \1 to \2", text)
    for term in re.split(r"(?i)\s+and\s+", text.strip()):
        m = re.fullmatch(r"(?i)\s*(\w+)\s*(<>|!=|<=|>=|=|<|>|between|in)\s*(.+?)\s*", term)
        if not m or m[1] not in ranges:
            raise ValueError(f"not a range of {spec.name}: {term!r}")
        numbers = [int(x) for x in re.findall(r"-?\d+", m[3])]
        low, high, op, v = -(1 << 30), 1 << 30, m[2].lower(), numbers[0]
        allowed = {
            "=": [(v, v)],
            "<": [(low, v - 1)],
            "<=": [(low, v)],
            ">": [(v + 1, high)],
            ">=": [(v, high)],
            "<>": [(low, v - 1), (v + 1, high)],
            "!=": [(low, v - 1), (v + 1, high)],
            "between": [(v, numbers[-1])],
            "in": [(x, x) for x in sorted(set(numbers))],
        }[op]
        ranges[m[1]] = [(max(a, c), min(b, d)) for a, b in ranges[m[1]] for c, d in allowed if max(a, c) <= min(b, d)]
    boxes: list[list[tuple[int, int]]] = [[]]
    for d in spec.dims:
        boxes = [[*box, r] for box in boxes for r in ranges[d.name]]
    return boxes
