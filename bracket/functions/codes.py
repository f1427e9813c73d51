"""Attribute values as order-preserving integer codes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bracket.model import CubeSpec, Dimension
from bracket.session import ship


def int_code(x: Column, low: int) -> Column:
    return (x - F.lit(low)).cast("int")


def bucket_code(x: Column, low: float, width: float) -> Column:
    """Equal-width buckets: lossy, exact only for boxes whose ends are bucket ends."""
    return F.floor((x - F.lit(low)) / F.lit(width)).cast("int")


def day_code(x: Column, first: str) -> Column:
    return F.datediff(x, F.lit(first).cast("date"))


def month_code(x: Column, first_year: int) -> Column:
    return (F.year(x) - first_year) * 12 + F.month(x) - 1


def calendar_code(x: Column, first_year: int) -> Column:
    """Year, month and day as one code with rungs of 4 and 5 bits below the year: a box over a calendar unit is a block."""
    return F.shiftleft(F.shiftleft(F.year(x) - first_year, 4).bitwiseOR(F.month(x)), 5).bitwiseOR(F.dayofmonth(x))


def fixed_point(x: Column, digits: int = 2) -> Column:
    return F.round(x * 10**digits).cast("long")


def _double_bits(x: pd.Series) -> pd.Series:
    v = x.to_numpy(dtype="float64") + 0.0
    v[np.isnan(v)] = np.nan  # one pattern for all
    bits = v.view("int64")
    return pd.Series(np.where(bits < 0, np.int64(-(2**63)) - bits, bits))


def float_code(x: Column) -> Column:
    """A double's bits, mapped so that integers order as the doubles do: -0.0 equals 0.0, NaN comes last, null stays null.

    Built-in functions can't reinterpret a double's bits, hence the Arrow batch.
    """
    ship(SparkSession.active())
    return F.when(x.isNotNull(), F.pandas_udf(_double_bits, "long")(F.coalesce(x.cast("double"), F.lit(0.0))))


#: Bits of the digits of a 64-bit code, from the top, and the bits that a level of the tree takes.
FLOAT_DIGITS, FLOAT_RUNG = (22, 21, 21), 4


def float_digits(code: Column) -> list[Column]:
    """A 64-bit code as three integers whose order, read from the first, is the code's."""
    high = F.shiftright(code, 42) + (1 << 21)
    rest = [F.shiftright(code, s).bitwiseAND(F.lit((1 << 21) - 1).cast("long")) for s in (21, 0)]
    return [x.cast("int") for x in (high, *rest)]


def _float_digits(x: float) -> tuple[int, ...]:
    code = int(_double_bits(pd.Series([x]))[0])
    return (code >> 42) + (1 << 21), (code >> 21) & ((1 << 21) - 1), code & ((1 << 21) - 1)


def float_ranges(low: float, high: float) -> list[list[tuple[int, int]]]:
    """The floats from low to high as disjoint boxes of digits: at most five."""
    a, b, top = _float_digits(low), _float_digits(high), [(1 << n) - 1 for n in FLOAT_DIGITS]
    if a > b:
        return []
    full = lambda k: [(0, t) for t in top[k:]]
    at = next((k for k in range(3) if a[k] != b[k]), 3)
    same = [(x, x) for x in a[:at]]
    if at >= 2:
        return [[*same, *([(a[2], b[2])] if at == 2 else [])]]
    out = [[*same, (a[at] + 1, b[at] - 1), *full(at + 1)]] if b[at] - a[at] > 1 else []
    for edge, lower in ((a, True), (b, False)):
        head = [(x, x) for x in edge[: at + 1]]
        for k in range(at + 1, 3):
            last = k == 2
            part = (edge[k] + (not last), top[k]) if lower else (0, edge[k] - (not last))
            if part[0] <= part[1]:
                out.append([*head, part, *full(k + 1)])
            head = [*head, (edge[k], edge[k])]
    return out


def float_spec(name: str, attributes: tuple[str, ...]) -> CubeSpec:
    """A cube over doubles: three digits an attribute; the tree divides all high digits before the next ones."""
    dims, before = {}, 0
    for j, bits in enumerate(FLOAT_DIGITS):
        rungs = (FLOAT_RUNG,) * (bits // FLOAT_RUNG) + ((bits % FLOAT_RUNG,) if bits % FLOAT_RUNG else ())
        for a in attributes:
            dims[a, j] = Dimension(f"{a}_{j}", 1 << bits, bits, (0,) * before + rungs)
        before += len(rungs)
    return CubeSpec(name, tuple(dims[a, j] for a in attributes for j in range(3)), splitter="hierarchy")


def float_value(code: Column) -> Column:
    """The inverse, for codes of finite values, through exact arithmetic on exponent and fraction."""
    bits = F.when(code < 0, -code).otherwise(code)
    exponent = F.shiftright(bits, 52).bitwiseAND(F.lit(2047))
    fraction = bits.bitwiseAND(F.lit((1 << 52) - 1).cast("long")).cast("double") / float(1 << 52)
    normal = (fraction + F.when(exponent > 0, 1.0).otherwise(0.0)) * F.pow(F.lit(2.0), (F.greatest(exponent, F.lit(1)) - 1023).cast("double"))
    return F.when(code < 0, -normal).otherwise(normal)


def dictionary(df: DataFrame, column: str) -> DataFrame:
    """Distinct strings in order with a dense code from 0: (value, code). For domains that fit one task; a stored dictionary otherwise."""
    return df.select(F.col(column).alias("value")).where(F.col(column).isNotNull()).distinct().withColumn("code", F.dense_rank().over(Window.orderBy("value")) - 1)


def rank_code(x: Column, values: list[str]) -> Column:
    """The place of a value in a declared, ordered list."""
    out = F.lit(None).cast("int")
    for k, v in enumerate(values):
        out = F.when(x == v, k).otherwise(out)
    return out
