"""Keys along the space-filling curve as Column expressions, and the corners of the blocks they stand for."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from bracket.model import CubeSpec


def z_key(spec: CubeSpec) -> Column:
    """The cell's key: the schedule's digits from the top level down, bigint or (wide keys) hex text."""
    digits, at = [], [d.bits for d in spec.dims]
    for row in spec.schedule:
        digit = F.lit(0).cast("long")
        for i, n in enumerate(row):
            if n:
                at[i] -= n
                part = F.shiftright(F.col(spec.codes[i]).cast("long"), at[i]).bitwiseAND(F.lit((1 << n) - 1).cast("long"))
                digit = F.shiftleft(digit, n).bitwiseOR(part)
        digits.append(digit)
    if spec.wide:
        return F.concat(*[F.lpad(F.lower(F.hex(d)), -(-spec.digit_bits(k) // 4), "0") for k, d in enumerate(digits)])
    key = F.lit(0).cast("long")
    for k, d in enumerate(digits):
        key = F.shiftleft(key, spec.digit_bits(k)).bitwiseOR(d)
    return key


def prefix_at(spec: CubeSpec, level: int, z: str | Column = "z") -> Column:
    """The block of a key at a fixed level."""
    z = F.col(z) if isinstance(z, str) else z
    return F.substring(z, 1, spec.hex_width(level)) if spec.wide else F.shiftright(z, spec.key_shift(level))


def by_level(values: list[int], level: Column) -> Column:
    """A constant for each level, looked up by a level column."""
    if len(set(values)) == 1:
        return F.lit(values[0])
    return F.element_at(F.array(*map(F.lit, values)), level + 1)


def prefix(spec: CubeSpec, level: Column, z: str | Column = "z") -> Column:
    """The block of a key at the level that a column holds."""
    z = F.col(z) if isinstance(z, str) else z
    if spec.wide:
        return F.substring(z, F.lit(1), by_level([spec.hex_width(k) for k in range(spec.levels + 1)], level))
    shift = by_level([spec.key_shift(k) for k in range(spec.levels + 1)], level)
    return F.call_function("shiftright", z, shift)


def common_level(spec: CubeSpec, a: Column, b: Column) -> Column:
    """The deepest level at which two keys share their block; null if either is null."""
    if spec.wide:
        same = [(prefix_at(spec, k, a) == prefix_at(spec, k, b)).cast("int") for k in range(1, spec.levels + 1)]
        return sum(same[1:], same[0])
    # The highest differing bit says how many levels agree.
    top = F.length(F.bin(a.bitwiseXOR(b)))
    out = F.lit(spec.levels - 1)
    for k in range(spec.levels - 1, 0, -1):
        out = F.when(top > spec.key_shift(k), F.lit(k - 1)).otherwise(out)
    return F.when(a == b, F.lit(spec.levels)).when(b.isNotNull() & a.isNotNull(), out)


def low_corner(spec: CubeSpec, i: int, level: Column, code: Column) -> Column:
    """The least code of dimension i in the block, at a level, of a cell with that code."""
    rest = by_level([spec.rest(k)[i] for k in range(spec.levels + 1)], level)
    return F.call_function("shiftleft", F.call_function("shiftright", code, rest), rest)


def block_length(spec: CubeSpec, i: int, level: Column) -> Column:
    return by_level([1 << spec.rest(k)[i] for k in range(spec.levels + 1)], level)


def high_corner(spec: CubeSpec, i: int, level: Column, low: Column) -> Column:
    """The greatest code in the block, clipped to the domain: blocks stick out where a size is no power of two."""
    return F.least(low + block_length(spec, i, level) - 1, F.lit(spec.dims[i].size - 1))
