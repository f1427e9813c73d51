"""The cube model: dimensions coded as small integers, and the schedule by which blocks are divided.

A schedule has a row for each level and says how many leading bits of every dimension the division of that level consumes.
Halving, one-dimension-at-a-time, padded and hierarchy-driven divisions are different schedules; everything else reads the schedule only.
"""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import asdict, dataclass, field

MAX_KEY_BITS = 62


@dataclass(frozen=True)
class Dimension:
    """size codes 0 .. size-1 in `bits` bits; hierarchy: widths of its rungs from the top, which must add up to bits."""

    name: str
    size: int
    bits: int = 0
    hierarchy: tuple[int, ...] = ()

    def __post_init__(self) -> None:
        bits = self.bits or max(1, (self.size - 1).bit_length())
        object.__setattr__(self, "bits", bits)
        if self.size < 1 or self.size > 1 << bits:
            raise ValueError(f"{self.name}: {self.size} codes don't fit {bits} bits")
        if self.hierarchy and sum(self.hierarchy) != bits:
            raise ValueError(f"{self.name}: rungs {self.hierarchy} don't add up to {bits} bits")


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions and how they are divided.

    splitter: 'halving' (every dimension at every level), 'cyclic' (one dimension a level) or 'hierarchy' (a rung a level).
    align: where short dimensions sit among the levels, at the 'top' or the 'bottom'. region: 'block' or 'mbr', what a node keeps as its region.
    """

    name: str
    dims: tuple[Dimension, ...]
    splitter: str = "halving"
    align: str = "top"
    region: str = "block"
    schedule: tuple[tuple[int, ...], ...] = field(init=False)

    def __post_init__(self) -> None:
        rows = {"halving": self._halving, "cyclic": self._cyclic, "hierarchy": self._hierarchy}[self.splitter]()
        object.__setattr__(self, "schedule", tuple(rows))

    def _halving(self) -> list[tuple[int, ...]]:
        top = max(d.bits for d in self.dims)
        if self.align == "top":
            return [tuple(int(level < d.bits) for d in self.dims) for level in range(top)]
        return [tuple(int(level >= top - d.bits) for d in self.dims) for level in range(top)]

    def _cyclic(self) -> list[tuple[int, ...]]:
        turns = sorted((level, i) for i, d in enumerate(self.dims) for level in range(d.bits))
        return [tuple(int(k == i) for k in range(len(self.dims))) for _, i in turns]

    def _hierarchy(self) -> list[tuple[int, ...]]:
        rungs = [d.hierarchy or (1,) * d.bits for d in self.dims]
        return [tuple(r[level] if level < len(r) else 0 for r in rungs) for level in range(max(map(len, rungs)))]

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def levels(self) -> int:
        """The level of leaves: the number of divisions."""
        return len(self.schedule)

    @property
    def codes(self) -> list[str]:
        return [f"d{i + 1}" for i in range(self.d)]

    def used(self, level: int) -> list[int]:
        """Bits of each dimension that are fixed at a level."""
        return [sum(row[i] for row in self.schedule[:level]) for i in range(self.d)]

    def rest(self, level: int) -> list[int]:
        """Bits of each dimension that are free at a level."""
        return [d.bits - u for d, u in zip(self.dims, self.used(level), strict=True)]

    @property
    def total_bits(self) -> int:
        return sum(d.bits for d in self.dims)

    @property
    def wide(self) -> bool:
        """Keys don't fit a bigint and are strings of hex digits, whose order is the same."""
        return self.total_bits > MAX_KEY_BITS

    def digit_bits(self, level: int) -> int:
        return sum(self.schedule[level])

    def hex_width(self, level: int) -> int:
        """Hex digits of a wide key's prefix at a level."""
        return sum(-(-self.digit_bits(k) // 4) for k in range(level))

    def key_shift(self, level: int) -> int:
        return self.total_bits - sum(self.used(level))

    def cut_level(self, blocks: int) -> int:
        """The deepest level with at most `blocks` blocks."""
        return max(level for level in range(self.levels + 1) if sum(self.used(level)) <= max(0, blocks.bit_length() - 1))

    @property
    def domain_product(self) -> int:
        out = 1
        for d in self.dims:
            out *= d.size
        return out

    def to_json(self) -> str:
        return json.dumps({k: v for k, v in asdict(self).items() if k != "schedule"})

    @staticmethod
    def from_json(text: str) -> CubeSpec:
        raw = json.loads(text)
        raw["dims"] = tuple(Dimension(d["name"], d["size"], d["bits"], tuple(d["hierarchy"])) for d in raw["dims"])
        return CubeSpec(**raw)


def check_codes(spec: CubeSpec, lo: Sequence[int], hi: Sequence[int]) -> None:
    if len(lo) != spec.d or len(hi) != spec.d:
        raise ValueError(f"a box of {spec.name} has {spec.d} ranges")
