"""Shape of a cube: axis sizes and a radix list for each axis."""

from __future__ import annotations

import math
from dataclasses import dataclass


class NotInvertible(ValueError):
    """The aggregate has no inverse, so box totals can't be taken by differences."""


@dataclass(frozen=True)
class CubeSpec:
    """sizes: cells an axis; lower: the bases below the top one, most significant
    first, an axis. The top base is what the size needs; shorter lists are padded
    with ones, on the high side unless pad="low"."""

    sizes: tuple[int, ...]
    lower: tuple[tuple[int, ...], ...] = ()
    pad: str = "high"

    def __post_init__(self):
        if not self.sizes or min(self.sizes) < 1:
            raise ValueError("every axis needs a cell")
        if self.lower and len(self.lower) != len(self.sizes):
            raise ValueError("a radix list for each axis is needed")
        if any(b < 1 for x in self.lower for b in x):
            raise ValueError("bases are positive")

    @property
    def n(self) -> int:
        return len(self.sizes)

    @property
    def cells(self) -> int:
        return math.prod(self.sizes)

    @property
    def radices(self) -> tuple[tuple[int, ...], ...]:
        lower = self.lower or ((),) * self.n
        own = [(-(-d // math.prod(x)), *x) for d, x in zip(self.sizes, lower)]
        m = max(map(len, own))
        fill = [(1,) * (m - len(x)) for x in own]
        return tuple(f + x if self.pad == "high" else x + f for f, x in zip(fill, own))

    @property
    def height(self) -> int:
        return len(self.radices[0])

    @property
    def strides(self) -> tuple[tuple[int, ...], ...]:
        """s[i][k]: product of the k lowest bases; s[i][0] is 1."""
        return tuple(tuple(math.prod(r[len(r) - k :]) for k in range(len(r) + 1)) for r in self.radices)

    @property
    def axes(self) -> list[str]:
        return [f"x{i + 1}" for i in range(self.n)]

    def flat(self) -> "CubeSpec":
        """One base an axis: every cell is a root."""
        return CubeSpec(self.sizes)

    def census(self) -> list[int]:
        """Cells of each level, lowest first, by counting multiples of the strides."""
        m = self.height
        at = [math.prod(-(-d // s[k]) for d, s in zip(self.sizes, self.strides)) for k in range(m)]
        return [at[k] - at[k + 1] for k in range(m - 1)] + [at[m - 1]]
