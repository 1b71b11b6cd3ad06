"""What a cube is made of: dimensions with their levels, measures, and the lattice's codes.

A view is coded by one digit a dimension, 0 for the finest level and ``depth`` for
"aggregated away"; ``view_id`` reads the digits as a mixed-radix number of *kept* detail, so
that for flat cubes it is the bit mask of grouped dimensions.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce


@dataclass(frozen=True)
class Dimension:
    """``levels``: columns from finest to coarsest; one for a flat dimension."""

    name: str
    levels: tuple[str, ...]
    ndv: tuple[int, ...] | None = None

    @property
    def radix(self) -> int:
        return len(self.levels) + 1


def flat(*columns: str) -> tuple[Dimension, ...]:
    return tuple(Dimension(c, (c,)) for c in columns)


@dataclass(frozen=True)
class Measure:
    """``kind``: sum, count, min, max (distributive); avg, var (from parts); distinct (sketch)."""

    name: str
    kind: str
    column: str | None = None


@dataclass(frozen=True)
class CubeSpec:
    dims: tuple[Dimension, ...]
    measures: tuple[Measure, ...] = field(default=(Measure("n_rows", "count"),))

    @property
    def n_views(self) -> int:
        return reduce(lambda a, d: a * d.radix, self.dims, 1)

    @property
    def base_id(self) -> int:
        return self.n_views - 1

    def weights(self) -> list[int]:
        out, w = [], 1
        for d in self.dims:
            out.append(w)
            w *= d.radix
        return out

    def levels_of(self, view_id: int) -> list[int]:
        return [d.radix - 1 - view_id // w % d.radix for d, w in zip(self.dims, self.weights(), strict=True)]

    def id_of(self, columns: list[str] | tuple[str, ...]) -> int:
        """View that groups by exactly these columns (one level a dimension at most)."""
        out, left = 0, set(columns)
        for d, w in zip(self.dims, self.weights(), strict=True):
            mine = [k for k, c in enumerate(d.levels) if c in left]
            if len(mine) > 1:
                raise ValueError(f"two levels of {d.name}")
            if mine:
                out += (d.radix - 1 - mine[0]) * w
                left.discard(d.levels[mine[0]])
        if left:
            raise ValueError(f"no such columns: {sorted(left)}")
        return out

    def columns_of(self, view_id: int) -> list[str]:
        return [d.levels[k] for d, k in zip(self.dims, self.levels_of(view_id), strict=True) if k < d.radix - 1]
