"""Parameters of the plane, the horizon, the grid and the polynomial model, with the checks a query needs before it runs."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import ceil

MILE = 1000
"""Data units in a mile; positions are whole units."""


@dataclass(frozen=True)
class Domain:
    """Square ``[0, edge)²`` in data units."""

    edge: int = 1_000_000

    @property
    def area(self) -> int:
        return self.edge * self.edge


@dataclass(frozen=True)
class Horizon:
    """Objects report within ``update`` ticks; queries look at most ``window`` ticks ahead."""

    update: int = 20
    window: int = 10

    @property
    def length(self) -> int:
        return self.update + self.window

    def check(self, now: int, qt: int, whole: bool = False) -> None:
        """Only ticks up to now + window are complete; ``whole`` admits the whole horizon."""
        most = now + (self.length if whole else self.window)
        if not now <= qt <= most:
            raise ValueError(f"query tick {qt} is outside [{now}, {most}]")


@dataclass(frozen=True)
class GridSpec:
    """``m`` x ``m`` counters over the domain."""

    m: int = 100
    domain: Domain = Domain()

    @property
    def cell(self) -> int:
        if self.domain.edge % self.m:
            raise ValueError("the grid must divide the domain's edge")
        return self.domain.edge // self.m

    def check(self, l: int) -> None:
        """A cell may be at most half a neighbourhood wide, and the half edge a whole number."""
        if 2 * self.cell > l:
            raise ValueError(f"cells of {self.cell} are too wide for squares of {l}")
        if l % 2:
            raise ValueError("the square's edge must be even")

    def eta(self, l: int) -> tuple[int, int]:
        """Half widths, in cells, of the conservative and the expansive neighbourhood."""
        return l // (2 * self.cell), -(-l // (2 * self.cell))

    def bytes(self, horizon: Horizon, width: int = 4, inclusive: bool = False) -> int:
        return (horizon.length + inclusive) * self.m * self.m * width


@dataclass(frozen=True)
class PolySpec:
    """``g`` x ``g`` polynomials of total degree ``k``; searches stop at cells of an ``md`` x ``md`` grid."""

    g: int = 20
    k: int = 5
    md: int = 500
    domain: Domain = Domain()

    @property
    def macro(self) -> int:
        if self.domain.edge % self.g:
            raise ValueError("the polynomials' grid must divide the domain's edge")
        return self.domain.edge // self.g

    @property
    def terms(self) -> list[tuple[int, int]]:
        """Exponent pairs in the order of the coefficient array: by i, then j."""
        return [(i, j) for i in range(self.k + 1) for j in range(self.k + 1 - i)]

    @property
    def leaf(self) -> int:
        return self.domain.edge // self.md

    def offsets(self) -> list[int]:
        """Borders of the leaves inside a macro cell: halved at whole numbers until none is wider than ``leaf``."""
        cuts = [0, self.macro]
        while max(b - a for a, b in zip(cuts, cuts[1:])) > self.leaf:
            cuts = sorted({*cuts, *((a + b) // 2 for a, b in zip(cuts, cuts[1:]))})
        return cuts

    def bytes(self, horizon: Horizon, width: int = 4, inclusive: bool = False) -> int:
        return (horizon.length + inclusive) * self.g * self.g * len(self.terms) * width


def abs_rho(rel: float, n: int, domain: Domain = Domain()) -> Fraction:
    """Absolute threshold, objects per square unit, of a relative one."""
    return Fraction(str(rel)) * n / domain.area


def min_count(rho: Fraction | float, l: int) -> int:
    """Least whole count whose density reaches ``rho``."""
    return ceil(Fraction(rho) * l * l)
