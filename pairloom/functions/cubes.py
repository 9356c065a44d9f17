"""Aligned cubes: quantised coordinates, cover cubes, cells and Morton order, as column expressions."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .metric import coords

#: Bits of one Morton word.
WORD = 62
#: Bits of all Morton words together.
MOST_BITS = 124
#: Axes that cells are cut along; further axes are left to the residual test.
AXES = 3


@dataclass(frozen=True)
class Domain:
    """The root cube: an origin, the unit of quantisation (a power of two) and the bits an axis."""

    origin: tuple[float, ...]
    unit: float
    bits: int

    @property
    def d(self) -> int:
        return len(self.origin)

    @staticmethod
    def of(pts: DataFrame, unit: float | None = None) -> Domain:
        """From the extremes of the points; with a unit given, the bits follow from the range."""
        xs = coords(pts)
        row = pts.agg(*[F.min(x).alias(f"lo_{x}") for x in xs], *[F.max(x).alias(f"hi_{x}") for x in xs]).first()
        lo = [row[f"lo_{x}"] for x in xs]
        if any(v is None for v in lo):
            return Domain((0.0,) * len(xs), 1.0, 1)
        width = max(row[f"hi_{x}"] - low for x, low in zip(xs, lo, strict=True))
        most = min(31, MOST_BITS // len(xs))
        if unit is None:
            unit = 2.0 ** (math.floor(math.log2(width)) + 1 - most) if width > 0 else 1.0
        bits = max(1, math.floor(width / unit).bit_length())
        return Domain(tuple(float(math.floor(v / unit) * unit) for v in lo), unit, bits)

    def q(self, pts: DataFrame) -> list[Column]:
        """Non-negative integers below 2^bits."""
        return [F.floor((F.col(x) - F.lit(o)) / F.lit(self.unit)).cast("long") for x, o in zip(coords(pts), self.origin, strict=True)]

    def quantised(self, pts: DataFrame) -> DataFrame:
        """pts with q0, q1, ... ."""
        return pts.withColumns({f"q{j}": c for j, c in enumerate(self.q(pts))})


def bit_length(x: Column) -> Column:
    """The number of bits of a non-negative long; 0 for 0."""
    return F.when(x == 0, F.lit(0)).otherwise(F.length(F.bin(x))).cast("int")


def pair_cube_exp(a: list[Column], b: list[Column]) -> Column:
    """The exponent of the side of the smallest aligned cube over two quantised points."""
    each = [x.bitwiseXOR(y) for x, y in zip(a, b, strict=True)]
    return bit_length(each[0] if len(each) == 1 else F.greatest(*each))


def cover_cube_exp(qs: list[str]) -> Column:
    """Aggregate: the exponent of the smallest aligned cube over a group."""
    each = [F.min(q).bitwiseXOR(F.max(q)) for q in qs]
    return bit_length(each[0] if len(each) == 1 else F.greatest(*each))


def morton(qs: list[str], bits: int) -> list[Column]:
    """Words of interleaved bits, most significant first: one word up to 62 bits in all, else two."""
    places = [(b, q) for b in range(bits - 1, -1, -1) for q in qs]
    words = []
    for at in range(0, len(places), WORD):
        part = places[at : at + WORD]
        terms = [F.shiftleft(F.shiftright(F.col(q), b).bitwiseAND(F.lit(1).cast("long")), WORD - 1 - i) for i, (b, q) in enumerate(part)]
        words.append(reduce(lambda s, t: s.bitwiseOR(t), terms))
    return words


def side_for(r: float) -> float:
    """The smallest power of two that is at least r (1 for 0)."""
    return 2.0 ** math.ceil(math.log2(r)) if r > 0 else 1.0


def cell(x: Column, side: Column | float) -> Column:
    return F.floor(x / (F.lit(side) if isinstance(side, float) else side)).cast("long")


def ball_cells(x: Column, r: Column, side: Column) -> Column:
    """The cells of an axis that [x - r, x + r] meets: one or two for a side of at least 2r, three where both ends lie on borders."""
    wide = r * (1 + 1e-12) + F.abs(x) * 1e-15
    return F.sequence(cell(x - wide, side), cell(x + wide, side))


def neighbours(cells: list[str], half: bool = False) -> list[tuple[int, ...]]:
    """Offsets of the 3^d cells around one; with ``half`` one of each opposite pair, and the cell itself."""
    out: list[tuple[int, ...]] = [()]
    for _ in cells:
        out = [(*o, s) for o in out for s in (-1, 0, 1)]
    return [o for o in out if o >= tuple(0 for _ in cells)] if half else out


def cube_min_cmp(xs: list[Column], lo: list[Column], hi: list[Column]) -> Column:
    """Squared distance from a point to a box; 0 inside."""
    gaps = [F.greatest(low - x, x - high, F.lit(0.0)) for x, low, high in zip(xs, lo, hi, strict=True)]
    return reduce(lambda s, t: s + t, [g * g for g in gaps])


def cube_max_cmp(xs: list[Column], lo: list[Column], hi: list[Column]) -> Column:
    """Squared distance from a point to the farthest corner of a box."""
    far = [F.greatest(F.abs(x - low), F.abs(high - x)) for x, low, high in zip(xs, lo, hi, strict=True)]
    return reduce(lambda s, t: s + t, [g * g for g in far])
