"""Candidate ids (M07-M09): one digit of the id for each pattern edge says which out-edge is followed."""

from __future__ import annotations

from dataclasses import dataclass
from math import prod

from pyspark.sql import Column
from pyspark.sql import functions as F


def width(bound: int) -> int:
    """Bits for an ordinal below ``bound``."""
    return 0 if bound <= 1 else (bound - 1).bit_length()


@dataclass(frozen=True)
class IdLayout:
    """Digit ``k`` of an id is ``id div scale[k] mod radix[k]``."""

    kind: str
    radix: tuple[int, ...]
    scale: tuple[int, ...]

    @staticmethod
    def low_first(bounds: list[int]) -> IdLayout:
        """The first edge has the lowest bits."""
        radix = [1 << width(b) for b in bounds]
        return IdLayout("low", tuple(radix), tuple(prod(radix[:k]) for k in range(len(radix))))

    @staticmethod
    def high_first(bounds: list[int]) -> IdLayout:
        """The first edge has the highest bits, so that a range of ids shares the upper part of the tree."""
        radix = [1 << width(b) for b in bounds]
        return IdLayout("high", tuple(radix), tuple(prod(radix[k + 1 :]) for k in range(len(radix))))

    @staticmethod
    def mixed_radix(bounds: list[int]) -> IdLayout:
        """Digits to the real fan-out bounds: fewer ids than with powers of two."""
        radix = [max(1, b) for b in bounds]
        return IdLayout("mixed", tuple(radix), tuple(prod(radix[:k]) for k in range(len(radix))))

    @property
    def ids(self) -> int:
        return prod(self.radix)

    @property
    def bits(self) -> int:
        return width(self.ids)

    def choice(self, ident: Column, k: int) -> Column:
        if self.radix[k] == 1:
            return F.lit(0)
        if self.kind == "mixed":
            return ((ident - ident % self.scale[k]) / self.scale[k]).cast("long") % self.radix[k] if self.scale[k] > 1 else ident % self.radix[k]
        return F.shiftright(ident, width(self.scale[k])).bitwiseAND(F.lit(self.radix[k] - 1).cast("long"))

    def put(self, ordinal: Column, k: int) -> Column:
        return ordinal.cast("long") * self.scale[k]

    def encode(self, choices: list[int]) -> int:
        return sum(c * s for c, s in zip(choices, self.scale, strict=True))

    def decode(self, ident: int) -> list[int]:
        return [ident // s % r for s, r in zip(self.scale, self.radix, strict=True)]


LAYOUTS = {"low": IdLayout.low_first, "high": IdLayout.high_first, "mixed": IdLayout.mixed_radix}
