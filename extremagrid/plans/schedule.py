"""Fan-out schedules: how a square is cut, level by level, and the keys that follow."""

from __future__ import annotations

from dataclasses import dataclass
from math import prod

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Fanouts:
    """Fan-outs from the root down; the padded side is their product."""

    levels: tuple[int, ...]

    @staticmethod
    def single(k: int, rows: int, cols: int) -> "Fanouts":
        out: list[int] = []
        while prod(out) < max(rows, cols):
            out.append(k)
        return Fanouts(tuple(out))

    @staticmethod
    def two_stage(k1: int, k2: int, n1: int, rows: int, cols: int) -> "Fanouts":
        """k1 for the first n1 levels (fewer where the side is used up), then k2."""
        out: list[int] = []
        while prod(out) < max(rows, cols):
            out.append(k1 if len(out) < n1 else k2)
        return Fanouts(tuple(out))

    @property
    def side(self) -> int:
        return prod(self.levels)

    def tile_level(self, wanted: int) -> int:
        """The deepest level whose blocks have at least the wanted side (0 if none)."""
        return max((k for k in range(len(self.levels) + 1) if prod(self.levels[k:]) >= wanted), default=0)

    def tile(self, wanted: int) -> tuple["Fanouts", "Fanouts"]:
        """(crown, tile): fan-outs above and inside tiles."""
        at = self.tile_level(wanted)
        return Fanouts(self.levels[:at]), Fanouts(self.levels[at:])

    def path(self, row: Column, col: Column, depth: int | None = None) -> Column:
        """Digits of the children from the root, as one number: order of paths is order in a level."""
        out, side = F.lit(0).cast("long"), self.side
        for k in self.levels[: len(self.levels) if depth is None else depth]:
            side //= k
            r, c = F.pmod(_div(row, side), F.lit(k)), F.pmod(_div(col, side), F.lit(k))
            out = out * (k * k) + r * k + c
        return out


def _div(a: Column, b: int) -> Column:
    """Integer quotient of a non-negative long (never through a double)."""
    return a if b == 1 else F.call_function("div", a, F.lit(b).cast("long"))
