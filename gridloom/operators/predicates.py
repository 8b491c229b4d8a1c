"""Join predicates: how far boxes are grown for the filter step, and the exact test of the second step."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, functions as F


@dataclass(frozen=True)
class Overlap:
    """Closed boxes share a point."""

    grow: int = 0

    @property
    def contained(self) -> str | None:
        """The side (a or b) whose box lies within the other's, where that is the exact test."""
        return None

    def boxes(self, a: str, b: str) -> Column:
        return F.expr(f"{a}.xl <= {b}.xh AND {b}.xl <= {a}.xh AND {a}.yl <= {b}.yh AND {b}.yl <= {a}.yh")

    def exact(self, a: str, b: str) -> Column:
        return self.boxes(a, b)


@dataclass(frozen=True)
class Within(Overlap):
    """Euclidean distance of at most eps; the filter step allows eps in each axis."""

    eps: int = 0

    @property
    def distance(self) -> int:
        return self.eps

    def boxes(self, a: str, b: str) -> Column:
        e = self.eps
        return F.expr(f"{a}.xl - {e} <= {b}.xh AND {b}.xl - {e} <= {a}.xh AND {a}.yl - {e} <= {b}.yh AND {b}.yl - {e} <= {a}.yh")

    def exact(self, a: str, b: str) -> Column:
        dx = f"greatest({a}.xl - {b}.xh, {b}.xl - {a}.xh, 0)"
        dy = f"greatest({a}.yl - {b}.yh, {b}.yl - {a}.yh, 0)"
        return F.expr(f"{dx} * {dx} + {dy} * {dy} <= {self.eps}L * {self.eps}L")


@dataclass(frozen=True)
class Adjacent(Within):
    """Next to each other: at most eps apart in each axis, without sharing interior points."""

    def exact(self, a: str, b: str) -> Column:
        inner = f"({a}.xl < {b}.xh AND {b}.xl < {a}.xh AND {a}.yl < {b}.yh AND {b}.yl < {a}.yh)"
        return self.boxes(a, b) & ~F.expr(inner)


@dataclass(frozen=True)
class Contains(Overlap):
    """The first box contains the second (a point in a box, where the second is a point)."""

    @property
    def contained(self) -> str | None:
        return "b"

    def exact(self, a: str, b: str) -> Column:
        return F.expr(f"{a}.xl <= {b}.xl AND {b}.xh <= {a}.xh AND {a}.yl <= {b}.yl AND {b}.yh <= {a}.yh")


@dataclass(frozen=True)
class Inside(Overlap):
    """The first box lies within the second."""

    @property
    def contained(self) -> str | None:
        return "a"

    def exact(self, a: str, b: str) -> Column:
        return F.expr(f"{b}.xl <= {a}.xl AND {a}.xh <= {b}.xh AND {b}.yl <= {a}.yl AND {a}.yh <= {b}.yh")


def growth(predicate: Overlap) -> int:
    return getattr(predicate, "eps", 0)


def segments_cross(a: str, b: str) -> Column:
    """Whether two closed segments (x1, y1)-(x2, y2) share a point: signs of four turns."""
    turn = lambda p, q, i: f"sign(cast(({p}.x2 - {p}.x1) * ({q}.y{i} - {p}.y1) - ({p}.y2 - {p}.y1) * ({q}.x{i} - {p}.x1) AS DOUBLE))"
    return F.expr(f"{turn(a, b, 1)} * {turn(a, b, 2)} <= 0 AND {turn(b, a, 1)} * {turn(b, a, 2)} <= 0")
