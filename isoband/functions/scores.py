"""Monotone score functions over two preferences."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from fractions import Fraction
from math import lcm

from pyspark.sql import Column
from pyspark.sql import functions as F

from isoband.functions.geometry import SCALE


@dataclass(frozen=True)
class Linear:
    """A x + B y. Weights become integers over a common denominator; negative ones are rewritten by ``canonical``."""

    a: int
    b: int
    denominator: int = 1

    @staticmethod
    def of(a, b, max_denominator: int = 10_000) -> Linear:
        fa, fb = Fraction(a).limit_denominator(max_denominator), Fraction(b).limit_denominator(max_denominator)
        d = lcm(fa.denominator, fb.denominator)
        return Linear(int(fa * d), int(fb * d), d)

    def column(self, x: Column, y: Column) -> Column:
        return (x * self.a + y * self.b).cast("long")

    def sql(self, x: str, y: str) -> str:
        return f"({self.a} * {x} + {self.b} * {y})"

    def canonical(self) -> tuple[Linear, bool, bool, int]:
        """(non-negative weights, flip left, flip right, offset): a side with a negative weight is read as 1 - value."""
        offset = (self.a if self.a < 0 else 0) + (self.b if self.b < 0 else 0)
        return Linear(abs(self.a), abs(self.b), self.denominator), self.a < 0, self.b < 0, offset * SCALE


@dataclass(frozen=True)
class Min:
    """The smaller preference; cell (i, j) lies on line max(i, j) and results need no carry."""

    def column(self, x: Column, y: Column) -> Column:
        return F.least(x, y)

    def sql(self, x: str, y: str) -> str:
        return f"least({x}, {y})"


@dataclass(frozen=True)
class Max:
    """The larger preference: nothing is safe before all input is read, so plans fall back to blocking."""

    def column(self, x: Column, y: Column) -> Column:
        return F.greatest(x, y)

    def sql(self, x: str, y: str) -> str:
        return f"greatest({x}, {y})"


@dataclass(frozen=True)
class Monotone:
    """Any function that grows with both preferences: a Column form and the same function on driver numbers."""

    expression: Callable[[Column, Column], Column]
    value: Callable[[float, float], float]

    def column(self, x: Column, y: Column) -> Column:
        return self.expression(x, y)
