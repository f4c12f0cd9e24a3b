"""Conditions on the result of one parameter assignment.

A condition is *monotone* if it stays true when head tuples are added.  Only a
monotone condition, or the monotone conjunct of a mixed one, may be used to
screen with sub-bodies; everything else is evaluated exactly at the end.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patternmine.model import PatternError, Var


class Condition:
    monotone = False
    #: head variables whose values are aggregated
    columns: tuple[Var, ...] = ()
    #: names of further answer relations that are joined in
    needs: tuple[str, ...] = ()

    def aggregates(self) -> list[Column]:
        return [F.count(F.lit(1)).alias("support")]

    def predicate(self) -> Column:
        raise NotImplementedError

    def monotone_part(self) -> Condition | None:
        return self if self.monotone else None

    def measures(self) -> list[str]:
        return ["support"]


@dataclass(frozen=True)
class CountAtLeast(Condition):
    """At least ``at_least`` distinct head tuples (support)."""

    at_least: int
    monotone = True

    def __post_init__(self):
        if self.at_least < 1:
            raise PatternError("a threshold below 1 would admit assignments without answers")

    @classmethod
    def fraction(cls, share: float, total: int) -> CountAtLeast:
        """``share`` of ``total`` baskets, rounded up (a usual floor is one per cent)."""
        return cls(max(1, math.ceil(Fraction(str(share)) * total)))

    def predicate(self) -> Column:
        return F.col("support") >= F.lit(self.at_least)


@dataclass(frozen=True)
class SumAtLeast(Condition):
    """Sum of one head variable over distinct head tuples; monotone for weights >= 0."""

    of: Var
    at_least: object
    monotone = True

    @property
    def columns(self):
        return (self.of,)

    def aggregates(self):
        return [F.sum(self.of.column).alias("total_weight")]

    def predicate(self):
        return F.col("total_weight") >= F.lit(self.at_least)

    def measures(self):
        return ["total_weight"]


@dataclass(frozen=True)
class MaxAtLeast(Condition):
    of: Var
    at_least: object
    monotone = True

    @property
    def columns(self):
        return (self.of,)

    def aggregates(self):
        return [F.max(self.of.column).alias("largest")]

    def predicate(self):
        return F.col("largest") >= F.lit(self.at_least)

    def measures(self):
        return ["largest"]


@dataclass(frozen=True)
class MinAtMost(Condition):
    of: Var
    at_most: object
    monotone = True

    @property
    def columns(self):
        return (self.of,)

    def aggregates(self):
        return [F.min(self.of.column).alias("smallest")]

    def predicate(self):
        return F.col("smallest") <= F.lit(self.at_most)

    def measures(self):
        return ["smallest"]


@dataclass(frozen=True)
class Band(Condition):
    """Support between two bounds.  Not monotone; its lower bound is."""

    low: int
    high: int

    def predicate(self):
        return F.col("support").between(self.low, self.high)

    def monotone_part(self):
        return CountAtLeast(self.low) if self.low >= 1 else None


@dataclass(frozen=True)
class Ratio(Condition):
    """``support >= theta * support of another answer relation``, in integers.

    ``floor`` adds a support threshold, which is also what screens may use.
    """

    other: str
    theta: Fraction
    floor: int = 1

    @property
    def needs(self):
        return (self.other,)

    def predicate(self):
        share = Fraction(self.theta)
        return (F.col("support") >= self.floor) & (F.col("support") * share.denominator >= F.col(f"support_{self.other}") * share.numerator)

    def monotone_part(self):
        return CountAtLeast(self.floor)


@dataclass(frozen=True)
class AllOf(Condition):
    parts: tuple[Condition, ...]

    @property
    def monotone(self):
        return all(p.monotone for p in self.parts)

    @property
    def columns(self):
        return tuple(dict.fromkeys(c for p in self.parts for c in p.columns))

    @property
    def needs(self):
        return tuple(dict.fromkeys(n for p in self.parts for n in p.needs))

    def aggregates(self):
        named = {m: a for p in self.parts for m, a in zip(p.measures(), p.aggregates(), strict=True)}
        return list(named.values())

    def predicate(self):
        out = self.parts[0].predicate()
        for p in self.parts[1:]:
            out = out & p.predicate()
        return out

    def monotone_part(self):
        kept = tuple(m for p in self.parts if (m := p.monotone_part()) is not None)
        return None if not kept else kept[0] if len(kept) == 1 else AllOf(kept)

    def measures(self):
        return list(dict.fromkeys(m for p in self.parts for m in p.measures()))


@dataclass(frozen=True)
class AnyOf(AllOf):
    """One of the parts holds; a part that is not monotone disables screening."""

    def predicate(self):
        out = self.parts[0].predicate()
        for p in self.parts[1:]:
            out = out | p.predicate()
        return out

    def monotone_part(self):
        return self if all(p.monotone for p in self.parts) else None


@dataclass(frozen=True)
class CustomCondition(Condition):
    """User-supplied aggregate and test; ``monotone`` is the user's assertion."""

    name: str
    aggregate: Callable[[], Column] = field(compare=False)
    test: Callable[[Column], Column] = field(compare=False)
    of: tuple[Var, ...] = ()
    monotone: bool = False

    @property
    def columns(self):
        return self.of

    def aggregates(self):
        return [self.aggregate().alias(self.name)]

    def predicate(self):
        return self.test(F.col(self.name))

    def measures(self):
        return [self.name]


def summed(condition: Condition) -> list[Var]:
    if isinstance(condition, SumAtLeast):
        return [condition.of]
    return [v for p in getattr(condition, "parts", ()) for v in summed(p)]


def weights_are_non_negative(df: DataFrame, column: str) -> bool:
    """The guard for SUM: one cheap aggregate over the weight column."""
    low = df.agg(F.min(column)).first()[0]
    return low is None or low >= 0


def support(c: int) -> CountAtLeast:
    return CountAtLeast(c)


def support_fraction(share: float, total: int) -> CountAtLeast:
    return CountAtLeast.fraction(share, total)


def total(of: Var, at_least) -> SumAtLeast:
    return SumAtLeast(of, at_least)


def largest(of: Var, at_least) -> MaxAtLeast:
    return MaxAtLeast(of, at_least)


def smallest(of: Var, at_most) -> MinAtMost:
    return MinAtMost(of, at_most)


def band(low: int, high: int) -> Band:
    return Band(low, high)


def confidence(theta, other: str = "first", floor: int = 1) -> Ratio:
    return Ratio(other, Fraction(theta), floor)
