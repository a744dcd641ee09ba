"""Statements, regions, validity rules and claims.

A claim compares a begin point with an end point; a statement is the range that
the difference of their targets must lie in; the support is the share of all
valid pairs that satisfy it.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BOUNDS = ("open", "closed", "closed_open", "open_closed")


@dataclass(frozen=True)
class Statement:
    """Range of y(end) - y(begin); None is infinite. Bounds name the lower end first."""

    lo: float | int | None = None
    hi: float | int | None = None
    bounds: str = "open"

    def __post_init__(self):
        if self.bounds not in BOUNDS:
            raise ValueError(f"bounds must be one of {BOUNDS}")
        if self.lo is not None and self.hi is not None and self.lo > self.hi:
            raise ValueError("lower bound above upper bound")

    @property
    def lower_closed(self) -> bool:
        return self.bounds in ("closed", "closed_open")

    @property
    def upper_closed(self) -> bool:
        return self.bounds in ("closed", "open_closed")

    @property
    def empty(self) -> bool:
        return self.lo is not None and self.lo == self.hi and self.bounds != "closed"

    def holds(self, difference: Column) -> Column:
        parts = []
        if self.lo is not None:
            parts.append(difference >= self.lo if self.lower_closed else difference > self.lo)
        if self.hi is not None:
            parts.append(difference <= self.hi if self.upper_closed else difference < self.hi)
        return reduce(lambda a, b: a & b, parts, F.lit(True) & difference.isNotNull())


@dataclass(frozen=True)
class PointSchema:
    """Roles of a table's columns; checked against the table, never guessed from values."""

    target: str
    trend: Sequence[str]
    match: Sequence[str] = ()
    weight: str | None = None

    def check(self, df: DataFrame) -> None:
        types = dict(df.dtypes)
        missing = [c for c in [self.target, *self.trend, *self.match, *([self.weight] if self.weight else [])] if c not in types]
        if missing:
            raise ValueError(f"no such column: {missing}")
        if types[self.target].split("(")[0] not in ("tinyint", "smallint", "int", "bigint", "float", "double", "decimal"):
            raise ValueError(f"target {self.target} isn't numeric: {types[self.target]}")


# --- regions -------------------------------------------------------------------


@dataclass(frozen=True)
class Rect:
    """Conjunction of ranges, closed on both sides unless told otherwise ('both' or 'left')."""

    ranges: dict[str, tuple[Any, Any]]
    closed: str = "both"

    def predicate(self) -> Column:
        upper = (lambda c, hi: c <= hi) if self.closed == "both" else (lambda c, hi: c < hi)
        parts = [(F.col(c) >= F.lit(lo)) & upper(F.col(c), F.lit(hi)) for c, (lo, hi) in self.ranges.items()]
        return reduce(lambda a, b: a & b, parts)


@dataclass(frozen=True)
class Ball:
    """Points within a scaled distance of a centre; norm is 1, 2 or 'inf'."""

    center: dict[str, float]
    r: float = 1.0
    norm: int | str = 2
    scale: dict[str, float] = field(default_factory=dict)

    def distance(self) -> Column:
        terms = [F.abs(F.col(c) - F.lit(v)) / F.lit(float(self.scale.get(c, 1))) for c, v in self.center.items()]
        if self.norm == "inf":
            return F.greatest(*terms) if len(terms) > 1 else terms[0]
        if self.norm == 1:
            return reduce(lambda a, b: a + b, terms)
        return F.sqrt(reduce(lambda a, b: a + b, [t * t for t in terms]))

    def predicate(self) -> Column:
        return self.distance() <= self.r

    @classmethod
    def from_rect(cls, rect: Rect) -> Ball:
        """A closed rectangle is a ball of radius 1 in a scaled maximum norm."""
        return cls({c: (lo + hi) / 2 for c, (lo, hi) in rect.ranges.items()}, 1.0, "inf", {c: (hi - lo) / 2 for c, (lo, hi) in rect.ranges.items()})


def vector_distance(column: str, center: Sequence[float], norm: int | str = 2) -> Column:
    """Distance of an array column to a fixed vector."""
    gaps = F.zip_with(F.col(column), F.array(*[F.lit(float(x)) for x in center]), lambda a, b: F.abs(a.cast("double") - b))
    if norm == "inf":
        return F.array_max(gaps)
    if norm == 1:
        return F.aggregate(gaps, F.lit(0.0), lambda s, x: s + x)
    return F.sqrt(F.aggregate(gaps, F.lit(0.0), lambda s, x: s + x * x))


@dataclass(frozen=True)
class Season:
    """Whole months of a date column, any year."""

    column: str
    months: Sequence[int]

    def predicate(self) -> Column:
        return F.month(self.column).isin(*self.months)


@dataclass(frozen=True)
class Where:
    """Any boolean expression as a region."""

    condition: Column

    def predicate(self) -> Column:
        return self.condition


def around(point: dict[str, float], radius: dict[str, float]) -> Rect:
    """The neighbourhood of an original point."""
    return Rect({c: (v - radius[c], v + radius[c]) for c, v in point.items()})


@dataclass(frozen=True)
class SupportRegion:
    begin: Any
    end: Any

    def tag(self, df: DataFrame) -> DataFrame:
        """Rows of either region with their side, 'b' or 'e'; the regions' OR reaches the scan as a filter."""
        b, e = self.begin.predicate(), self.end.predicate()
        return df.where(b | e).withColumn("side", F.when(b, F.lit("b")).otherwise(F.lit("e")))

    def overlap(self, df: DataFrame) -> DataFrame:
        """One row: how many points lie in both regions (0 for a usable region)."""
        return df.agg(F.count_if(self.begin.predicate() & self.end.predicate()).alias("both"))

    def validate(self, df: DataFrame) -> None:
        n = self.overlap(df).first()["both"]
        if n:
            raise ValueError(f"begin and end regions share {n} points")


# --- validity ------------------------------------------------------------------


@dataclass(frozen=True)
class NoConstraint:
    """Every begin with every end."""


@dataclass(frozen=True)
class SinglePoint:
    """One end for each begin: the end whose t equals shift(begin's t)."""

    shift: int


@dataclass(frozen=True)
class Lag:
    """Ends with lo <= t(end) - t(begin) <= hi."""

    lo: int
    hi: int


@dataclass(frozen=True)
class RankLag:
    """Ends that stand lo to hi places after the begin in the series of all points."""

    lo: int
    hi: int


@dataclass(frozen=True)
class Match:
    """Begin and end share the values of these columns."""

    keys: Sequence[str]


@dataclass(frozen=True)
class BeginOn:
    """Begins on these weekdays (0 is Monday) of a date column."""

    column: str
    weekdays: Sequence[int]


@dataclass(frozen=True)
class Near:
    """Places at most r apart (Euclidean over numeric columns)."""

    keys: Sequence[str]
    r: float


@dataclass(frozen=True)
class Predicate:
    """Any condition over columns b_* and e_*: quadratic, the fallback."""

    expr: str


@dataclass(frozen=True)
class All:
    rules: Sequence[Any]

    def find(self, kind: type):
        return next((r for r in self.rules if isinstance(r, kind)), None)


@dataclass(frozen=True)
class Claim:
    points: PointSchema
    statement: Statement
    region: SupportRegion
    validity: Any = field(default_factory=NoConstraint)


def parse_statement(text: str) -> Statement:
    """'(0, inf)', '[-3, 5]' and the like."""
    t = text.strip()
    kind = {"(": "open", "[": "closed"}[t[0]] + "_" + {")": "open", "]": "closed"}[t[-1]]
    lo, hi = [float(x) for x in t[1:-1].split(",")]
    name = {"open_open": "open", "closed_closed": "closed"}.get(kind, kind)
    return Statement(None if lo == float("-inf") else lo, None if hi == float("inf") else hi, name)
