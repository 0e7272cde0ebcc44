"""Relations, conditions and selection queries that are to be ranked."""

from __future__ import annotations

import functools
import math
import re
from dataclasses import dataclass, field

import numpy as np

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


#: Steps of a smoothed weight's table for each bandwidth, and the most points of one.
BINS_PER_H = 16
MOST_POINTS = 1 << 17


@dataclass(frozen=True)
class RelationProfile:
    """Key columns and the kind of every attribute."""

    tid: tuple[str, ...]
    categorical: tuple[str, ...]
    numeric: tuple[str, ...] = ()

    @classmethod
    def infer(cls, df: DataFrame, tid: tuple[str, ...], distinct_limit: int = 100) -> RelationProfile:
        """Strings, Booleans and integers of few values are categorical, other numbers and times numeric."""
        own = [f for f in df.schema if f.name not in tid]
        whole = [f.name for f in own if isinstance(f.dataType, (T.IntegerType, T.LongType, T.ShortType))]
        few = df.agg(*[F.approx_count_distinct(c).alias(c) for c in whole]).first().asDict() if whole else {}
        cat = [f.name for f in own if isinstance(f.dataType, (T.StringType, T.BooleanType, T.DateType)) or few.get(f.name, distinct_limit + 1) <= distinct_limit]
        num = [f.name for f in own if f.name not in cat and isinstance(f.dataType, (T.NumericType, T.TimestampType, T.TimestampNTZType))]
        return cls(tuple(tid), tuple(cat), tuple(num))

    def kind(self, attr: str) -> str:
        if attr in self.categorical:
            return "categorical"
        if attr in self.numeric:
            return "numeric"
        raise ValueError(f"no attribute {attr}")


def text_key(col: Column, kind: T.DataType) -> Column:
    """The text by which a categorical value is known in side tables: the same in every engine."""
    if isinstance(kind, (T.DoubleType, T.FloatType, T.DecimalType)):
        return col.cast("decimal(18,4)").cast("string")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType, T.DateType)):
        return F.date_format(col, "yyyy-MM-dd")
    return col.cast("string")


def number(col: Column, kind: T.DataType) -> Column:
    """A numeric attribute as a double; times as days."""
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.datediff(col, F.lit("1970-01-01")).cast("double")
    return col.cast("double")


@dataclass(frozen=True)
class Condition:
    """`values` holds one value (eq) or several (in), as text keys or numbers; lo and hi bound a range."""

    attr: str
    kind: str
    values: tuple = ()
    lo: float | None = None
    hi: float | None = None
    strict_lo: bool = False
    strict_hi: bool = False

    def __post_init__(self):
        if self.kind not in ("eq", "in", "range"):
            raise ValueError(f"no kind of condition: {self.kind}")
        if self.kind != "range" and not self.values:
            raise ValueError(f"{self.attr}: no value")
        if self.kind == "range" and None not in (self.lo, self.hi) and (self.lo > self.hi or self.lo == self.hi and (self.strict_lo or self.strict_hi)):
            raise ValueError(f"{self.attr}: no value in the range")

    def merged(self, other: Condition) -> Condition:
        """What both conditions on one attribute ask for together: of ranges what they share, of sets the common values."""
        if self.kind == other.kind == "range":
            lows = [(c.lo, c.strict_lo) for c in (self, other) if c.lo is not None]
            highs = [(-c.hi, c.strict_hi) for c in (self, other) if c.hi is not None]
            lo, strict_lo = max(lows, default=(None, False))
            hi, strict_hi = max(highs, default=(None, False))
            return Condition(self.attr, "range", (), lo, None if hi is None else -hi, strict_lo, strict_hi)
        if "range" in (self.kind, other.kind):
            raise ValueError(f"{self.attr}: a range and values at once")
        common = tuple(v for v in self.values if v in other.values)
        return Condition(self.attr, "eq" if len(common) == 1 else "in", common)

    @classmethod
    def eq(cls, attr: str, value) -> Condition:
        return cls(attr, "eq", (value,))

    @classmethod
    def isin(cls, attr: str, *values) -> Condition:
        return cls(attr, "in", tuple(values))

    @classmethod
    def between(cls, attr: str, lo: float, hi: float) -> Condition:
        return cls(attr, "range", (), float(lo), float(hi))

    @classmethod
    def at_least(cls, attr: str, lo: float, strict: bool = False) -> Condition:
        return cls(attr, "range", (), float(lo), None, strict, False)

    @classmethod
    def at_most(cls, attr: str, hi: float, strict: bool = False) -> Condition:
        return cls(attr, "range", (), None, float(hi), False, strict)


@dataclass(frozen=True)
class RankedQuery:
    """A conjunction of conditions, one for each attribute: several on one attribute are merged into one."""

    conditions: tuple[Condition, ...]
    k: int = 10

    def __post_init__(self):
        if self.k < 1:
            raise ValueError("k is 1 at least")
        by: dict[str, Condition] = {}
        for c in self.conditions:
            by[c.attr] = by[c.attr].merged(c) if c.attr in by else c
        object.__setattr__(self, "conditions", tuple(by.values()))

    @classmethod
    def of(cls, *conditions: Condition, k: int = 10) -> RankedQuery:
        return cls(conditions, k)

    @classmethod
    def from_sql(cls, sql: str, k: int = 10) -> RankedQuery:
        """From SELECT ... FROM ... WHERE conditions joined by AND, the grammar of the logs."""
        where = re.split(r"\bwhere\b", sql, maxsplit=1, flags=re.I)[1]
        literal = r"'(?:[^']|'')*'|[-+]?[\d.]+(?:[eE][-+]?\d+)?"
        found, end = [], 0
        pattern = re.compile(rf"\s*(?:and\s+)?([\w.]+)\s*(?:(=|<=|>=|<|>)\s*({literal})|in\s*\(([^)]*)\)|between\s+({literal})\s+and\s+({literal}))", re.I)
        value = lambda x: x[1:-1].replace("''", "'") if x[0] == "'" else float(x)
        while end < len(where.rstrip(" ;")):
            m = pattern.match(where, end)
            if not m:
                raise ValueError(f"not a conjunction of conditions: {where[end:]}")
            attr, op, one, many, lo, hi = m.groups()
            if many is not None:
                found.append(Condition.isin(attr, *[value(x) for x in re.findall(literal, many)]))
            elif lo is not None:
                found.append(Condition.between(attr, value(lo), value(hi)))
            elif op == "=":
                found.append(Condition.eq(attr, value(one)))
            else:
                make = Condition.at_least if op[0] == ">" else Condition.at_most
                found.append(make(attr, value(one), len(op) == 1))
            end = m.end()
        return cls(tuple(found), k)

    def missing(self, profile: RelationProfile) -> list[str]:
        own = {c.attr for c in self.conditions}
        return [a for a in (*profile.categorical, *profile.numeric) if a not in own]

    def check(self, profile: RelationProfile) -> None:
        for c in self.conditions:
            if profile.kind(c.attr) == "categorical" and c.kind == "range":
                raise ValueError(f"{c.attr} is categorical and has no range")


@dataclass
class Smooth:
    """A kernel density: values in rising order and how often each occurs (for columns of many values the centres of bins
    of the given width), bandwidth, number of rows, least and greatest value, and the largest kernel sum at any value.
    Its size is bounded by MOST_POINTS, so that weights are looked up without a job."""

    h: float | None
    n: int
    values: np.ndarray = field(default_factory=lambda: np.empty(0))
    counts: np.ndarray = field(default_factory=lambda: np.empty(0))
    low: float | None = None
    high: float | None = None
    width: float | None = None
    peak: float = 0.0

    def mass(self, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """At each point: half the squared distance to the nearest value in bandwidths, and the kernel sum relative to
        that value's kernel."""
        q = np.atleast_1d(np.asarray(q, float))
        least, total = np.empty(len(q)), np.empty(len(q))
        for i in range(0, len(q), 64):
            z = ((self.values - q[i : i + 64, None]) / self.h) ** 2 / 2
            least[i : i + 64] = z.min(axis=1)
            total[i : i + 64] = (self.counts * np.exp(least[i : i + 64, None] - z)).sum(axis=1)
        return least, total

    def idf(self, q) -> np.ndarray:
        """log of the number of rows over the kernel sum; finite however far the values are."""
        least, total = self.mass(q)
        return math.log(self.n) + least - np.log(total)

    def rqf(self, q) -> np.ndarray:
        least, total = self.mass(q)
        return np.exp(-least) * total

    def step(self) -> float:
        """The distance of the points at which weights are tabulated."""
        return self.h / BINS_PER_H

    def table(self, lo: float, hi: float) -> tuple[int, np.ndarray]:
        """The rarity at the centres of the steps that cover [lo, hi], from the number of the first on."""
        first = math.floor((lo - self.low) / self.step() - 0.5) - 1
        last = math.floor((hi - self.low) / self.step() - 0.5) + 2
        if last - first > MOST_POINTS:
            raise ValueError("the range takes more steps than a table has; narrow it or give a larger bandwidth")
        return first, self.idf(self.low + (np.arange(first, last + 1) + 0.5) * self.step())


@dataclass
class Model:
    """Side tables: value weights, densities of numeric attributes in the data and the log, pair weights."""

    weights: DataFrame
    n: int
    data: dict[str, Smooth] = field(default_factory=dict)
    log: dict[str, Smooth] = field(default_factory=dict)
    pairs: DataFrame | None = None
    rqf_max: float = 1.0


def satisfies(df: DataFrame, c: Condition) -> Column:
    """Whether a row meets a condition; null meets none."""
    kind, col = df.schema[c.attr].dataType, F.col(c.attr)
    if c.kind == "range":
        parts = []
        if c.lo is not None:
            parts.append(number(col, kind) > c.lo if c.strict_lo else number(col, kind) >= c.lo)
        if c.hi is not None:
            parts.append(number(col, kind) < c.hi if c.strict_hi else number(col, kind) <= c.hi)
        met = functools.reduce(lambda a, b: a & b, parts, col.isNotNull())
    else:
        met = col.isin([v for v in c.values]) if len(c.values) > 1 else col == F.lit(c.values[0])
    return F.coalesce(met, F.lit(False))
