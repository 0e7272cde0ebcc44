"""Similarity coefficients of one condition as Columns, and their sum.

A measure is bound to a query once: the weights of the query's own values are looked up in the side tables (the only
collect, of a few rows), and everything that depends on a row is one expression that stays in generated code.
"""

from __future__ import annotations

import functools
import math
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relrank.query import BINS_PER_H, Condition, Model, RankedQuery, RelationProfile, number, satisfies, text_key

MEASURES = ("overlap", "idf", "qf", "qfidf", "cooccur")
#: Bandwidths around a range's nearest value in which the grid looks for a better one.
REACH = 4


@dataclass
class Range:
    """A range with the weights of its values: a table of equal steps from number `first` on, between which weights are
    interpolated. The steps follow the bandwidth, so that no value is far from one, however many rows there are."""

    lo: float
    hi: float
    low: float
    step: float
    first: int
    table: np.ndarray

    def column(self, x: Column, kernel, range_max: str = "clamp") -> Column:
        """The coefficient of a value: inside the range its own weight, outside the nearest end's, less by distance. With
        `grid` the largest over the table's points in reach that lie in the range as well: a rarer value nearby may
        give more than the own one."""
        table = F.split(F.lit(",".join(map(repr, self.table.tolist()))), ",").cast("array<double>")
        near = F.least(F.greatest(x, F.lit(self.lo)), F.lit(self.hi))
        place = (near - F.lit(self.low)) / F.lit(self.step) - 0.5 - F.lit(float(self.first))
        i = F.floor(place).cast("int")
        own = kernel(near) * (F.get(table, i) * (1.0 - (place - i)) + F.get(table, i + 1) * (place - i))
        if range_max == "clamp":
            return own
        reach = REACH * BINS_PER_H
        center = lambda j: F.lit(self.low) + (j + F.lit(self.first) + 0.5) * F.lit(self.step)
        inside = lambda j: center(j).between(F.lit(self.lo), F.lit(self.hi))
        others = F.transform(F.sequence(i - reach, i + reach), lambda j: F.when(inside(j), kernel(center(j)) * F.get(table, j)))
        return F.greatest(own, F.array_max(others))


@dataclass
class Bound:
    """A query with its weights: for a categorical condition value by value (`keys` are their texts in side tables), for
    a numeric one point by point, or a range's table."""

    query: RankedQuery
    profile: RelationProfile
    measure: str
    weights: dict[str, dict] = field(default_factory=dict)
    h: dict[str, float | None] = field(default_factory=dict)
    neighbours: dict[str, dict[str, float]] = field(default_factory=dict)
    ranges: dict[str, Range] = field(default_factory=dict)
    keys: dict[str, dict] = field(default_factory=dict)

    @property
    def is_monotone(self) -> bool:
        """Whether a row that is at least as good by every coefficient scores as much: the sum is, if none is negative."""
        return all(w >= 0 for own in (*self.weights.values(), *self.neighbours.values()) for w in own.values()) and all((r.table >= 0).all() for r in self.ranges.values())

    def best(self, attr: str) -> float:
        """The largest coefficient that a row can have."""
        if attr in self.ranges:
            return float(self.ranges[attr].table.max())
        return max((self.neighbours.get(attr) or self.weights[attr]).values(), default=0.0)

    def at(self, c: Condition, x: float) -> float:
        """The coefficient of a numeric value, on the driver."""
        if self.measure == "overlap":
            return 1.0 if (any(x == float(v) for v in c.values) if c.kind != "range" else (c.lo is None or x >= c.lo) and (c.hi is None or x <= c.hi)) else 0.0
        h = self.h[c.attr]
        if c.attr in self.ranges:
            r = self.ranges[c.attr]
            near = min(max(x, r.lo), r.hi)
            place = (near - r.low) / r.step - 0.5 - r.first
            i = min(max(int(place), 0), len(r.table) - 2)
            return math.exp(-0.5 * ((x - near) / h) ** 2) * float(r.table[i] * (i + 1 - place) + r.table[i + 1] * (place - i))
        if h is None:
            return self.weights[c.attr].get(x, 0.0)
        return max(math.exp(-0.5 * ((x - q) / h) ** 2) * w for q, w in self.weights[c.attr].items())

    def column(self, df: DataFrame, c: Condition, set_agg: str = "max", range_max: str = "clamp") -> Column:
        kind = df.schema[c.attr].dataType
        if self.measure == "overlap":
            return satisfies(df, c).cast("double")
        if self.profile.kind(c.attr) == "categorical":
            if c.attr in self.neighbours:
                near = self.neighbours[c.attr]
                pairs = F.create_map(*[F.lit(x) for kv in near.items() for x in kv]) if near else F.create_map().cast("map<string,double>")
                return F.coalesce(F.try_element_at(pairs, text_key(F.col(c.attr), kind)), F.lit(0.0))
            hit = functools.reduce(lambda acc, v: acc.when(F.col(c.attr) == F.lit(v), F.lit(self.weights[c.attr][v])), list(c.values)[1:], F.when(F.col(c.attr) == F.lit(c.values[0]), F.lit(self.weights[c.attr][c.values[0]])))
            share = len(c.values) if set_agg == "avg" else 1
            return hit.otherwise(0.0) / share if share > 1 else hit.otherwise(0.0)
        x, h = number(F.col(c.attr), kind), self.h[c.attr]
        points = self.weights.get(c.attr, {})
        if h is None and c.kind == "range":
            return F.when(satisfies(df, c), F.lit(points[None])).otherwise(0.0)
        if h is None:
            return functools.reduce(lambda acc, qw: acc.when(x == F.lit(qw[0]), F.lit(qw[1])), points.items(), F.when(F.lit(False), 0.0)).otherwise(0.0)
        kernel = lambda q: F.exp(-0.5 * ((x - q) / F.lit(h)) * ((x - q) / F.lit(h)))
        if c.kind == "range":
            return F.coalesce(self.ranges[c.attr].column(x, kernel, range_max), F.lit(0.0))
        at = lambda q, w: kernel(F.lit(q)) * F.lit(w)
        each = [at(q, w) for q, w in points.items()]
        if set_agg == "avg":
            return F.coalesce(sum(each[1:], each[0]) / len(each), F.lit(0.0))
        return F.coalesce(each[0] if len(each) == 1 else F.greatest(*each), F.lit(0.0))

    def total(self, df: DataFrame, **options) -> Column:
        """The sum of the coefficients of the query's attributes."""
        parts = [self.column(df, c, **options) for c in self.query.conditions]
        return functools.reduce(lambda a, b: a + b, parts)


def bind(df: DataFrame, query: RankedQuery, profile: RelationProfile, model: Model, measure: str = "idf", expert: dict | None = None) -> Bound:
    """`expert` replaces the weights of (attribute, value) pairs given by hand."""
    query.check(profile)
    if measure not in MEASURES and measure != "expert":
        raise ValueError(f"no measure {measure}")
    b = Bound(query, profile, measure)
    cat = [c for c in query.conditions if profile.kind(c.attr) == "categorical"]
    b.keys = keyed = {c.attr: {_key(df, c.attr, v): v for v in c.values} for c in cat}
    if measure == "overlap":
        b.weights = {c.attr: {v: 1.0 for v in c.values or (0,)} for c in query.conditions}
        return b
    if cat:
        wanted = functools.reduce(lambda a, x: a | x, [(F.col("attr") == a) & F.col("val").isin(list(k)) for a, k in keyed.items()])
        rows = {(r["attr"], r["val"]): r for r in model.weights.filter(wanted).collect()}
        name = {"idf": "idf", "qf": "qf", "qfidf": "qfidf", "cooccur": "qf", "expert": "idf"}[measure]
        for a, keys in keyed.items():
            b.weights[a] = {v: float((rows[a, k][name] if (a, k) in rows else 0.0) or 0.0) for k, v in keys.items()}
            b.weights[a] |= {v: w for v in b.weights[a] if (w := (expert or {}).get((a, v))) is not None}
    if measure == "cooccur":
        for c in cat:
            b.neighbours[c.attr] = _neighbours(c, keyed[c.attr], b.weights[c.attr], model)
    for c in query.conditions:
        if profile.kind(c.attr) == "numeric":
            _bind_numeric(b, c, model)
    return b


def _bind_numeric(b: Bound, c: Condition, model: Model) -> None:
    """The weights of a numeric condition from the stored densities of the data and the log; no job is run."""
    s, log = model.data[c.attr], model.log.get(c.attr)
    b.h[c.attr] = s.h

    def weigh(q: np.ndarray, idf: np.ndarray) -> np.ndarray:
        if b.measure in ("idf", "expert"):
            return idf
        if log is None or log.h is None:
            return idf / (model.rqf_max + 1) if b.measure == "qfidf" else np.zeros(len(q))
        top, own = max(log.peak, model.rqf_max), log.rqf(q)
        return (own + 1) / (top + 1) * idf if b.measure == "qfidf" else own / max(top, *own)

    if s.h is None:  # a constant column: its value is as common as can be, any other can't be met
        b.weights[c.attr] = {float(v): 0.0 for v in c.values} or {None: 0.0}
    elif c.kind == "range":
        lo, hi = (s.low if c.lo is None else c.lo), (s.high if c.hi is None else c.hi)
        lo, hi = min(lo, hi), max(lo, hi)
        first, idf = s.table(lo, hi)
        centers = s.low + (np.arange(first, first + len(idf)) + 0.5) * s.step()
        b.ranges[c.attr] = Range(lo, hi, s.low, s.step(), first, weigh(centers, idf))
    else:
        q = np.array([float(v) for v in c.values])
        b.weights[c.attr] = dict(zip(q.tolist(), weigh(q, s.idf(q)).tolist()))


def _key(df: DataFrame, attr: str, value) -> str:
    kind = df.schema[attr].dataType.typeName()
    return f"{float(value):.4f}" if kind in ("double", "float") or kind.startswith("decimal") else str(value).lower() if isinstance(value, bool) else str(value)


def _neighbours(c: Condition, keys: dict, qf: dict, model: Model) -> dict[str, float]:
    out = {k: qf[v] for k, v in keys.items()}
    found = model.pairs.filter((F.col("attr") == c.attr) & F.col("q").isin(list(keys))).collect() if model.pairs is not None else []
    for r in found:
        out[r["t"]] = max(out.get(r["t"], 0.0), r["coeff"])
    return out


def bucketed(df: DataFrame, attr: str, value: float, buckets: int = 20, method: str = "width") -> Column:
    """The plain way for numbers: bucket, then rarity of the bucket that the value is in."""
    x = number(F.col(attr), df.schema[attr].dataType)
    if method == "width":
        lo, hi, n = df.agg(F.min(x), F.max(x), F.count(F.lit(1))).first()
        of = lambda v: F.least(F.floor((v - F.lit(lo)) / F.lit((hi - lo) / buckets)), F.lit(buckets - 1))
    else:
        n = df.count()
        edges = df.agg(F.percentile_approx(x, [i / buckets for i in range(1, buckets)], 10000)).first()[0]
        of = lambda v: functools.reduce(lambda a, e: a + (v > F.lit(e)).cast("int"), edges, F.lit(0))
    same = of(x) == of(F.lit(float(value)))
    freq = df.filter(same).count()
    return F.when(same, F.lit(math.log(n / freq) if freq else 0.0)).otherwise(0.0)
