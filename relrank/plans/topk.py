"""Evaluation of a bound query: by one scan, by early-terminating waves over postings, by blocks, and by the plain
baselines. All give the same rows: by falling score (rounded to ten digits), then by falling tie score, then by key."""

from __future__ import annotations

import functools
import itertools
import math
import random
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from relrank.functions.coefficients import Bound, Range, bind
from relrank.plans.index import Index, Run, at_places, rows_scanned, taken
from relrank.query import Condition, Model, RankedQuery, RelationProfile, Smooth, number, satisfies, text_key
from relrank.sources.stored import stored

DIGITS = 10
#: Addresses of a wave that may be broadcast, and conditions of a batch of queries that may go to the workers.
BROADCAST_ADDRESSES, MOST_CONDITIONS = 1_000_000, 20_000
#: Rows that a part of a relation in the order of its key has, where the places of all rows in lists are wanted.
PART_ROWS = 1 << 16


def _order(tid: tuple[str, ...], tie: bool = False, first: list[str] | None = None) -> list[Column]:
    return [*[F.desc(c) for c in first or []], F.desc("_s"), *([F.desc("_t")] if tie else []), *[F.asc(c) for c in tid]]


def _finish(best: DataFrame, tid: tuple[str, ...], k: int, tie: bool = False, digits: int = 6, first: list[str] | None = None) -> DataFrame:
    """rank, score and the other columns of at most k rows per task and one merge."""
    order = _order(tid, tie, first)
    ranked = best.orderBy(*order).limit(k).withColumn("rank", F.row_number().over(Window.orderBy(*order)).cast("long")).withColumn("score", F.round("_s", digits)).drop(*(first or []))
    return ranked.withColumn("tie", F.round("_t", digits)).drop("_s", "_t") if tie else ranked.drop("_s")


def scored(df: DataFrame, bound: Bound, **options) -> DataFrame:
    return df.withColumn("_s", F.round(bound.total(df, **options), DIGITS))


def scan_topk(df: DataFrame, bound: Bound, k: int | None = None, full_first: bool = False, **options) -> DataFrame:
    """A computed column and the k best by it: TakeOrderedAndProject over one pruned scan."""
    tid, k = bound.profile.tid, k or bound.query.k
    rows = scored(df.select(*tid, *[c.attr for c in bound.query.conditions if c.attr not in tid]), bound, **options)
    if full_first:  # rows that meet more conditions come first, whatever they score
        met = functools.reduce(lambda a, b: a + b, [satisfies(rows, c).cast("int") for c in bound.query.conditions])
        return _finish(rows.withColumn("_met", met), tid, k, first=["_met"])
    return _finish(rows, tid, k)


def full_sort_topk(df: DataFrame, bound: Bound, k: int | None = None) -> DataFrame:
    """The naive form: all rows are sorted by range over the cluster and numbered, then cut. Numbers are a task's first
    one, from the counts of those before, and the row's place in its task."""
    tid = bound.profile.tid
    rows = scored(df.select(*tid, *[c.attr for c in bound.query.conditions if c.attr not in tid]), bound)
    ranked = stored(rows.orderBy(*_order(tid)).select("*", F.spark_partition_id().alias("_part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("_place")), "sorted")
    sizes = ranked.groupBy("_part").agg(F.count("*").alias("_n"))  # a row for each task
    before = sizes.select("_part", F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)).alias("_before"))
    numbered = ranked.join(F.broadcast(before), "_part").withColumn("rank", F.coalesce("_before", F.lit(0)) + F.col("_place") + 1)
    return numbered.filter(F.col("rank") <= (k or bound.query.k)).withColumn("score", F.round("_s", 6)).drop("_s", "_part", "_place", "_before")


def boolean_select(df: DataFrame, query: RankedQuery) -> DataFrame:
    return df.filter(functools.reduce(lambda a, b: a & b, [satisfies(df, c) for c in query.conditions]))


def random_topk(df: DataFrame, tid: tuple[str, ...], k: int = 10, seed: int = 7) -> DataFrame:
    """K rows in an order that depends on the key's hash alone."""
    key = F.md5(F.concat_ws("|", F.lit(str(seed)), *[text_key(F.col(c), df.schema[c].dataType) for c in tid]))
    return df.select(*tid).withColumn("draw", key).orderBy("draw", *tid).limit(k)


# ties


def score_classes(df: DataFrame, bound: Bound) -> DataFrame:
    """How many rows share each score."""
    return scored(df.select(*[c.attr for c in bound.query.conditions]), bound).groupBy(F.round("_s", 6).alias("score")).agg(F.count("*").alias("n"))


def tie_score(df: DataFrame, weights: DataFrame, attrs: list[str], how: str = "qf", rqf_max: float = 0.0, broadcast_rows: int = 100_000, data: dict[str, Smooth] | None = None, log: dict[str, Smooth] | None = None) -> DataFrame:
    """Adds _t, the sum over the attributes that the query leaves open: log of smoothed demand (qf), rarity
    (idf_rare) or its negative (idf_common). Weight tables are broadcast if they were counted and are short. Numeric
    attributes with a density (`data`, `log`) take their smoothed weight at the row's value, from a table of steps."""
    parts, out, unseen = [], df, math.log(1 / (rqf_max + 1))
    for a in attrs:
        s = (data or {}).get(a)
        if s is not None:
            parts.append(_tie_of_number(number(F.col(a), df.schema[a].dataType), s, (log or {}).get(a), how, rqf_max))
            continue
        value = {"qf": F.ln("qf_smooth"), "idf_rare": F.col("idf"), "idf_common": -F.col("idf")}[how]
        own = weights.filter(F.col("attr") == a).select(F.col("val").alias(f"_k_{a}"), value.alias(f"_w_{a}"))
        own = F.broadcast(own) if own.count() <= broadcast_rows else own
        out = out.join(own, text_key(F.col(a), df.schema[a].dataType) == F.col(f"_k_{a}"), "left").drop(f"_k_{a}")
        parts.append(F.coalesce(f"_w_{a}", F.lit(unseen if how == "qf" else 0.0)))
    total = functools.reduce(lambda a, b: a + b, parts) if parts else F.lit(0.0)
    return out.withColumn("_t", F.round(total, DIGITS)).drop(*[f"_w_{a}" for a in attrs])


def _tie_of_number(x: Column, s: Smooth, log: Smooth | None, how: str, rqf_max: float) -> Column:
    """The weight of a numeric value that the query leaves open, interpolated between the steps of its table."""
    none = F.lit(math.log(1 / (rqf_max + 1)) if how == "qf" else 0.0)
    if s.h is None or how == "qf" and (log is None or log.h is None):
        return none
    first, table = s.table(s.low, s.high)
    if how == "qf":
        top = max(log.peak, rqf_max)
        table = np.minimum(np.log((log.rqf(s.low + (np.arange(first, first + len(table)) + 0.5) * s.step()) + 1) / (top + 1)), 0.0)
    elif how == "idf_common":
        table = -table
    own = Range(s.low, s.high, s.low, s.step(), first, table).column(x, lambda near: F.lit(1.0))
    return F.coalesce(own, none)


def topk_with_ties(df: DataFrame, bound: Bound, weights: DataFrame, attrs: list[str], how: str = "qf", rqf_max: float = 0.0, k: int | None = None, data: dict[str, Smooth] | None = None, log: dict[str, Smooth] | None = None) -> DataFrame:
    """Two phases: the k-th best score first; only rows that reach it are joined with the weights of open attributes."""
    tid, k = bound.profile.tid, k or bound.query.k
    rows = scored(df, bound)
    last = rows.select("_s").orderBy(F.desc("_s")).limit(k).agg(F.min("_s")).first()[0]
    reach = rows.filter(F.col("_s") >= F.lit(last if last is not None else 0.0))
    out = _finish(tie_score(reach, weights, attrs, how, rqf_max, data=data, log=log), tid, k, tie=True)
    return out.select("rank", *tid, "score", "tie")


def rank_many(df: DataFrame, query: RankedQuery, tid: tuple[str, ...], weights: DataFrame, attrs: list[str], how: str = "qf", rqf_max: float = 0.0) -> DataFrame:
    """Too many answers: those that satisfy the query, by what it leaves open."""
    rows = tie_score(boolean_select(df, query), weights, attrs, how, rqf_max).withColumn("_s", F.lit(0.0))
    return _finish(rows, tid, query.k, tie=True).select("rank", *tid, "tie")


# index


@dataclass
class AccessCounters:
    """What an evaluation has read: waves (jobs of sorted and random access), entries of each list and of all (lookups
    are as many, unless dedupe leaves some out), rows and bytes that the scans of postings and base have really read, and
    the places of the entries."""

    waves: int = 0
    sorted_accesses: int = 0
    lookups: int = 0
    scanned: int = 0
    rows_read: int = 0
    bytes_read: int = 0
    lists: dict[str, int] = field(default_factory=dict)
    places: list[tuple[int, int, int]] = field(default_factory=list)

    def distinct(self, index: Index) -> int:
        """How many different rows were looked up: one more read of the same postings."""
        return self.scanned or index.postings.filter(at_places(self.places)).select("bpart", "ridx").distinct().count()

    def read(self, df: DataFrame) -> None:
        rows, size = rows_scanned(df)
        self.rows_read, self.bytes_read = self.rows_read + rows, self.bytes_read + size


class _Values:
    """The list of a categorical condition: the entries of its values (or of their neighbours) by falling weight."""

    def __init__(self, weights: dict[str, float], found: dict[str, list[Run]]):
        self.runs = [(w, r) for k, w in sorted(weights.items(), key=lambda x: (-x[1], x[0])) for r in found[k]]
        self.size, self.at = sum(r.n for _, r in self.runs), 0

    def take(self, n: int) -> list[tuple[int, int, int]]:
        places = taken([r for _, r in self.runs], self.at, n)
        self.at = min(self.size, self.at + n)
        return places

    @property
    def left(self) -> int:
        return self.size - self.at

    def front(self, values: dict) -> float:
        at = 0
        for w, r in self.runs:
            at += r.n
            if self.at < at:
                return w
        return 0.0

    def edges(self) -> list[tuple[int, int, int]]:
        return []


def _value_weights(bound: Bound, c: Condition) -> dict[str, float]:
    """The coefficient of each value of a categorical condition by its text."""
    return bound.neighbours.get(c.attr) or {k: 1.0 if bound.measure == "overlap" else bound.weights[c.attr][v] for k, v in bound.keys[c.attr].items()}


def _lists(index: Index, bound: Bound, conditions: list[Condition]) -> dict[str, _Values | _Near]:
    weights = {c.attr: _value_weights(bound, c) for c in conditions if bound.profile.kind(c.attr) == "categorical"}
    found = index.runs({a: list(w) for a, w in weights.items()})
    return {c.attr: _Values(weights[c.attr], found[c.attr]) if c.attr in weights else _Near(index, bound, c) for c in conditions}


class _Near:
    """The list of a numeric condition: what meets it, then what lies below and above it, merged by distance."""

    def __init__(self, index: Index, bound: Bound, c: Condition):
        self.bound, self.c = bound, c
        lo, hi = (c.values[0], c.values[0]) if c.kind == "eq" else (-math.inf if c.lo is None else c.lo, math.inf if c.hi is None else c.hi)
        self.below, self.inside, self.above = index.split(c.attr, float(lo), float(hi))
        if bound.measure == "overlap" or bound.h[c.attr] is None:
            self.below, self.above = [], []
        self.sizes = [sum(r.n for r in runs) for runs in (self.inside, self.below, self.above)]
        self.ats = [0, 0, 0]

    def take(self, n: int) -> list[tuple[int, int, int]]:
        sides = [0] if self.ats[0] < self.sizes[0] else [1, 2]
        places = []
        for i in sides:
            places += taken((self.inside, self.below, self.above)[i], self.ats[i], n, backwards=i == 1)
            self.ats[i] = min(self.sizes[i], self.ats[i] + n)
        return places

    @property
    def left(self) -> int:
        return sum(self.sizes) - sum(self.ats)

    def edges(self) -> list[tuple[int, int, int]]:
        """The next entry on each side."""
        return [] if self.ats[0] < self.sizes[0] else [*taken(self.below, self.ats[1], 1, True), *taken(self.above, self.ats[2], 1)]

    def front(self, values: dict) -> float:
        if self.ats[0] < self.sizes[0]:
            return self.bound.best(self.c.attr)
        return max((self.bound.at(self.c, values[p, i]) for p, i, _ in self.edges()), default=0.0)


def _entries(index: Index, lists: list[_Values]) -> DataFrame:
    """All entries of lists: bpart, ridx, number of the list, place in it from 0 on (`at`), weight. Where the lists'
    runs stand is a small table that is broadcast, not an expression, whose depth would grow with the number of files."""
    rows = []
    for i, x in enumerate(lists):
        before = 0
        for w, r in x.runs:
            rows.append((r.part, r.first, r.first + r.n - 1, i, before - r.first, float(w)))
            before += r.n
    runs = index.spark.createDataFrame(rows, "_part int, _first long, _last long, number int, _shift long, w double")
    own = index.postings.filter(F.col("part").isin(sorted({r[0] for r in rows}))) if rows else index.postings.filter(F.lit(False))
    met = own.join(F.broadcast(runs), (F.col("part") == F.col("_part")) & F.col("place").between(F.col("_first"), F.col("_last")))
    return met.select("bpart", "ridx", "number", (F.col("place") + F.col("_shift")).alias("at"), "w")


@dataclass
class Ties:
    """How equal scores are told apart: the weights of the attributes that the query leaves open."""

    weights: DataFrame
    attrs: list[str]
    how: str = "qf"
    rqf_max: float = 0.0
    data: dict[str, Smooth] = field(default_factory=dict)
    log: dict[str, Smooth] = field(default_factory=dict)

    def on(self, rows: DataFrame) -> DataFrame:
        return tie_score(rows, self.weights, self.attrs, self.how, self.rqf_max, data=self.data, log=self.log)

    def best(self) -> float:
        """No row's tie score is larger: the logarithm of a smoothed share is never positive, rarities are bounded by
        their largest, and their negatives by the least."""
        if self.how == "qf":
            return 0.0
        sign = 1 if self.how == "idf_rare" else -1
        own = self.weights.filter(F.col("attr").isin(self.attrs)).groupBy("attr").agg(F.max(sign * F.col("idf")).alias("m")).collect()
        return sum(max(r.m, 0.0) for r in own) + sum(float(np.abs(self.data[a].idf(self.data[a].values)).max()) for a in self.attrs if a in self.data)


def threshold_topk(index: Index, bound: Bound, k: int | None = None, indexed: list[str] | None = None, block: int = 4096, policy: str = "lockstep", stop: str = "strict", dedupe: bool = False, ties: Ties | None = None) -> tuple[DataFrame, AccessCounters]:
    """Waves of sorted accesses to the postings of the indexed attributes, lookups of these rows in the keyed base, a
    buffer of k rows, and a stop as soon as no unread row can reach the buffer. The block doubles with each wave.

    A wave is one job: the blocks' entries are read from known places of known files, their addresses are broadcast (up
    to BROADCAST_ADDRESSES) to the base, whose files are pruned by them, and at most k rows come back. Nothing else
    comes to the driver but the next numeric value on each side. Policies: all lists in turn (`lockstep`), the list
    whose end lowers the bound most for each entry (`steepest`), or the shortest one (`rarest`).

    A row that several lists hold is looked up each time, unless `dedupe` leaves out what earlier waves have read. The
    buffer tells rows apart by their key. Unindexed attributes count with their best value, and so do numeric ones with
    several values. Lists that run out before the stop are followed by a scan. With `ties` rows of equal score are
    ordered by what the query leaves open, and an unread row may still win by the best possible tie."""
    q, tid = bound.query, bound.profile.tid
    k, counters = k or q.k, AccessCounters()
    one = lambda c: bound.profile.kind(c.attr) == "categorical" or len(c.values) < 2
    own = [c for c in q.conditions if (indexed is None or c.attr in indexed) and one(c)]
    if not own:
        raise ValueError("no indexed attribute: use the scan")
    if not bound.is_monotone:
        raise ValueError("the measure is not monotone")
    if policy not in ("lockstep", "steepest", "rarest") or stop not in ("strict", "weak"):
        raise ValueError("policy is lockstep, steepest or rarest; stop is strict or weak")
    base = index.base
    extra = [a for a in ties.attrs if a not in tid] if ties else []
    rows = scored(base.select("bpart", "ridx", *tid, *[a for a in dict.fromkeys([*[c.attr for c in q.conditions], *extra]) if a not in tid]), bound)
    rows = ties.on(rows) if ties else rows
    schema = rows.drop("bpart", "ridx").schema
    lists = _lists(index, bound, own)
    open_best = sum(bound.best(c.attr) for c in q.conditions if c not in own)
    in_order = all(isinstance(x, _Values) and len({w for w, _ in x.runs}) < 2 and len(bound.keys[a]) == 1 and a not in bound.neighbours for a, x in lists.items())
    best_tie, kept = (ties.best() if ties else 0.0), {}

    def better(found: DataFrame) -> list:
        for r in found.drop("bpart", "ridx").collect():
            kept[tuple(r[c] for c in tid)] = r
        best = sorted(kept.values(), key=lambda r: (-r["_s"], -r["_t"] if ties else 0, *[r[c] for c in tid]))[:k]
        kept.clear()
        kept.update({tuple(r[c] for c in tid): r for r in best})
        return best

    best, fronts = [], {a: x.front({}) if isinstance(x, _Values) else bound.best(a) for a, x in lists.items()}
    while True:
        turn = [a for a, x in lists.items() if x.left]
        if policy == "steepest":
            turn = sorted(turn, key=lambda a: (-fronts[a] / lists[a].left, a))[:1]
        elif policy == "rarest":
            turn = sorted(turn, key=lambda a: (lists[a].left, a))[:1]
        places = {a: lists[a].take(block) for a in turn}
        flat = [x for own_places in places.values() for x in own_places]
        if flat:
            counters.waves += 1
            sizes = {a: sum(j - i + 1 for _, i, j in x) for a, x in places.items()}
            for a, n in sizes.items():
                counters.lists[a] = counters.lists.get(a, 0) + n
            counters.sorted_accesses += sum(sizes.values())
            wave = index.postings.filter(at_places(flat)).select("bpart", "ridx")
            if dedupe and counters.places:
                wave = wave.join(index.postings.filter(at_places(counters.places)).select("bpart", "ridx"), ["bpart", "ridx"], "left_anti").distinct()
            wave = F.broadcast(wave) if sum(sizes.values()) <= BROADCAST_ADDRESSES else wave
            found = rows.join(wave, ["bpart", "ridx"], "left_semi").orderBy(*_order(tid, ties is not None)).limit(k).drop("bpart", "ridx")
            best = better(found)
            counters.read(found)
            counters.lookups += sum(sizes.values())
            counters.places += flat
        edges = [e for a in turn for e in lists[a].edges()]
        values = {(r.part, r.place): r.num for r in index.postings.filter(at_places(edges)).select("part", "place", "num").collect()} if edges else {}
        fronts |= {a: lists[a].front(values) for a in turn}
        limit = round(open_best + sum(fronts.values()), DIGITS)
        if len(best) >= k:
            kth = best[-1]["_s"]
            # while every list goes on, an unread row of that score stands behind all entries read, so its key is greater
            behind = stop == "weak" or in_order and all(x.left for x in lists.values())
            if kth > limit or kth == limit and (best[-1]["_t"] > best_tie if ties else behind):
                break
        if not any(x.left for x in lists.values()):
            counters.scanned = index.n
            best = better(rows.orderBy(*_order(tid, ties is not None)).limit(k))
            break
        block *= 2
    out = index.spark.createDataFrame(best, schema)
    return _finish(out, tid, k, tie=ties is not None), counters


def access_profile(index: Index, bound: Bound, k: int | None = None, indexed: list[str] | None = None, stop: str = "weak") -> DataFrame:
    """stop_at, sorted_accesses, distinct_tuples of lock-step reading, without iterating: an entry's place tells its
    position in the interleaved lists, the bound only falls where a list ends, and the stop is the earliest position at
    which, in some phase, k rows that reach the phase's bound have been met. stop_at is null if the lists run out first.
    Categorical conditions with one value each. One read of the query's postings; the base is looked up only if some
    attribute has no index."""
    q, k = bound.query, k or bound.query.k
    if any(bound.profile.kind(c.attr) != "categorical" or len(c.values) != 1 for c in q.conditions):
        raise ValueError("profiles are of categorical conditions with one value each")
    own = [c for c in q.conditions if indexed is None or c.attr in indexed]
    m, weight = len(own), {c.attr: 1.0 if bound.measure == "overlap" else next(iter(bound.weights[c.attr].values())) for c in q.conditions}
    lists = list(_lists(index, bound, own).values())
    entries = _entries(index, lists).select("bpart", "ridx", (F.col("at") * m + F.col("number")).alias("pos"), "w")
    ends = sorted(((x.size - 1) * m + i, weight[c.attr]) for i, (c, x) in enumerate(zip(own, lists)))
    phases, left = [(0, round(sum(weight.values()), DIGITS))], sum(weight.values())
    for at, w in ends:
        left -= w
        phases.append((max(at, 0), round(left, DIGITS)))
    first = entries.groupBy("bpart", "ridx").agg(F.min("pos").alias("first"), F.round(F.sum("w"), DIGITS).alias("_s"))
    if m < len(q.conditions):
        base = index.base
        first = scored(base.select("bpart", "ridx", *[c.attr for c in q.conditions]), bound).select("bpart", "ridx", "_s").join(first.drop("_s"), ["bpart", "ridx"])
    reach = [F.col("_s") >= F.lit(limit) - 1e-9 if stop == "weak" else F.col("_s") > F.lit(limit) + 1e-9 for _, limit in phases]
    # the k-th first position of each phase's rows: their least k positions, kept within tasks before they meet
    tagged = first.select("first", F.explode(F.filter(F.array(*[F.when(r, F.lit(i)) for i, r in enumerate(reach)]), lambda x: x.isNotNull())).alias("phase"))
    placed = tagged.withColumn("_n", F.row_number().over(Window.partitionBy("phase").orderBy("first"))).filter(F.col("_n") <= k)
    got = {r.phase: r for r in placed.groupBy("phase").agg(F.max("first").alias("at"), F.count("*").alias("n")).collect()}
    at = min((max(begin, got[i]["at"]) for i, (begin, _) in enumerate(phases) if i in got and got[i].n >= k), default=None)
    cut = F.lit(at).cast("long")
    within = F.lit(True) if at is None else F.col("first") <= cut
    n = sum(x.size for x in lists) if at is None else sum(min(x.size, (at - i) // m + 1) if at >= i else 0 for i, x in enumerate(lists))
    d = first.filter(within).agg(F.count("*").alias("distinct_tuples"))
    return d.select(cut.alias("stop_at"), F.lit(n).cast("long").alias("sorted_accesses"), "distinct_tuples")


def subset_profiles(index: Index, bound: Bound, k: int | None = None) -> dict[tuple[str, ...], tuple[int | None, int, int]]:
    """For every subset of the query's attributes, if just these had an index: where lock-step reading stops (none: the
    lists run out first), the entries read, and the different rows looked up. Three jobs for all subsets: a row's
    places in all lists, the k first positions of each subset and score, and the counts up to the stops."""
    q, k = bound.query, k or bound.query.k
    if any(bound.profile.kind(c.attr) != "categorical" or len(c.values) != 1 for c in q.conditions):
        raise ValueError("profiles are of categorical conditions with one value each")
    attrs = [c.attr for c in q.conditions]
    weight = {a: 1.0 if bound.measure == "overlap" else next(iter(bound.weights[a].values())) for a in attrs}
    lists = _lists(index, bound, list(q.conditions))
    ranks = _entries(index, list(lists.values())).groupBy("bpart", "ridx").agg(*[F.max(F.when(F.col("number") == i, F.col("at"))).alias(f"r_{a}") for i, a in enumerate(lists)])
    worth = functools.reduce(lambda a, b: a + b, [F.when(F.col(f"r_{a}").isNotNull(), F.lit(weight[a])).otherwise(0.0) for a in attrs])
    subsets = [s for n in range(1, len(attrs) + 1) for s in itertools.combinations(attrs, n)]
    first = lambda s: F.least(F.lit(1 << 62), *[F.coalesce(F.col(f"r_{a}") * len(s) + i, F.lit(1 << 62)) for i, a in enumerate(s)])
    rows = stored(ranks.select(F.round(worth, DIGITS).alias("_s"), *[first(s).alias(f"f{i}") for i, s in enumerate(subsets)]), "ranks")
    each = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.col(f"f{i}").alias("f")) for i in range(len(subsets))])).alias("x")
    w = Window.partitionBy("i", "_s").orderBy("f")
    few = rows.select("_s", each).select("_s", "x.i", "x.f").filter(F.col("f") < F.lit(1 << 62)).withColumn("_n", F.row_number().over(w)).filter(F.col("_n") <= k)
    firsts: dict[int, list[tuple[float, int]]] = {}
    for r in few.select("i", "_s", "f").collect():  # k for each subset and pattern of matches
        firsts.setdefault(r.i, []).append((r["_s"], r.f))
    stops: list[int | None] = []
    for i, s in enumerate(subsets):
        ends = sorted(((lists[a].size - 1) * len(s) + j, weight[a]) for j, a in enumerate(s))
        left, phases = sum(weight.values()), [(0, sum(weight.values()))]
        for at, own in ends:
            left -= own
            phases.append((max(at, 0), left))
        met = [(begin, sorted(f for score, f in firsts.get(i, []) if score >= limit - 1e-9)) for begin, limit in phases]
        stops.append(min((max(begin, f[k - 1]) for begin, f in met if len(f) >= k), default=None))
    counted = rows.agg(*[F.sum((F.col(f"f{i}") <= F.lit((1 << 62) - 1 if at is None else at)).cast("long")).alias(f"n{i}") for i, at in enumerate(stops)]).first()
    reads = lambda s, at: sum(lists[a].size if at is None else min(lists[a].size, (at - j) // len(s) + 1) if at >= j else 0 for j, a in enumerate(s))
    return {s: (stops[i], reads(s, stops[i]), counted[f"n{i}"] or 0) for i, s in enumerate(subsets)}


def _list_places(df: DataFrame, tid: tuple[str, ...], asked: dict[str, list[str]], n: int) -> DataFrame:
    """part, and for each attribute by its number the asked value that a row has (`c`, null if another) and how many rows
    of its part before it have the same one (`r`). Parts are ranges of the key, in its order, as the base of an index is;
    so a row's place in a value's list is the list's length in the parts before, and its place here."""
    keys = [text_key(F.col(a), df.schema[a].dataType).alias(f"k{i}") for i, a in enumerate(asked)]
    rows = df.select(*tid, *keys).repartitionByRange(max(1, -(-n // PART_ROWS)), *tid).sortWithinPartitions(*tid).select(F.spark_partition_id().alias("part"), *[f"k{i}" for i in range(len(asked))])
    values = list(asked.values())

    def each(batches):
        ahead = [np.zeros(len(v) + 1, np.int64) for v in values]
        for b in batches:
            out = [b.column("part")]
            for i, own in enumerate(values):
                column = b.column(f"k{i}")
                code = pc.index_in(column, value_set=pa.array(own, column.type))
                c = pc.fill_null(code, -1).to_numpy(zero_copy_only=False) + 1
                counts, order = np.bincount(c, minlength=len(own) + 1), np.argsort(c, kind="stable")
                place = np.empty(len(c), np.int64)
                place[order] = np.arange(len(c)) - np.repeat(np.cumsum(counts) - counts, counts)
                out += [code, pa.array(place + ahead[i][c])]
                ahead[i] += counts
            yield pa.RecordBatch.from_arrays(out, names=names)

    names = ["part", *[x for i in range(len(values)) for x in (f"c{i}", f"r{i}")]]
    return stored(rows.mapInArrow(each, ", ".join(f"{x} {'long' if x[0] == 'r' else 'int'}" for x in names)), "places")


def batch_subset_profiles(df: DataFrame, tid: tuple[str, ...], queries: dict[int, list[tuple[str, str, float]]], k: int = 10) -> dict[int, dict[tuple[str, ...], tuple[int | None, int, int]]]:
    """subset_profiles() of many queries (attribute, value's text, weight) at once, from the relation itself: one sort by
    key gives every row's places in the lists of all values asked for, and two scans of these find the stops of every
    query and subset, and count the rows up to them. What comes to the driver is a number for each query, subset and phase,
    and the lengths of the lists by part. The queries go to all workers: they are checked against MOST_CONDITIONS."""
    if sum(len(own) for own in queries.values()) > MOST_CONDITIONS:
        raise ValueError(f"more than {MOST_CONDITIONS} conditions: cut the batch of queries")
    pairs = {(a, v) for own in queries.values() for a, v, _ in own}
    asked = {a: sorted(v for b, v in pairs if b == a) for a in sorted({a for a, _ in pairs})}
    if not asked:
        return {q: {} for q in queries}
    number, n = {a: i for i, a in enumerate(asked)}, df.count()
    placed = _list_places(df, tid, asked, n)
    cells = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.col(f"c{i}").alias("c")) for i in range(len(asked))])).alias("x")
    counted = placed.select("part", cells).filter(F.col("x.c").isNotNull()).groupBy("part", "x.i", "x.c").agg(F.count("*").alias("n")).collect()
    parts = 1 + max((r.part for r in counted), default=0)
    before = [np.zeros((parts + 1, len(v)), np.int64) for v in asked.values()]
    for r in counted:
        before[r.i][r.part + 1, r.c] = r.n
    before = [np.cumsum(x, axis=0) for x in before]
    far = 1 << 58
    plans, begins = [], {}
    for q, own in queries.items():
        weight, codes = [w for _, _, w in own], [asked[a].index(v) for a, v, _ in own]
        sizes = [int(before[number[a]][-1, c]) for (a, _, _), c in zip(own, codes)]
        score = [round(sum(w for j, w in enumerate(weight) if p >> j & 1), DIGITS) for p in range(1 << len(own))]
        subsets = [s for m in range(1, len(own) + 1) for s in itertools.combinations(range(len(own)), m)]
        reached = []  # for each subset and phase: which patterns of matches reach the phase's bound
        for i, s in enumerate(subsets):
            left, phases = sum(weight), [(0, sum(weight))]
            for at, j in sorted(((sizes[j] - 1) * len(s) + x, j) for x, j in enumerate(s)):
                left -= weight[j]
                phases.append((max(at, 0), left))
            begins[q, i] = [at for at, _ in phases]
            reached.append(np.array([[w >= limit - 1e-9 for w in score] for _, limit in phases]))
        plans.append((q, [(number[a], c) for (a, _, _), c in zip(own, codes)], subsets, reached, sizes))

    def firsts(b):
        """For each query with a match in a batch: its plan, the matching rows' patterns, and for each subset the places
        at which reading in lock-step meets them."""
        part, columns = b.column("part").to_numpy(), []
        for i in range(len(before)):
            c = pc.fill_null(b.column(f"c{i}"), -1).to_numpy(zero_copy_only=False)
            columns.append((c, b.column(f"r{i}").to_numpy(zero_copy_only=False) + before[i][part, c]))
        for plan in plans:
            hits = [columns[i][0] == c for i, c in plan[1]]
            pattern = functools.reduce(lambda x, y: x | y, [h.astype(np.int64) << j for j, h in enumerate(hits)])
            some = np.flatnonzero(pattern)
            if len(some):
                ranks = [np.where(h[some], columns[i][1][some], far) for h, (i, _) in zip(hits, plan[1])]
                yield plan, pattern[some], [functools.reduce(np.minimum, [np.where(ranks[j] < far, ranks[j] * len(s) + x, far) for x, j in enumerate(s)]) for s in plan[2]]

    def least(batches):
        held: dict = {}
        for b in batches:
            for (q, _, _, reached, _), pattern, of_all in firsts(b):
                for i, f in enumerate(of_all):
                    own = held.setdefault((q, i), [np.empty(0, np.int64)] * len(reached[i]))
                    worst = max((x[-1] if len(x) == k else far) for x in own)
                    near = np.flatnonzero(f < worst)
                    for j in range(len(own)) if len(near) else ():
                        new = f[near][reached[i][j][pattern[near]]]
                        own[j] = np.sort(np.concatenate([own[j], new]))[:k]
        rows = [(q, i, j, x) for (q, i), own in held.items() for j, x in enumerate(own)]
        columns = [list(x) for x in zip(*rows)] or [[]] * 4
        kinds = [pa.int64(), pa.int32(), pa.int32(), pa.list_(pa.int64())]
        yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(columns, kinds)], names=["q", "i", "j", "f"])

    met = placed.mapInArrow(least, "q long, i int, j int, f array<long>").groupBy("q", "i", "j").agg(F.get(F.array_sort(F.flatten(F.collect_list("f"))), F.lit(k - 1)).alias("kth"))
    kth = {(r.q, r.i, r.j): r.kth for r in met.filter(F.col("kth").isNotNull()).collect()}
    stops = {(q, i): min((max(begin, kth[q, i, j]) for j, begin in enumerate(own) if (q, i, j) in kth), default=None) for (q, i), own in begins.items()}

    def rows_met(batches):
        total = dict.fromkeys(stops, 0)
        for b in batches:
            for (q, *_), _, of_all in firsts(b):
                for i, f in enumerate(of_all):
                    at = stops[q, i]
                    total[q, i] += int(np.count_nonzero(f < far if at is None else f <= at))
        yield pa.RecordBatch.from_arrays([pa.array([q for q, _ in total], pa.int64()), pa.array([i for _, i in total], pa.int32()), pa.array(list(total.values()), pa.int64())], names=["q", "i", "n"])

    seen = {(r.q, r.i): r.n for r in placed.mapInArrow(rows_met, "q long, i int, n long").groupBy("q", "i").agg(F.sum("n").alias("n")).collect()}
    reads = lambda sizes, s, at: sum(sizes[j] if at is None else min(sizes[j], (at - x) // len(s) + 1) if at >= x else 0 for x, j in enumerate(s))
    return {q: {tuple(queries[q][j][0] for j in s): (stops[q, i], reads(sizes, s, stops[q, i]), seen.get((q, i), 0)) for i, s in enumerate(subsets)} for q, _, subsets, _, sizes in plans}


def inverted_topk(index: Index, bound: Bound, k: int | None = None) -> DataFrame:
    """Term at a time: the postings of the query's values are united and their weights summed by address, whose order is
    that of the keys; the base is looked up for the k best alone. Rows without any match fill up what is missing."""
    tid, k = bound.profile.tid, k or bound.query.k
    if any(bound.profile.kind(c.attr) != "categorical" for c in bound.query.conditions):
        raise ValueError("inverted lists have no order for numbers")
    lists = _entries(index, list(_lists(index, bound, list(bound.query.conditions)).values()))
    total = lists.groupBy("bpart", "ridx").agg(F.round(F.sum("w"), DIGITS).alias("_s"))
    best = total.orderBy(F.desc("_s"), "bpart", "ridx").limit(k)
    base = index.base
    found = index.spark.createDataFrame(best.collect(), best.schema)  # k rows at most
    kept = base.select("bpart", "ridx", *tid).join(F.broadcast(found), ["bpart", "ridx"]).drop("bpart", "ridx")
    if found.count() < k:
        rest = base.select("bpart", "ridx", *tid).join(F.broadcast(found), ["bpart", "ridx"], "left_anti").orderBy(*tid).limit(k)
        kept = kept.unionByName(rest.drop("bpart", "ridx").withColumn("_s", F.lit(0.0)))
    return _finish(kept, tid, k)


def signature_topk(df: DataFrame, bound: Bound, k: int | None = None) -> DataFrame:
    """Rows are counted by the pattern of coefficients they get, a class for every value of a set; the k-th best class's
    score follows from the counts, and only rows that reach it are ranked."""
    tid, k = bound.profile.tid, k or bound.query.k
    own = bound.query.conditions
    if bound.measure != "overlap" and any(bound.profile.kind(c.attr) != "categorical" for c in own):
        raise ValueError("numbers have no classes of coefficients")
    rows = scored(df.select(*tid, *[c.attr for c in own if c.attr not in tid]), bound)
    pattern = [F.round(bound.column(df, c), DIGITS).alias(f"_c{i}") for i, c in enumerate(own)]
    classes = rows.groupBy(*pattern).agg(F.max("_s").alias("_s"), F.count("*").alias("n"))
    n, last = 0, None
    for r in classes.groupBy("_s").agg(F.sum("n").alias("n")).orderBy(F.desc("_s")).limit(k).collect():
        n, last = n + r.n, r["_s"]
        if n >= k:
            break
    reach = rows if last is None else rows.filter(F.col("_s") >= F.lit(last))
    return _finish(reach, tid, k)


def block_bounds(index: Index, bound: Bound) -> DataFrame:
    """bpart, bound: an upper bound of the score in each file of the base, from what the index tells of its values: for
    each condition the best coefficient of a value that occurs there, or of the file's number nearest to the one asked
    for. The tables read are those of the query's own values."""
    parts = []
    for i, c in enumerate(bound.query.conditions):
        own = index.blocks.filter(F.col("attr") == c.attr)
        if bound.profile.kind(c.attr) == "categorical":
            weights = _value_weights(bound, c)
            worth = functools.reduce(lambda o, kv: F.when(F.col("val") == kv[0], F.lit(kv[1])).otherwise(o), weights.items(), F.lit(0.0))
            parts.append(own.filter(F.col("val").isin(list(weights))).groupBy("bpart").agg(F.max(worth).alias("w")))
        else:
            lo, hi = (min(c.values), max(c.values)) if c.kind != "range" else (-math.inf if c.lo is None else c.lo, math.inf if c.hi is None else c.hi)
            away = F.greatest(F.lit(float(lo)) - F.col("high"), F.col("low") - F.lit(float(hi)), F.lit(0.0))
            h = bound.h.get(c.attr)
            fall = F.exp(-0.5 * (away / F.lit(h)) ** 2) if h else (away == 0).cast("double")
            parts.append(own.select("bpart", (F.lit(bound.best(c.attr)) * fall).alias("w")))
    total = functools.reduce(lambda a, b: a.unionByName(b), parts).groupBy("bpart").agg(F.sum("w").alias("w"))
    every = index.blocks.select("bpart").distinct().join(total, "bpart", "left")
    return every.select("bpart", F.round(F.coalesce("w", F.lit(0.0)) + 10.0**-DIGITS, DIGITS).alias("bound"))


def block_topk(index: Index, bound: Bound, k: int | None = None, wave: int = 8) -> tuple[DataFrame, int]:
    """Files of the base by falling bound, in doubling waves, until the k-th score exceeds the next bound. Reads are
    sequential and name their files; the number of files read is returned too. It saves reads where files differ in their
    values, as in a table clustered by an attribute; where every file holds every value it is the scan in parts."""
    tid, k = bound.profile.tid, k or bound.query.k
    order = [(r.bpart, r.bound) for r in block_bounds(index, bound).orderBy(F.desc("bound"), "bpart").collect()]  # MOST_FILES rows at most
    rows = scored(index.base.select("bpart", *tid, *[c.attr for c in bound.query.conditions if c.attr not in tid]), bound)
    schema, best, at = rows.drop("bpart").schema, [], 0
    while at < len(order):
        part = rows.filter(F.col("bpart").isin([b for b, _ in order[at : at + wave]])).drop("bpart")
        best = sorted([*best, *part.orderBy(*_order(tid)).limit(k).collect()], key=lambda r: (-r["_s"], *[r[c] for c in tid]))[:k]
        at += wave
        wave *= 2
        if at < len(order) and len(best) >= k and best[-1]["_s"] > order[at][1]:
            break
    return _finish(index.spark.createDataFrame(best, schema), tid, k), min(at, len(order))


def batch_topk(df: DataFrame, tid: tuple[str, ...], queries: DataFrame, attrs: list[str], k: int = 10) -> DataFrame:
    """All queries (query_id, attr, val, w) in one scan. Every worker scores its batches of rows for each query by
    comparing whole columns, and keeps the k best rows of each query, by score and then by key; what tasks hand on, k
    rows a query, meets in one ranking for each query. Rows that match nothing have score 0 and fill up short answers.
    The queries go to all workers: their number is checked against MOST_CONDITIONS."""
    asked = queries.collect() if queries.count() <= MOST_CONDITIONS else None
    if asked is None:
        raise ValueError(f"more than {MOST_CONDITIONS} conditions: cut the batch of queries")
    of: dict = {}
    for r in asked:
        of.setdefault(r.query_id, []).append((r.attr, r.val, r.w))
    keys = [text_key(F.col(a), df.schema[a].dataType).alias(f"_k_{a}") for a in attrs]
    schema = T.StructType([queries.schema["query_id"], *[df.schema[c] for c in tid], T.StructField("_s", T.DoubleType())])
    few = len(tid)

    def each(batches):
        held: dict = {}

        def cut(table: pa.Table) -> pa.Table:
            return table.take(pc.sort_indices(table, sort_keys=[("_s", "descending"), *[(c, "ascending") for c in tid]])[:k])

        for b in batches:
            if not b.num_rows:
                continue
            columns = {a: pc.dictionary_encode(b.column(few + i)) for i, a in enumerate(attrs)}
            codes = {a: (pc.fill_null(c.indices, -1).to_numpy(zero_copy_only=False), {v: j for j, v in enumerate(c.dictionary.to_pylist())}) for a, c in columns.items()}
            ids = pa.Table.from_batches([b]).select(list(range(few)))
            for q, conditions in of.items():
                s = np.zeros(b.num_rows)
                for a, v, w in conditions:
                    code = codes[a][1].get(v)
                    if code is not None:
                        s[codes[a][0] == code] += w
                s = np.round(s, DIGITS)
                least = np.partition(s, len(s) - k)[len(s) - k] if len(s) > k else -np.inf
                if q in held and held[q].num_rows >= k:
                    least = max(least, held[q]["_s"][k - 1].as_py())
                at = np.flatnonzero(s >= least)
                if len(at):
                    new = ids.take(at).append_column("_s", pa.array(s[at]))
                    held[q] = cut(pa.concat_tables([held[q], new]) if q in held else new)
        for q, t in held.items():
            yield from t.add_column(0, pa.field("query_id", kind), pa.array([q] * t.num_rows, kind)).to_batches()

    kind = to_arrow_type(queries.schema["query_id"].dataType)
    best = df.select(*tid, *keys).mapInArrow(each, schema)
    w = Window.partitionBy("query_id").orderBy(F.desc("_s"), *tid)
    return best.withColumn("rank", F.row_number().over(w).cast("long")).filter(F.col("rank") <= k).select("query_id", "rank", *tid, F.round("_s", 6).alias("score"))


def drawn_queries(df: DataFrame, tid: tuple[str, ...], weights: DataFrame, attrs: list[str], n: int = 100, seed: int = 7, sizes: tuple[int, int] | None = None) -> DataFrame:
    """A workload of n queries (query_id, attr, val, w), each with the values of a row drawn by its key's hash. `sizes`
    (least, most) says how many attributes a query has: that number and the attributes are drawn by hashes as well;
    without it every query has all of them."""
    draw = F.md5(F.concat_ws("|", F.lit(str(seed)), *[text_key(F.col(c), df.schema[c].dataType) for c in tid]))
    rows = df.select(*tid, *[a for a in attrs if a not in tid], draw.alias("_d")).orderBy("_d", *tid).limit(n)
    rows = rows.withColumn("query_id", F.row_number().over(Window.orderBy("_d", *tid)).cast("long"))  # n rows
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), text_key(F.col(a), df.schema[a].dataType).alias("val")) for a in attrs])
    out = rows.select("query_id", F.explode(cells).alias("c")).select("query_id", "c.*")
    if sizes:
        id_ = F.col("query_id").cast("string")
        size = F.lit(sizes[0]) + F.conv(F.substring(F.md5(F.concat_ws("|", F.lit("m"), id_)), 1, 8), 16, 10).cast("long") % (sizes[1] - sizes[0] + 1)
        place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.md5(F.concat_ws("|", F.lit("a"), id_, "attr"))))
        out = out.withColumn("_n", place).filter(F.col("_n") <= size).drop("_n")
    return out.join(weights.select("attr", "val", F.col("idf").alias("w")), ["attr", "val"])


def vector_topk(embeddings: DataFrame, vector: list[float], k: int = 10) -> DataFrame:
    """The nearest vectors by inner product, by brute force."""
    other = F.array(*[F.lit(float(v)) for v in vector])
    dot = F.aggregate(F.zip_with("embedding", other, lambda a, b: a.cast("double") * b), F.lit(0.0), lambda acc, x: acc + x)
    return embeddings.select("vec_id", F.round(dot, 5).alias("score")).orderBy(F.desc("score"), "vec_id").limit(k)


# choices


def estimate_accesses(bound: Bound, freqs: dict[str, int], n: int, k: int) -> float:
    """Expected entries read before k full matches turn up, if attributes were independent; at most all lists."""
    p = math.prod(f / n for f in freqs.values())
    depth = k / (p * n) * min(freqs.values()) if p else math.inf
    return min(sum(freqs.values()), len(freqs) * depth)


def rank(df: DataFrame | Index, query: RankedQuery, model: Model, measure: str = "qfidf", k: int | None = None, ties: str | None = None, method: str = "auto", profile: RelationProfile | None = None, share: float = 0.02, **options) -> DataFrame:
    """The k best answers of a query by a measure: rank, key, score and, with `ties` (qf, idf_rare, idf_common), tie.

    Over an index `auto` chooses between the waves and the scan by the expected share of rows that would be looked up;
    over a frame (with its profile) there is only the scan."""
    index = df if isinstance(df, Index) else None
    rows, profile = (index.base if index else df), profile or (index.profile if index else None)
    if profile is None:
        raise ValueError("a frame needs its profile")
    bound = bind(rows, query, profile, model, measure)
    k, open_ = k or query.k, query.missing(profile)
    if method == "auto":
        whole = index is not None and all(profile.kind(c.attr) == "categorical" and len(c.values) == 1 for c in query.conditions)
        freqs = {a: x.size for a, x in _lists(index, bound, list(query.conditions)).items()} if whole else {}
        method = "threshold" if freqs and estimate_accesses(bound, freqs, index.n, k) < share * index.n else "scan"
    how = Ties(model.weights, open_, ties, model.rqf_max, model.data, model.log) if ties else None
    if method == "threshold":
        if index is None:
            raise ValueError("the waves need an index")
        out = threshold_topk(index, bound, k, ties=how, **options)[0]
    elif ties:
        return topk_with_ties(rows, bound, model.weights, open_, ties, model.rqf_max, k, model.data, model.log)
    else:
        out = scan_topk(rows, bound, k, **options)
    return out.select("rank", *profile.tid, "score", *(["tie"] if ties else []))


def subset_costs(index: Index, bound: Bound, size: int, k: int | None = None) -> dict[tuple[str, ...], int]:
    """The rows touched with each subset of so many attributes indexed; all rows if the lists run out before the stop."""
    return {s: n if at is not None else index.n for s, (at, _, n) in subset_profiles(index, bound, k).items() if len(s) == size}


def best_index_subset(index: Index, bound: Bound, size: int, k: int | None = None) -> tuple[tuple[str, ...], int]:
    """The attributes to index, by exhaustive search."""
    return min(subset_costs(index, bound, size, k).items(), key=lambda x: (x[1], x[0]))


def random_index_subset(index: Index, bound: Bound, size: int, seed: int = 7, k: int | None = None) -> tuple[tuple[str, ...], int]:
    costs = subset_costs(index, bound, size, k)
    own = sorted(costs)[random.Random(seed).randrange(len(costs))]
    return own, costs[own]
