"""Toxicity by maximum-scoring segments.

A word's score is its smoothed log-odds of standing in a toxic text: shares of toxic documents are shrunk, level by
level, from the corpus to the word's prefixes and then to the word itself (a Dirichlet prior whose mean is the level
above). One linear scan finds all maximal segments of positive sum (after a charge for every word). The best
segment's sum is calibrated by an extreme-value distribution fitted to clean texts, and the other significant
segments add to it; a logistic curve over that evidence gives the score.

Defined results: null and empty texts, and texts without letters, have no segment and get the lowest score learned; if
nothing was learned (no labels, or one class), every score is the share of toxic labels seen, or 0. A document labelled
more than once counts as toxic if any of its labels says so. Ties between segments keep page order. Texts of any length
are read whole and all their segments count; repeated rows get equal scores; an empty table gives an empty result; other
columns of the input, whatever their names, are not read.
"""

from __future__ import annotations

import dataclasses
import math
import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relrank.llm.common import staged

#: Bound of the sample of labelled rows, taken by the hash of their id.
SAMPLE_LABELS = 40_000
#: Levels of a word: its first letters, from the coarsest, then the whole word.
PREFIXES = (3, 4, 5, 6, 7, 8)
#: Documents that the level above counts for. Both by fourfold cross-validation over rows that labels may be learned from.
STRENGTH = 40.0
#: What every word is charged, so that clean text runs downhill: the one of these that calibrates best is taken.
CHARGES = (0.4, 0.8, 1.2, 1.6, 2.0, 2.6)
SUSPECT = 0.3
#: A parameter of the method: no word weighs more than this, so that no single one decides.
MOST_ODDS = 4.5
CACHE_WORDS = 400_000
PASSAGES = T.ArrayType(T.StructType([T.StructField("first", T.IntegerType()), T.StructField("last", T.IntegerType()), T.StructField("sum", T.DoubleType()), T.StructField("log_p", T.DoubleType())]))
_TOKEN = re.compile(r"[^\W\d_]+")


def tokens(text: str | None) -> list[str]:
    return _TOKEN.findall(text.lower()) if text else []


def levels(word: str) -> list[str]:
    """Keys of a word from the coarsest level to the finest."""
    return [f"{n}:{word[:n]}" for n in PREFIXES if len(word) >= n] + [f"w:{word}"]


def segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end, sum), each beyond extension, in linear time."""
    positive = scores > 0
    if not positive.any():
        return []
    edge = np.flatnonzero(np.diff(positive.astype(np.int8), prepend=0, append=0))
    total = np.concatenate(([0.0], np.cumsum(scores)))
    out: list[list] = []  # start, end, sum before, sum after
    best: list[int] = []  # for each segment the nearest one to its left whose sum before is smaller, or -1
    for s, e in zip(edge[::2].tolist(), edge[1::2].tolist()):
        s0, before, after = s, float(total[s]), float(total[e])
        while True:
            j = len(out) - 1
            while j >= 0 and out[j][2] >= before:
                j = best[j]
            if j < 0 or out[j][3] >= after:
                out.append([s0, e, before, after])
                best.append(j)
                break
            s0, before = out[j][0], out[j][2]
            del out[j:], best[j:]
    return [(s, e, a - b) for s, e, b, a in out]


@dataclass
class Model:
    """odds: log-odds of the levels' keys; gumbel: decay and log size of the extreme-value law; curve: intercept,
    slopes and means of the logistic curve."""

    odds: dict[str, float] = field(default_factory=dict)
    charge: float = CHARGES[2]
    decay: float = 1.0
    log_size: float = 0.0
    curve: tuple[float, float, float] | None = None
    share: float = 0.0

    def __post_init__(self):
        self.cache: dict[str, float] = {}

    def word(self, w: str) -> float:
        got = self.cache.get(w)
        if got is None:
            got = 0.0
            for k in reversed(levels(w)):
                if k in self.odds:
                    got = self.odds[k]
                    break
            got -= self.charge
            if len(self.cache) >= CACHE_WORDS:
                self.cache.clear()
            self.cache[w] = got
        return got

    def scored(self, text: str | None) -> tuple[int, list[tuple[int, int, float]]]:
        found = tokens(text)
        get = self.cache.get
        scores = [get(w) for w in found]
        if None in scores:
            scores = [x if x is not None else self.word(w) for x, w in zip(scores, found)]
        return len(found), segments(np.array(scores, np.float64)) if found else []

    def log_p(self, best: float, n: int) -> float:
        """log10 of the chance that a clean text of n words has a segment of that sum or better."""
        x = self.log_size + math.log(max(n, 1)) - self.decay * best
        return (x if x < -30 else math.log(-math.expm1(-math.exp(min(x, 30))))) / math.log(10)

    def evidence(self, n: int, found: list[tuple[int, int, float]]) -> float:
        """-log10 of the chance that a clean text has as many segments as good: for each r, segments as good as the
        r-th best come by chance as often as a Poisson law tells; the least likely r counts."""
        most, level = 0.0, self.log_size + math.log(max(n, 1))
        for r, s in enumerate(sorted((s for _, _, s in found), reverse=True), 1):
            expected = math.exp(min(level - self.decay * s, 50.0))
            if expected < r:
                log_p = r * math.log(max(expected, 1e-300)) - expected - math.lgamma(r + 1) - math.log1p(-expected / (r + 1))
                most = max(most, -log_p / math.log(10))
        return min(most, 50.0)

    def probability(self, evidence: float) -> float:
        if self.curve is None:
            return self.share
        a, b, mean = self.curve
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, a + b * (evidence - mean)))))

    def score(self, text: str | None) -> float:
        return self.probability(self.evidence(*self.scored(text)))


def _fit_curve(x: np.ndarray, y: np.ndarray) -> tuple[float, float, float]:
    mean = float(x.mean())
    m, w = np.stack([np.ones_like(x), x - mean], axis=1), np.zeros(2)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(m @ w, -30, 30)))
        grad = m.T @ (p - y) + np.array([0, 0.01]) * w
        hess = (m * (p * (1 - p))[:, None]).T @ m + np.diag([1e-6, 0.01])
        step = np.linalg.solve(hess, grad)
        w -= np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-8:
            break
    return float(w[0]), max(0.0, float(w[1])), mean


def learn(docs: DataFrame, labels: DataFrame, train: Column, key: str = "doc_id", text: str = "text", label: str = "toxic", sample: int = SAMPLE_LABELS) -> Model:
    """Learns from at most `sample` labelled documents for which `train` (over `key` of the labels) holds. A fifth of
    them, by hash, calibrates what the others have taught."""
    few = labels.filter(train & F.col(label).isNotNull() & F.col(key).isNotNull()).groupBy(F.col(key).alias("_key")).agg(F.max(label).cast("int").alias("y"))
    few = few.orderBy(F.xxhash64("_key"), "_key").limit(sample)
    rows = docs.select(F.col(key).alias("_key"), F.col(text).alias("text")).join(F.broadcast(few), "_key").select("text", "y", (F.pmod(F.hash("_key"), F.lit(5)) == 0).alias("aside"))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n: dict[str, list[int]] = {}
            for t, y, aside in zip(*(c.to_pylist() for c in b.columns)):
                if not aside:
                    for k in {k for w in set(tokens(t)) for k in levels(w)} | {""}:
                        n.setdefault(k, [0, 0])[1 - y if y in (0, 1) else 1] += 1
            yield pa.RecordBatch.from_arrays([pa.array(list(n), pa.string()), pa.array([v[0] for v in n.values()], pa.int64()), pa.array([v[1] for v in n.values()], pa.int64())], names=["k", "bad", "good"])

    counts = staged(rows.mapInArrow(counted, "k string, bad long, good long").groupBy("k").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good")))
    got = {r.k: (r.bad, r.good) for r in counts.filter((F.col("bad") >= 2) | (F.col("k") == "")).collect()}
    bad, good = got.pop("", (0, 0))
    if not bad or not good:
        return Model(share=float(bad > 0))
    suspect = {k for k, x in _log_odds(got, bad, good).items() if x > SUSPECT and k[0] != "w"}
    got |= _clean_below(counts, suspect)
    model = Model(odds=_log_odds(got, bad, good), share=bad / (bad + good))
    _calibrate(model, rows)
    return model


def _clean_below(counts: DataFrame, suspect: set[str]) -> dict[str, tuple[int, int]]:
    """Counts of what is hardly ever toxic though one of its prefixes is suspect."""

    def below(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield b.filter(pa.array([any(p in suspect for p in levels(k.partition(":")[2])[:-1]) for k in b.column("k").to_pylist()]))

    rare = counts.filter((F.col("bad") < 2) & (F.col("good") >= 2)).mapInArrow(below, counts.schema)
    return {r.k: (r.bad, r.good) for r in rare.collect()}


def _log_odds(counts: dict[str, tuple[int, int]], bad: int, good: int) -> dict[str, float]:
    base, share, odds = math.log(bad / good), {}, {}
    for k in sorted(counts, key=lambda k: (k[0] == "w", len(k))):
        b, g = counts[k]
        word = k[2:]
        above = next((share[p] for n in reversed(PREFIXES) if (p := f"{n}:{word[:n]}") != k and p in share and n <= len(word)), bad / (bad + good))
        share[k] = (b + STRENGTH * above) / (b + g + STRENGTH)
        odds[k] = max(-MOST_ODDS, min(MOST_ODDS, math.log(share[k] / (1 - share[k])) - base))
    return odds


def _calibrate(model: Model, rows: DataFrame) -> None:
    """Chooses the charge, and fits the extreme-value law to clean texts and the curve to all that were set aside."""

    def told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tried = [dataclasses.replace(model, charge=c) for c in CHARGES]
        for b in batches:
            for y, t in zip(b.column("y").to_pylist(), b.column("text").to_pylist()):
                found = [m.scored(t) for m in tried]
                yield pa.RecordBatch.from_arrays([pa.array([y] * len(found), pa.int32()), pa.array(range(len(found)), pa.int32()), pa.array([n for n, _ in found], pa.int64()), pa.array([[s for _, _, s in f] for _, f in found], pa.list_(pa.float64()))], names=["y", "tried", "n", "sums"])

    seen = rows.filter("aside").mapInArrow(told, "y int, tried int, n long, sums array<double>").collect()
    fits = []
    for i, charge in enumerate(CHARGES):
        own = [r for r in seen if r.tried == i]
        fits.append(_fit(dataclasses.replace(model, charge=charge), own))
    loss, best_fit = min(fits, key=lambda f: f[0], default=(0.0, model))
    for k in ("charge", "decay", "log_size", "curve"):
        setattr(model, k, getattr(best_fit, k))
    model.cache.clear()


def _fit(model: Model, seen: list) -> tuple[float, Model]:
    clean = [(max(r.n, 1), max(r.sums, default=0.0)) for r in seen if not r.y]
    if len(clean) >= 20:
        best = np.array([s for _, s in clean])
        # by quartiles, which a few mislabelled texts don't move
        low, mid, high = np.percentile(best, [25, 50, 75])
        model.decay = min(max(1.5725 / max(high - low, 0.05), 0.3), 4.0)
        model.log_size = float(model.decay * mid - 0.3665 - np.mean([math.log(n) for n, _ in clean]))
    y = np.array([float(bool(r.y)) for r in seen])
    if not 0 < y.sum() < len(y):
        return math.inf, model
    x = np.array([model.evidence(r.n, [(0, 0, s) for s in r.sums]) for r in seen])
    model.curve = _fit_curve(x, y)
    p = np.clip([model.probability(v) for v in x], 1e-6, 1 - 1e-6)
    return float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean()), model


def score(docs: DataFrame, model: Model, text: str = "text", keep: tuple[str, ...] = ("doc_id",), passages: bool = False) -> DataFrame:
    """`keep`, score and on request the significant passages (first and last word, sum, log10 of chance)."""
    kept = list(keep)
    schema = docs.select(*kept).schema.add("score", "double")
    if passages:
        schema = schema.add("passages", PASSAGES)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [model.scored(t.as_py()) for t in b.column(b.num_columns - 1)]
            cols = [*b.columns[: len(kept)], pa.array([model.probability(model.evidence(n, f)) for n, f in found], pa.float64())]
            if passages:
                spans = [[{"first": s, "last": e - 1, "sum": x, "log_p": p} for s, e, x in f if (p := model.log_p(x, n)) < -2] for n, f in found]
                cols.append(pa.array(spans, pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32()), ("sum", pa.float64()), ("log_p", pa.float64())]))))
            yield pa.RecordBatch.from_arrays(cols, names=schema.names)

    return docs.select(*kept, F.col(text).alias("_text")).mapInArrow(each, schema)
