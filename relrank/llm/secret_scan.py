"""Secrets in texts: three base patterns, and formats inferred from the credentials that they label.

For each kind of credential a prefix tree of its examples is folded into a probabilistic automaton. Two states may
become one if their frequencies of ending and of every symbol, those of the states that the same symbols lead to, and
their distributions of how many symbols are still to come differ by less than a Hoeffding bound: by the last, states of
formats of a fixed length stay apart though the same symbols follow them. Where a test on few examples has no power, a
state joins the one whose distribution of what is to come is nearest, and none that is farther than `FARTHEST`. Symbols
are classes of characters. Every run of credential characters is then scored by the log-likelihood of the best format
against an automaton of ordinary runs; those that end as the format does and win by `LEAST_GAIN` are added as spans of the kind `format`, unless
they overlap a base span.

Defined results: null is an empty text without spans; texts of any length are read whole; positions are code points, ends
exclusive; spans are ordered by start, then by kind as listed in KINDS; of formats that win alike it doesn't matter which;
repeated rows get equal spans and teach once; without any labelled credential, as in an empty table, nothing is added to
the base spans; other columns of the input, whatever their names, are not read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

KINDS = ("assign", "access", "hex", "format")
#: The base patterns, and the least length of what they must match.
ASSIGN = re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile("AKIA[A-Z0-9]+")
HEX = re.compile("[0-9a-f]{24,}")
ASSIGN_LEAST, ACCESS_LEAST = 6, 20

FOUND = T.ArrayType(T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())]))
RUN = re.compile("[A-Za-z0-9+/_.=-]{6,}")
#: Bounds of the sample of documents and of credentials (each kind) that the automata are inferred from.
SAMPLE_DOCUMENTS = 20_000
SAMPLE_CREDENTIALS = 2_000
LEAST_GAIN = 12.0
#: How far the distributions of what is to come may be apart, as the greatest difference of their sums, in any merge.
FARTHEST = 0.5
#: Symbols that may be met: the letters' and digits' classes and the six other characters, and the end.
SYMBOLS = 11
CACHE_RUNS = 200_000


def base_spans(text: str | None) -> list[tuple[int, str, int]]:
    """(start, kind, end) of the base patterns' matches."""
    if not text:
        return []
    out = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(1) - m.start(1) >= ASSIGN_LEAST] if ":" in text or "=" in text else []
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= ACCESS_LEAST]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    return [(s, KINDS[k], e) for s, k, e in sorted(out)]


_CLASSES = {ord(c): k for k, chars in (("d", "0123456789"), ("a", "abcdef"), ("l", "ghijklmnopqrstuvwxyz"), ("U", "ABCDEFGHIJKLMNOPQRSTUVWXYZ")) for c in chars}


def symbols(run: str) -> str:
    """The classes of a run's characters: d digit, a for a-f, l other small letter, U capital; the rest as they are."""
    return run.translate(_CLASSES)


def runs_of(text: str | None) -> list[tuple[int, int]]:
    return [m.span() for m in RUN.finditer(text)] if text else []


@dataclass
class Automaton:
    """State by state: how often it was reached, how often a run ended there, by symbol the next state and count, and
    how many symbols were still to come, by how often."""

    reached: list[int] = field(default_factory=lambda: [0])
    ended: list[int] = field(default_factory=lambda: [0])
    arcs: list[dict[str, list[int]]] = field(default_factory=lambda: [{}])
    ahead: list[Counter] = field(default_factory=lambda: [Counter()])

    @classmethod
    def tree(cls, examples: list[str]) -> Automaton:
        t = cls()
        for x in examples:
            at = 0
            t.reached[0] += 1
            t.ahead[0][len(x)] += 1
            for i, c in enumerate(x, 1):
                arc = t.arcs[at].get(c)
                if arc is None:
                    arc = t.arcs[at][c] = [len(t.arcs), 0]
                    t.reached.append(0), t.ended.append(0), t.arcs.append({}), t.ahead.append(Counter())
                arc[1] += 1
                at = arc[0]
                t.reached[at] += 1
                t.ahead[at][len(x) - i] += 1
            t.ended[at] += 1
        return t

    @classmethod
    def inferred(cls, examples: list[str], alpha: float = 0.05, least: int = 20) -> Automaton:
        """Folds the prefix tree from its root outwards: each state next to those that stand joins the compatible one
        that is nearest to it in what is to come, or stands itself."""
        t = cls.tree(examples)
        bound = math.sqrt(0.5 * math.log(2 / alpha))

        def limit(n: int, m: int) -> float:
            return bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))

        def differ(f1: int, n1: int, f2: int, n2: int) -> bool:
            return bool(n1 and n2) and abs(f1 / n1 - f2 / n2) > limit(n1, n2)

        def apart(p: int, q: int) -> float:
            """The greatest difference of the shares of runs that end within so many symbols."""
            n, m, a, b, most = t.reached[p], t.reached[q], 0, 0, 0.0
            for k in sorted(t.ahead[p].keys() | t.ahead[q].keys()):
                a, b = a + t.ahead[p][k], b + t.ahead[q][k]
                most = max(most, abs(a / n - b / m))
            return most

        def distance(a: int, b: int) -> float | None:
            """How far what is to come is apart; none if the states may not become one."""
            far = apart(a, b)
            if far > FARTHEST or far > limit(t.reached[a], t.reached[b]):
                return None
            todo = [(a, b)]
            while todo:
                p, q = todo.pop()
                n, m = t.reached[p], t.reached[q]
                if differ(t.ended[p], n, t.ended[q], m) or (p, q) != (a, b) and apart(p, q) > limit(n, m):
                    return None
                for c in t.arcs[p].keys() | t.arcs[q].keys():
                    x, y = t.arcs[p].get(c), t.arcs[q].get(c)
                    if differ(x[1] if x else 0, n, y[1] if y else 0, m):
                        return None
                    if x and y and x[0] != y[0] and min(t.reached[x[0]], t.reached[y[0]]) >= least:
                        todo.append((x[0], y[0]))
            return far

        def fold(a: int, b: int) -> None:
            todo = [(a, b)]
            while todo:
                p, q = todo.pop()
                t.reached[p] += t.reached[q]
                t.ended[p] += t.ended[q]
                t.ahead[p].update(t.ahead[q])
                for c, (to, n) in t.arcs[q].items():
                    own = t.arcs[p].get(c)
                    if own is None:
                        t.arcs[p][c] = [to, n]
                    else:
                        own[1] += n
                        if own[0] != to:
                            todo.append((own[0], to))

        red, blue = [0], {arc[0]: (0, c) for c, arc in t.arcs[0].items()}
        while blue:
            b = min(blue, key=lambda s: (-t.reached[s], s))
            parent, c = blue.pop(b)
            into = min(((d, r) for r in red if (d := distance(r, b)) is not None), default=None)
            if into is None:
                red.append(b)
            else:
                t.arcs[parent][c][0] = into[1]
                fold(into[1], b)
            reds = set(red)
            blue = {arc[0]: (r, c) for r in red for c, arc in t.arcs[r].items() if arc[0] not in reds}
        return t._compact(red)

    def _compact(self, states: list[int]) -> Automaton:
        place = {s: i for i, s in enumerate(states)}
        return Automaton([self.reached[s] for s in states], [self.ended[s] for s in states], [{c: [place[to], n] for c, (to, n) in self.arcs[s].items()} for s in states], [self.ahead[s] for s in states])

    def log_likelihood(self, text: str, whole: bool = False) -> float:
        """log of the probability of a string of symbols; what a state hasn't seen has one virtual count together, and
        leads to a state of its own where all goes on alike. With `whole`, strings that end where none has ended are
        impossible: a format's length is part of it."""
        at, total = 0, 0.0
        for c in text:
            if at < 0:
                total -= math.log(SYMBOLS)
                continue
            arc, n = self.arcs[at].get(c), self.reached[at] + 1
            total += math.log(((arc[1] if arc else 0) + 1 / SYMBOLS) / n)
            at = arc[0] if arc else -1
        if whole and (at < 0 or not self.ended[at]):
            return -math.inf
        return total + (math.log((self.ended[at] + 1 / SYMBOLS) / (self.reached[at] + 1)) if at >= 0 else -math.log(SYMBOLS))


@dataclass
class Formats:
    """One automaton for each kind of credential, and that of ordinary runs."""

    kinds: dict[str, Automaton]
    ordinary: Automaton | None

    def __post_init__(self):
        self.cache: dict[str, float] = {}

    def gain(self, run: str) -> float:
        """log-likelihood of the best format less that of an ordinary run."""
        if not self.kinds or self.ordinary is None:
            return -math.inf
        s = run.translate(_CLASSES)
        got = self.cache.get(s)
        if got is None:
            if len(self.cache) >= CACHE_RUNS:
                self.cache.clear()
            got = self.cache[s] = max(a.log_likelihood(s, True) for a in self.kinds.values()) - self.ordinary.log_likelihood(s)
        return got

    def spans(self, text: str | None) -> list[tuple[int, str, int]]:
        """Base spans and the runs that look like credentials, in order."""
        base = base_spans(text)
        if not text or not self.kinds:
            return base
        more = []
        for m in RUN.finditer(text):
            run = m[0].rstrip(".=-")
            s, e = m.start(), m.start() + len(run)
            if run and self.gain(run) >= LEAST_GAIN and not any(b < e and f > s for b, _, f in base):
                more.append((s, "format", e))
        return sorted(base + more, key=lambda x: (x[0], KINDS.index(x[1])))


def credential_of(kind: str, matched: str) -> str:
    """The credential within a base match."""
    return ASSIGN.match(matched)[1] if kind == "assign" else matched


def infer(docs: DataFrame, key: str = "doc_id", text: str = "text", documents: int = SAMPLE_DOCUMENTS, credentials: int = SAMPLE_CREDENTIALS) -> Formats:
    """Formats of the credentials in a sample of at most `documents` documents, by the hash of their id."""
    ids = docs.select(F.col(key).alias("_key")).filter(F.col("_key").isNotNull()).orderBy(F.xxhash64("_key"), "_key").limit(documents).distinct()
    sample = docs.select(F.col(key).alias("_key"), F.col(text).alias("text")).join(F.broadcast(ids), "_key", "left_semi").select("text")

    def labelled(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen: dict[tuple[str, str], None] = {}
            for t in b.column("text").to_pylist():
                base = base_spans(t)
                for s, k, e in base:
                    seen[k, credential_of(k, t[s:e])] = None
                for s, e in runs_of(t):
                    if not any(a < e and f > s for a, _, f in base):
                        seen["ordinary", t[s:e].rstrip(".=-")] = None
            yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in seen], pa.string()), pa.array([x for _, x in seen], pa.string())], names=["kind", "run"])

    rows = sample.mapInArrow(labelled, "kind string, run string").distinct()
    found: dict[str, list[str]] = {}
    for k in (*KINDS[:3], "ordinary"):
        got = rows.filter(F.col("kind") == k).orderBy(F.xxhash64("run"), "run").limit(credentials).collect()
        if got:
            found[k] = [r.run for r in got]
    ordinary = found.pop("ordinary", [])
    return Formats({k: Automaton.inferred([symbols(x) for x in v]) for k, v in found.items()}, Automaton.inferred([symbols(x) for x in ordinary]) if ordinary else None)


def joined(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{k}:{s}:{e}" for s, k, e in spans)


def scan(docs: DataFrame, formats: Formats, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep` and the spans of every row: array of kind, start, end."""
    kept = list(keep)
    schema = docs.select(*kept).schema.add("found", FOUND)
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("end", pa.int32())]))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [[{"kind": k, "start": s, "end": e} for s, k, e in formats.spans(t.as_py())] for t in b.column(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(kept)], pa.array(found, kind)], names=[*kept, "found"])

    return docs.select(*kept, F.col(text).alias("_text")).mapInArrow(each, schema)


def digests(scanned: DataFrame) -> DataFrame:
    """Counts of the base kinds, base_sha256 and spans from what scan() returns."""
    line = lambda a: F.concat_ws(",", F.transform(a, lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))))
    base = F.filter("found", lambda x: x["kind"] != "format")
    count = lambda k: F.size(F.filter("found", lambda x: x["kind"] == k)).cast("long")
    counts = {f"n_{k}": count(k) for k in KINDS[:3]}
    return scanned.withColumns({**counts, "base_sha256": F.sha2(line(base), 256), "spans": line(F.col("found"))}).drop("found")


def digest_of(spans: list[tuple[int, str, int]]) -> str:
    return hashlib.sha256(joined([x for x in spans if x[1] != "format"]).encode()).hexdigest()
