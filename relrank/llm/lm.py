"""Scores of texts by a weighted backoff automaton over words.

The automaton has a state for every word (and for the edge of a text) and the empty state. A state has arcs for the
words that follow it twice or more, and a failure arc to the empty state, weighted by what the discount of its arcs has
left over; an arc weighs its discounted share and its part of what is left over. The empty state has an arc for every
word, weighted by its smoothed share of the corpus (unseen words share one count). A text is read once from left to
right: the state is carried along, arcs or failure arcs are followed, and the log-probabilities are added up.

All counts cover all training documents, and the model grows with them: every word has a state and every pair that
occurs twice an arc. The most frequent, no more than `MOST_WORDS` and `MOST_ARCS`, go to the workers. All others stay in
two tables: words with the weight of their arc and of their state's failure, and pairs with what the arc gains over
failing. They are joined with the rare words and the pairs that the workers could not tell. A bitmap of fixed size tells
the workers most of the pairs that have no arc at all, so that these are not looked up; it changes no result, and saves
less the more pairs there are. What goes to the workers is the same, whatever the corpus; what it leaves out is not lost.

Defined results: null texts are empty and consist of their end alone; without any training text every probability is
1; repeated rows are scored once each; ids may repeat or be null; texts of any length are read whole; words that tie in
count are sent to the workers together or not at all; an empty table gives an empty result; other columns of the input,
whatever their names, are not read.
"""

from __future__ import annotations

import math
import os
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relrank.llm.common import ascii_words, drop_staged, slices, staged

#: Bounds of the words and the pairs that are sent to the workers; the others are joined.
MOST_WORDS, MOST_ARCS = 200_000, 500_000
#: Bits of the workers' bitmap of pairs that have an arc in the table, as a power of two.
BITMAP = 26
#: Occurrences from which on a pair has an arc.
LEAST_PAIRS = 2
DISCOUNT = 0.75
#: A worker passes on its counts when it holds so many words, or so many pairs.
HOLD, HOLD_PAIRS = 600_000, 3_000_000
#: Tokens of the corpus for each range of pairs that is added up at once.
RANGE_TOKENS = 2_000_000
#: Most tasks that the ranges are dealt over.
MOST_TASKS = 100_000
#: Stands for the end of a text, and as a context for its edge; no word is empty.
END = b""
_BITS = 21
#: The five primes of the 64-bit xxHash.
XX = (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5)


def _word_counts(texts: DataFrame) -> DataFrame:
    """w (UTF-8), n over all rows of a frame with the one column `t`."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter[bytes] = Counter()

        def told() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(held.keys(), pa.binary()), pa.array(held.values(), pa.int64())], names=["w", "n"])
            held.clear()
            return out

        for b in slices(batches):
            for t in b.column(0):
                held.update(ascii_words(t.as_py()))
            held[END] += b.num_rows
            if len(held) >= HOLD:
                yield told()
        if held:
            yield told()

    return texts.mapInArrow(each, "w binary, n long").groupBy("w").agg(F.sum("n").alias("n"))


def _pair_counts(texts: DataFrame, ids: dict[bytes, int], tokens: int) -> DataFrame:
    """v, w (ids, or names of rare words), n of all pairs of words that occur `LEAST_PAIRS` times. Each task sorts the
    pairs it has seen by their keys' hash and hands them on in ranges of it, one row of packed numbers for each; whoever
    gets a range adds up. There are as many ranges as keep one within a worker, whatever the corpus."""
    parts = max(1, -(-tokens // RANGE_TOKENS))
    edges = (np.arange(1, parts, dtype=np.float64) * (2.0**64 / parts)).astype(np.uint64)

    def summed(v: np.ndarray, w: np.ndarray, n: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        k = pair_keys(v, w).view(np.uint64)
        order = np.argsort(k)
        k = k[order]
        first = np.flatnonzero(np.concatenate(([True], k[1:] != k[:-1])))
        count = np.diff(np.append(first, len(k))) if n is None else np.add.reduceat(n[order], first)
        return k[first], v[order[first]], w[order[first]], count

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []

        def told() -> Iterator[pa.RecordBatch]:
            k, v, w, n = summed(np.concatenate([x[:-1] for x in held]), np.concatenate([x[1:] for x in held]), None)
            held.clear()
            cuts = [0, *np.searchsorted(k, edges).tolist(), len(k)]
            for p, (i, j) in enumerate(zip(cuts, cuts[1:])):
                if i < j:
                    yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), *(pa.array([x[i:j].tobytes()], pa.binary()) for x in (v, w, n.astype(np.int32)))], names=["p", "v", "w", "n"])

        for b in slices(batches):
            held.append(numbered(b.column(0), ids)[0])
            if sum(map(len, held)) >= HOLD_PAIRS:
                yield from told()
        if held:
            yield from told()

    def total(t: pa.Table) -> pa.Table:
        column = lambda name, kind: np.concatenate([np.frombuffer(x, kind) for x in t[name].to_pylist()])
        _, v, w, n = summed(column("v", np.int64), column("w", np.int64), column("n", np.int32).astype(np.int64))
        more = n >= LEAST_PAIRS
        return pa.table({"v": v[more], "w": w[more], "n": n[more]})

    return texts.mapInArrow(each, "p int, v binary, w binary, n binary").repartition(min(parts, MOST_TASKS), "p").groupBy("p").applyInArrow(total, "v long, w long, n long")


def _name(word: bytes) -> int:
    """A negative number that stands for a word without an id on the workers; _name_col() is its Column."""
    return (xxhash.xxh64_intdigest(word, 42) | 1 << 63) - (1 << 64)


def _name_col(word: Column) -> Column:
    return F.xxhash64(word).bitwiseOR(F.lit(-(1 << 63)))


def pair_keys(v: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Spark's xxhash64(v, w) of two arrays of longs."""
    one, two, three, four, five = (np.uint64(int(x)) for x in XX)
    turned = lambda x, r: x << np.uint64(r) | x >> np.uint64(64 - r)
    h = np.full(len(v), 42, np.uint64)
    with np.errstate(over="ignore"):
        for x in (v, w):
            h = h + five + np.uint64(8)
            h ^= turned(x.astype(np.uint64) * two, 31) * one
            h = turned(h, 27) * one + four
            h = (h ^ h >> np.uint64(33)) * two
            h = (h ^ h >> np.uint64(29)) * three
            h ^= h >> np.uint64(32)
    return h.astype(np.int64)


def numbered(texts: pa.Array, ids: dict[bytes, int]) -> tuple[np.ndarray, np.ndarray]:
    """The words of many texts, one after the other, each text closed by its end, as ids or names of words without an
    id; an end stands before the first, so that each number's context is the one before. And the texts' tokens."""
    words, sizes = [END], np.empty(len(texts), np.int64)
    for i, t in enumerate(texts):
        own = ascii_words(t.as_py())
        sizes[i] = len(own) + 1
        words += own
        words.append(END)
    out = np.array(list(map(ids.get, words, repeat(-1))), np.int64)
    rare = np.flatnonzero(out < 0)
    out[rare] = [_name(words[i]) for i in rare.tolist()]
    return out, sizes


@dataclass
class Automaton:
    """ids, log10 weights and failure weights (`leave`) of the frequent words; log10 weights of arcs by key; what the
    base needs; `known` is the bitmap of the table's pairs (none: all may be there)."""

    ids: dict[bytes, int]
    word: np.ndarray
    leave: np.ndarray
    keys: np.ndarray
    arc: np.ndarray
    tokens: int
    distinct: int
    known: np.ndarray | None = None

    @classmethod
    def of(cls, words: list[tuple[bytes, int]], spent: np.ndarray, keys: np.ndarray, counts: np.ndarray, tokens: int, distinct: int) -> Automaton:
        """`spent`: of each word, the discounted counts of all its arcs, those of the table as well."""
        own = np.array([n for _, n in words], np.float64)
        word, leave = (own + 1) / (tokens + distinct + 1), 1 - spent / np.maximum(own, 1)
        order = np.argsort(keys)
        keys, counts = keys[order], counts[order].astype(np.float64)
        left, right = keys >> _BITS, keys & ((1 << _BITS) - 1)
        arc = np.log10((counts - DISCOUNT) / own[left] + leave[left] * word[right]) if len(keys) else np.empty(0)
        return cls({w: i for i, (w, _) in enumerate(words)}, np.log10(word), np.log10(leave), keys, arc, tokens, distinct)

    @property
    def unseen(self) -> float:
        return -math.log10(self.tokens + self.distinct + 1)

    def read(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, tuple[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]:
        """Of each text: its tokens, how many of them are frequent, the base's and the model's log10 weights as far as
        frequent words go; with the number of each text's before them, the names of the other words, whose weights are
        still to be added, and the keys of the pairs that have no arc here but may have one in the table."""
        x, sizes = numbered(texts, self.ids)
        starts = np.cumsum(sizes) - sizes
        state, token = x[:-1], x[1:]
        known = token >= 0
        k = np.where((state >= 0) & known, state << _BITS | token, -1)
        at = np.searchsorted(self.keys, k)
        at[at == len(self.keys)] = 0
        arc = self.keys[at] == k if len(self.keys) else np.zeros(len(k), bool)
        own = np.zeros(len(k))
        own[known] = self.word[token[known]]
        model = own.copy()
        fails = ~arc & (state >= 0)
        model[fails] += self.leave[state[fails]]
        model[arc] = self.arc[at[arc]]
        open_ = np.flatnonzero(~arc)
        pairs = pair_keys(state[open_], token[open_])
        if self.known is not None:
            u = pairs.view(np.uint64)
            there = self.known[(u >> np.uint64(6)) & np.uint64(len(self.known) - 1)] >> (u & np.uint64(63)) & np.uint64(1) == 1
            open_, pairs = open_[there], pairs[there]
        per = lambda mask: np.add.reduceat(mask, starts) if len(starts) else np.empty(0, np.int64)
        looked = np.zeros(len(k), np.int64)
        looked[open_] = 1
        return sizes, per(known.astype(np.int64)), per(own), per(model), (per((~known).astype(np.int64)), token[~known]), (per(looked), pairs)


def _least(df: DataFrame, most: int) -> int:
    """The least count n from which on no more than `most` rows are left: by how many rows have each count, without a
    sort. Counts beyond a million are told apart by their first six binary digits alone."""
    n = F.col("n")
    step = F.greatest(F.lit(1).cast("long"), F.pow(F.lit(2.0), F.floor(F.log2(n.cast("double"))) - 5).cast("long"))
    floor = F.when(n > 1_000_000, n - n % step).otherwise(n).alias("n")
    total, least = 0, None
    for r in df.groupBy(floor).agg(F.count("*").alias("rows")).orderBy(F.desc("n")).toLocalIterator():
        total += r.rows
        if total > most:
            break
        least = r.n
    return least if least is not None else 1 << 62


def _bitmap(keys: DataFrame) -> np.ndarray:
    """The bits of the keys `k`: 2 ** BITMAP in words of 64, made where the keys are."""
    place = F.shiftrightunsigned("k", 6).bitwiseAND(F.lit((1 << (BITMAP - 6)) - 1))
    bit = F.expr("shiftleft(1L, cast(k & 63 as int))")
    words = keys.select(place.alias("i"), bit.alias("b")).groupBy("i").agg(F.bit_or("b").alias("b")).toArrow()
    out = np.zeros(1 << (BITMAP - 6), np.uint64)
    out[words["i"].to_numpy()] = words["b"].to_numpy().astype(np.uint64)
    return out


@dataclass
class Model:
    """`counts` has id (name), n and leave (failure weight) of rare words, `gains` for the key k of each pair beyond the
    automaton's what its arc adds to failing and taking the word's own weight."""

    automaton: Automaton
    counts: DataFrame
    gains: DataFrame


def learn(docs: DataFrame, train: Column, text: str = "text", most_words: int | None = None, most_arcs: int | None = None) -> Model:
    """Counts the words and pairs of the documents for which `train` holds."""
    most_words, most_arcs = MOST_WORDS if most_words is None else most_words, MOST_ARCS if most_arcs is None else most_arcs
    spark = docs.sparkSession
    texts = docs.filter(train).select(F.col(text).alias("t"))
    counts = staged(_word_counts(texts))
    n, v = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    least_word = _least(counts, most_words)
    got = counts.filter(F.col("n") >= least_word).select("w", "n").toArrow().to_pydict()
    words = sorted(zip(got["w"], got["n"]), key=lambda x: (-x[1], x[0]))
    pairs = staged(_pair_counts(texts, {w: i for i, (w, _) in enumerate(words)}, n))
    sums = staged(pairs.groupBy("v").agg(F.sum(F.col("n") - DISCOUNT).alias("spent")))
    of, spent = sums.filter(F.col("v") >= 0).toArrow(), np.zeros(len(words))
    spent[of["v"].to_numpy()] = of["spent"].to_numpy()
    both = (F.col("v") >= 0) & (F.col("w") >= 0)
    frequent = both & (F.col("n") >= _least(pairs.filter(both), most_arcs))
    arcs = pairs.filter(frequent).select(F.shiftleft("v", _BITS).bitwiseOR(F.col("w")).alias("k"), "n").toArrow()
    a = Automaton.of(words, spent, arcs["k"].to_numpy(), arcs["n"].to_numpy(), n, v)

    # frequent words come by broadcast, rare ones, with few pairs each, by a join; share and leave are no logarithms here
    share = ((F.col("own") + 1) / F.lit(float(n + v + 1))).alias("share")
    leave = (1 - F.coalesce("spent", F.lit(0.0)) / F.col("own")).alias("leave")
    rare = counts.filter(F.col("n") < least_word).select(_name_col(F.col("w")).alias("id"), F.col("n").alias("own"))
    rare = staged(rare.join(sums.filter(F.col("v") < 0).withColumnRenamed("v", "id"), "id", "left").select("id", "own", share, leave))
    states = spark.createDataFrame(pa.table({"id": pa.array(np.arange(len(words))), "own": pa.array([c for _, c in words], pa.int64()), "spent": pa.array(spent)})).select("id", "own", share, leave)

    def with_word(df: DataFrame, side: str, columns: list[str]) -> DataFrame:
        own = lambda t: t.select(F.col("id").alias(side), *columns)
        return df.filter(F.col(side) >= 0).join(F.broadcast(own(states)), side).unionByName(df.filter(F.col(side) < 0).join(own(rare), side))

    left = with_word(with_word(pairs.filter(~frequent), "v", ["own", "leave"]), "w", ["share"])
    failing = F.col("leave") * F.col("share")
    gains = staged(left.select(F.xxhash64("v", "w").alias("k"), F.log10(1 + (F.col("n") - DISCOUNT) / F.col("own") / failing).alias("gain")))
    a.known = _bitmap(gains)
    for done in (counts, pairs, sums):
        drop_staged(done)
    return Model(a, rare.select("id", F.col("own").alias("n"), F.log10("leave").alias("leave")), gains)


def score(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key, n_tokens, n_known, train_tokens, base_score and score of every row."""
    a, n_total = model.automaton, model.automaton.tokens + model.automaton.distinct + 1
    longs = T.ArrayType(T.LongType())
    schema = T.StructType([docs.schema[key], T.StructField("rid", T.LongType()), T.StructField("n_tokens", T.LongType()), T.StructField("known", T.LongType()), T.StructField("base", T.DoubleType()), T.StructField("model", T.DoubleType()), T.StructField("rare", longs), T.StructField("pairs", longs)])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begin = int.from_bytes(os.urandom(7), "little")  # names rows that share an id apart; it is written only once
        for b in slices(batches):
            sizes, known, own, whole, *lists = a.read(b.column(1))
            rid = np.arange(begin, begin + b.num_rows)
            begin += b.num_rows
            lists = [pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(n))).astype(np.int32)), pa.array(x)) for n, x in lists]
            yield pa.RecordBatch.from_arrays([b.column(0), *map(pa.array, (rid, sizes, known, own, whole)), *lists], names=schema.names)

    made = staged(docs.select(key, text).mapInArrow(each, schema))
    rare = made.select("rid", F.explode("rare").alias("id"))
    base = F.log10((F.coalesce("n", F.lit(0)) + 1) / F.lit(float(n_total)))
    # a rare word is the context of the next token as often as it is a token itself
    words = rare.join(model.counts, "id", "left").select("rid", F.col("n").isNotNull().cast("long").alias("known"), base.alias("base"), (base + F.coalesce("leave", F.lit(0.0))).alias("model"))
    pairs = made.select("rid", F.explode("pairs").alias("k")).join(model.gains, "k").select("rid", F.col("gain").alias("model"))
    parts = words.unionByName(pairs, allowMissingColumns=True).withColumns({key: F.lit(None).cast(docs.schema[key].dataType), "n_tokens": F.lit(None).cast("long")})
    rows = made.select(key, "rid", "n_tokens", "known", "base", "model").unionByName(parts)
    out = rows.groupBy("rid").agg(F.max(key).alias(key), F.max("n_tokens").alias("n_tokens"), F.sum("known").alias("n_known"), F.sum("base").alias("base_score"), F.sum("model").alias("score"))
    return out.select(key, "n_tokens", "n_known", F.lit(a.tokens).cast("long").alias("train_tokens"), "base_score", "score")
