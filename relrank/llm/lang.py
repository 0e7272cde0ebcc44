"""Language identification by rank-order profiles of letter n-grams.

A profile is the list of the most frequent n-grams (n from 1 to 3, of lower-cased letters, words padded by a blank) by
falling frequency. A text gets the language whose profile is nearest by out-of-place distance: the sum over the text's
own most frequent n-grams of how far their ranks are apart, with the longest distance for those the profile lacks.

Defined results: null texts and texts without a letter are `und` with score 0; so is everything if nothing was
learned, as from an empty table. Equal counts rank by the n-gram's key, equal distances go to the language that sorts
first. Rows without a language or an id are not learned from; rows that share an id are drawn together and each count;
texts of any length are read whole; other columns of the input, whatever their names, are not read. The score is the
nearest language's share of closeness against the second.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Size of the sample that profiles are learned from: about so many documents of each language, by the hash of their id.
SAMPLE_PER_LANGUAGE = 4000
PROFILE = 400
TEXT_PROFILE = 300


@functools.lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """For every code point its lower-case letter, or the blank if it is no letter."""
    out = np.full(0x110000, 32, np.uint32)
    for c in range(0x110000):
        if (ch := chr(c)).isalpha():
            low = ch.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def ngrams(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the n-grams of a text and their counts; three code points of 21 bits make a key."""
    empty = np.empty(0, np.uint64), np.empty(0, np.int64)
    if not text:
        return empty
    codes = _letters()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]
    codes = np.concatenate(([32], codes, [32])).astype(np.uint64)
    blank = codes == 32
    keep = ~(blank & np.concatenate(([False], blank[:-1])))
    codes, blank = codes[keep], blank[keep]
    if len(codes) < 3:
        return empty
    b = np.uint64(21)
    two = codes[:-1] << b | codes[1:]
    three = two[:-1] << b | codes[2:]
    return np.unique(np.concatenate((codes[~blank], two, three[~blank[1:-1]])), return_counts=True)


def _ranked(keys: np.ndarray, counts: np.ndarray, top: int) -> np.ndarray:
    """The keys of the most frequent n-grams by falling count."""
    if len(keys) > 4 * top:
        least = np.partition(counts, len(counts) - top)[len(counts) - top]
        keys, counts = keys[counts >= least], counts[counts >= least]
    return keys[np.argsort(-counts, kind="stable")[:top]]


@dataclass
class Profiles:
    """languages in order; all their n-grams sorted; rank[g, l] of n-gram g in language l, `missing` if it isn't there."""

    languages: list[str]
    keys: np.ndarray
    rank: np.ndarray
    missing: int

    @classmethod
    def of(cls, ranked: dict[str, list[int]], missing: int = PROFILE) -> Profiles:
        languages = sorted(ranked)
        keys = np.unique(np.array([k for x in ranked.values() for k in x], np.uint64))
        rank = np.full((len(keys) + 1, max(1, len(languages))), missing, np.int32)
        for j, name in enumerate(languages):
            rank[np.searchsorted(keys, np.array(ranked[name], np.uint64)), j] = np.arange(len(ranked[name]))
        return cls(languages, keys, rank, missing)

    def nearest(self, text: str | None) -> tuple[str, float]:
        own = _ranked(*ngrams(text), TEXT_PROFILE)
        if not len(own) or not self.languages:
            return "und", 0.0
        at = np.searchsorted(self.keys, own)
        at[at == len(self.keys)] = 0
        at = np.where(self.keys[at] == own, at, len(self.keys))
        there = self.rank[at]
        away = np.where(there == self.missing, self.missing, np.abs(there - np.arange(len(own), dtype=np.int32)[:, None])).sum(axis=0)
        near = 1 - away / (self.missing * len(own))
        best = int(np.argmax(near))
        if len(near) == 1:
            return self.languages[best], float(min(max(near[best], 0.0), 1.0))
        second = float(np.partition(near, -2)[-2])
        return self.languages[best], float(near[best] / (near[best] + second)) if near[best] > 0 else 0.0


def learn(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", per_language: int = SAMPLE_PER_LANGUAGE, top: int = PROFILE) -> Profiles:
    """Profiles of the languages of `docs`, from about `per_language` documents each: those whose id's hash is below a
    share that follows from the language's number of documents. No rows are ranked or moved for the sample."""
    known = docs.filter(F.col(lang).isNotNull() & F.col(key).isNotNull())
    sizes = known.groupBy(F.col(lang).alias("lang")).agg(F.count("*").alias("n")).collect()
    if not sizes:
        return Profiles.of({}, top)
    share = F.create_map(*[x for r in sizes for x in (F.lit(r.lang), F.lit(min(1.0, per_language / r.n)))])
    drawn = F.pmod(F.xxhash64(F.col(key), F.lit(5)), F.lit(1 << 30)) / float(1 << 30)
    sample = known.filter(drawn < F.element_at(share, F.col(lang))).select(F.col(text).alias("text"), F.col(lang).alias("lang"))

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            of: dict[str, list] = {}
            for t, name in zip(b.column("text").to_pylist(), b.column("lang").to_pylist()):
                of.setdefault(name, []).append(ngrams(t))
            for name, found in of.items():
                keys, at = np.unique(np.concatenate([k for k, _ in found]), return_inverse=True)
                n = np.bincount(at, np.concatenate([c for _, c in found]), len(keys)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(keys), pa.string()), pa.array(keys.astype(np.int64)), pa.array(n)], names=["lang", "gram", "n"])

    counts = sample.mapInArrow(counted, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    first = counts.withColumn("r", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))).filter(F.col("r") <= top)
    ranked: dict[str, list[int]] = {}
    for row in sorted(first.select("lang", "r", "gram").collect()):
        ranked.setdefault(row.lang, []).append(row.gram)
    return Profiles.of(ranked, top)


def identify(docs: DataFrame, profiles: Profiles, text: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep`, lang_pred and score for every row."""
    kept = list(keep)
    schema = docs.select(*kept).schema.add("lang_pred", "string").add("score", "double")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [profiles.nearest(t.as_py()) for t in b.column(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(kept)], pa.array([x for x, _ in found], pa.string()), pa.array([s for _, s in found], pa.float64())], names=[*kept, "lang_pred", "score"])

    return docs.select(*kept, F.col(text).alias("_text")).mapInArrow(each, schema)
