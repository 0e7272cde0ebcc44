"""Benchmark passages in documents, found by latent semantic retrieval and checked word by word.

Documents are cut into passages of `PASSAGE` words. Over the terms of the benchmark, the passages' TF-IDF matrix gets a
randomised SVD: every worker multiplies its rows with a random matrix and with themselves, the small products are
summed, and the latent directions and their weights follow from an orthogonal basis of the sum. Directions count alike
(common wording would drown the rest), and terms of more than `COMMON` of the passages not at all, unless an item keeps
less than `LIGHT` of its weight then: its terms keep theirs, and it is also looked for wherever enough of its words
stand close together.

Windows of two and of four passages and the benchmark's items are compared there by their cosine, items longer than a
window also stretch by stretch. What comes near and shares enough of the stretch's weight is checked on the whole item's
words, and so is, lest words of more weight around it hide a copy, what has `RUN` words of an item in a row: an item is found in a stretch of text if their longest common subsequence covers `COPY` of the item, or
`PARAPHRASE` of it and most of its answer, that is of the item's rarest words.

The benchmark is small beside the documents: its items, terms and latent vectors go to every worker, and its size is
checked against `MOST_ITEMS` and `MOST_WORDS`; a larger one is searched in blocks.

Defined results: null and empty texts and items have no words and match nothing; items of less than `LEAST_WORDS` words
are only found as exact runs of words, by their hashes; texts and items of any length are compared whole; equal items are
all reported; repeated rows get the same result; an empty benchmark leaves every document clean, and an empty table gives
an empty result; a column `items` of the input is replaced in find() and kept by keep_clean(), other columns stay.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relrank.llm.common import slices

PASSAGE = 12
LATENT = 96
NEAR = 0.5
SHARED = 0.3
COMMON = 0.01
#: Share of an item's weight that its terms must keep without the common ones.
LIGHT = 0.3
COPY, PARAPHRASE, ANSWER = 0.75, 0.55, 0.7
LEAST_WORDS = 8
#: Words in a row that make a stretch a candidate whatever its cosine.
RUN = 5
#: Bounds of a block of the benchmark: items, and words, if no single item is longer.
MOST_ITEMS, MOST_WORDS = 2_000, 200_000
#: Bytes of text that are cut into words at a time, if no single document is longer.
BLOCK = 1 << 20
#: ASCII punctuation and white space part words; small letters stand for capitals.
_MAP = np.array([c if c >= 128 or chr(c).isdigit() or chr(c).islower() else c + 32 if chr(c).isupper() else 0 for c in range(256)], np.uint8)
#: Words of the longest window; a longer item also stands in the latent space by stretches of so many.
LONGEST = 4 * PASSAGE
#: Rows of the latent matrix that windows are compared with at a time, and words that are multiplied with it.
_ROWS, _WORDS = 4096, 8192
_BASE = 0x9E3779B97F4A7C15
_powers: list[np.ndarray] = []


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The powers of an odd number and of its inverse modulo 2^64."""
    if not _powers or len(_powers[0]) < n:
        _powers.clear()
        for b in (_BASE, pow(_BASE, -1, 1 << 64)):
            x = np.full(n, b, np.uint64)
            x[0] = 1
            _powers.append(np.multiply.accumulate(x))
    return _powers[0][:n], _powers[1][:n]


def _cut(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of texts that stand one after the other, and how many words each text has."""
    x = _MAP[data]
    if len(x) > 1:  # capitals of Latin-1
        x[1:][(data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97)] += 32
    inside = x != 0
    edge = np.zeros(len(x) + 1, bool)
    edge[offsets] = True
    start = inside.copy()
    start[1:] &= ~inside[:-1] | edge[1:-1]
    end = inside.copy()
    end[:-1] &= ~inside[1:] | edge[1:-1]
    first, last = np.flatnonzero(start), np.flatnonzero(end) + 1
    power, inverse = _power(len(x) + 1)
    total = np.zeros(len(x) + 1, np.uint64)
    np.cumsum(x * power[:-1], out=total[1:])
    h = (total[last] - total[first]) * inverse[first]
    h ^= h >> np.uint64(29)
    return h * np.uint64(0xBF58476D1CE4E5B9), np.diff(np.searchsorted(first, offsets))


def word_hashes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all texts, and where each text begins, with the end as the last."""
    _, offset_buffer, values = texts.buffers()
    kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    offsets = np.frombuffer(offset_buffer, kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(values, np.uint8) if values is not None else np.empty(0, np.uint8)
    hashes, counts, i = [], [], 0
    while i < len(texts):
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + BLOCK, "right")) - 1)
        h, n = _cut(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
        hashes.append(h)
        counts.append(n)
        i = j
    return np.concatenate([np.empty(0, np.uint64), *hashes]), np.concatenate(([0], np.cumsum(np.concatenate([np.empty(0, np.int64), *counts])))).astype(np.int64)


def lcs(a: list[int], b: list[int]) -> int:
    """Length of the longest common subsequence, by bits: a word of b costs a few operations on an integer as wide as a."""
    places: dict[int, int] = {}
    for i, w in enumerate(a):
        places[w] = places.get(w, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for w in b:
        if m := places.get(w):
            u = row & m
            row = (row + u | row - u) & full
    return len(a) - row.bit_count()


def _run_hashes(numbers: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n words."""
    most = max(0, len(numbers) - n + 1)
    h, x = np.zeros(most, np.uint64), numbers.astype(np.uint64)
    for i in range(n):
        h = h * np.uint64(_BASE) + x[i : i + most] + np.uint64(1)
    return h


@dataclass
class Items:
    """The benchmark: ids, words as term numbers, and the terms' hashes in order."""

    ids: list[int]
    words: list[list[int]]
    terms: np.ndarray

    @classmethod
    def of(cls, rows: list[tuple[int, str]]) -> Items:
        h, starts = word_hashes(pa.array([t for _, t in rows], pa.string()))
        terms = np.unique(h)
        numbers = np.searchsorted(terms, h)
        return cls([i for i, _ in rows], [numbers[a:b].tolist() for a, b in zip(starts[:-1], starts[1:])], terms)

    def numbers(self, hashes: np.ndarray) -> np.ndarray:
        """Term numbers of words; those beyond the terms get the number after the last."""
        out = np.full(len(hashes), len(self.terms), np.int32)
        slots = np.zeros(1 << 20, bool)
        slots[self.terms >> np.uint64(44)] = True
        some = np.flatnonzero(slots[hashes >> np.uint64(44)])
        at = np.searchsorted(self.terms, hashes[some])
        at[at == len(self.terms)] = 0
        hit = self.terms[at] == hashes[some] if len(self.terms) else np.zeros(0, bool)
        out[some[hit]] = at[hit]
        return out


def _weights(passages: int, frequency: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Weights of terms, and which terms are not common."""
    idf = (np.maximum(np.log((passages + 1) / (frequency + 1)), 0) + 1) ** 2
    return idf, frequency <= max(COMMON * passages, 10)


def light_items(passages: int, frequency: np.ndarray, words: list[list[int]]) -> list[int]:
    """Items whose terms are so common (a leak that is everywhere makes its own so) that little weight is left."""
    idf, rare = _weights(passages, frequency)
    own = [np.unique(np.array(w, np.int64)) for w in words]
    return [i for i, t in enumerate(own) if len(t) and idf[t[rare[t]]].sum() < LIGHT * idf[t].sum()]


def idf_of(passages: int, frequency: np.ndarray, words: list[list[int]] | None = None) -> np.ndarray:
    """Weights of terms; common ones weigh nothing, unless all are common or an item would be left with little."""
    idf, rare = _weights(passages, frequency)
    words = words or []
    for i in light_items(passages, frequency, words):
        rare[words[i]] = True
    return np.where(rare, idf, 0.0) if rare.any() else idf


@dataclass
class Index:
    """Items with the weights of the terms and the latent space: `project` has a row for each term and a zero row for
    all other words; `latent` has the unit vectors of items and stretches, `owner` their items, `mass` their weights;
    `has` tells which terms an item has; `runs` are the hashes of short items by their number of words; `light` are
    the items that are searched without the latent space as well; `seeds` are the hashes of all runs of RUN words of items
    that aren't short, in order, and `seeded` the items that they are of."""

    items: Items
    idf: np.ndarray
    project: np.ndarray
    latent: np.ndarray
    has: np.ndarray
    mass: np.ndarray
    owner: np.ndarray
    runs: dict[int, dict[int, list[int]]]
    light: list[int]
    answers: list[set[int]]
    seeds: np.ndarray
    seeded: np.ndarray

    @classmethod
    def of(cls, items: Items, idf: np.ndarray, random: np.ndarray, sketch: np.ndarray, light: list[int] | None = None) -> Index:
        """`sketch` is the weighted Gram matrix of the passages times `random`."""
        n, k = len(items.terms), min(LATENT, max(1, len(items.terms)))
        basis, _ = np.linalg.qr(sketch[:, :k])
        middle = np.linalg.lstsq((basis.T @ random[:, :k]).T, (basis.T @ sketch[:, :k]).T, rcond=None)[0].T
        weight, turn = np.linalg.eigh((middle + middle.T) / 2)
        weight = np.maximum(weight, max(weight.max(), 1e-9) * 1e-6)
        project = np.zeros((n + 1, k), np.float32)
        project[:n] = idf[:, None] * (basis @ turn) / np.sqrt(weight)
        parts: list[tuple[int, list[int]]] = []
        runs: dict[int, dict[int, list[int]]] = {}
        for i, w in enumerate(items.words):
            if 0 < len(w) < LEAST_WORDS:
                runs.setdefault(len(w), {}).setdefault(int(_run_hashes(np.array(w), len(w))[0]), []).append(i)
                continue
            parts.append((i, w))
            if len(w) > LONGEST:
                parts += [(i, w[j : j + LONGEST]) for j in [*range(0, len(w) - LONGEST, PASSAGE), len(w) - LONGEST]]
        latent = np.stack([project[w].sum(axis=0) if w else np.zeros(k, np.float32) for _, w in parts]) if parts else np.zeros((0, k), np.float32)
        latent /= np.maximum(np.linalg.norm(latent, axis=1, keepdims=True), 1e-9)
        has = np.zeros((len(items.words), n + 1), bool)
        answers = []
        for i, w in enumerate(items.words):
            has[i, w] = True
            own = sorted(set(w), key=lambda t: (-idf[t], t))
            answers.append(set(own[: max(1, len(own) // 3)]))
        long = [i for i, w in enumerate(items.words) if len(w) >= LEAST_WORDS]
        hashed = [_run_hashes(np.array(items.words[i]), RUN) for i in long]
        seeds = np.concatenate([np.empty(0, np.uint64), *hashed])
        order = np.argsort(seeds, kind="stable")
        seeded = np.repeat(np.array(long, np.int64), [len(h) for h in hashed])[order]
        weights = np.append(idf, 0).astype(np.float32)
        mass = np.array([weights[np.unique(w)].sum() if w else 0 for _, w in parts], np.float32)
        return cls(items, weights, project, latent.astype(np.float32), has, mass, np.array([i for i, _ in parts], np.int64), runs, [i for i in light or [] if len(items.words[i]) >= LEAST_WORDS], answers, seeds[order], seeded)

    def candidates(self, numbers: np.ndarray, starts: np.ndarray) -> list[tuple[int, int, int, int]]:
        """(document, item, first word, last word) for the windows that come near an item. `numbers` are the terms of
        many documents, one after the other, that begin at `starts` (with the end as the last)."""
        lengths = -(-np.diff(starts) // PASSAGE)
        if not lengths.sum() or not len(self.latent):
            return []
        doc = np.repeat(np.arange(len(lengths)), lengths)
        cuts = starts[doc] + PASSAGE * (np.arange(len(doc)) - np.repeat(np.cumsum(lengths) - lengths, lengths))
        ends = np.minimum(cuts + PASSAGE, starts[doc + 1])
        out, padded = [], np.append(numbers, np.full(4 * PASSAGE, len(self.idf) - 1, np.int32))
        for i in range(0, len(cuts), 4096):
            part = slice(i, min(i + 4096 + 3, len(cuts)))
            vectors, d, e = self._vectors(numbers, cuts[part], ends[part]), doc[part], ends[part].copy()
            own = min(4096, len(cuts) - i)
            total = vectors.copy()
            for k in range(1, 4):
                same = np.flatnonzero(d[k:] == d[:-k])
                total[same] += vectors[same + k]
                e[same] = ends[part][same + k]
                if k in (1, 3):
                    norm = np.linalg.norm(total[:own], axis=1)
                    least = NEAR * np.maximum(norm, 1e-9)[:, None]
                    met = [np.nonzero(total[:own] @ self.latent[j : j + _ROWS].T >= least) for j in range(0, len(self.latent), _ROWS)]
                    r, c = (np.concatenate(x) for x in ([m[0] for m in met], [m[1] + j * _ROWS for j, m in enumerate(met)]))
                    at = cuts[part][r]
                    near = padded[at[:, None] + np.arange((k + 1) * PASSAGE)]
                    near[np.arange(near.shape[1]) >= (e[r] - at)[:, None]] = len(self.idf) - 1
                    enough = (self.idf[near] * self.has[self.owner[c][:, None], near]).sum(axis=1) >= SHARED * self.mass[c]
                    r, c, at = r[enough], c[enough], at[enough]
                    out += zip(d[r].tolist(), self.owner[c].tolist(), at.tolist(), e[r].tolist())
        return out

    def _vectors(self, numbers: np.ndarray, cuts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Latent vectors of the passages; words without weight are left out of the sums."""
        low = cuts[0]
        own = numbers[low : ends[-1]]
        some = np.flatnonzero(self.idf[own] > 0)
        first = np.searchsorted(some, cuts - low)
        filled = np.diff(np.append(first, len(some))) > 0
        out = np.zeros((len(cuts), self.project.shape[1]), np.float32)
        if filled.any():
            out[filled] = np.add.reduceat(self.project[own[some]], first[filled], axis=0)
        return out

    def found_in(self, numbers: np.ndarray, starts: np.ndarray) -> list[list[int]]:
        """For each document the ids of the items that it holds."""
        stretches: dict[tuple[int, int], list[list[int]]] = {}
        for d, item, low, high in sorted({*self.candidates(numbers, starts), *self.close_words(numbers, starts), *self.copied(numbers, starts)}):
            n = len(self.items.words[item])
            reach = n // 2 if n <= LONGEST else n + n // 2  # the rest of a long item lies on either side
            low, high = max(int(starts[d]), low - reach), min(int(starts[d + 1]), high + reach)
            known = stretches.setdefault((d, item), [])
            if known and low <= known[-1][1]:
                known[-1][1] = max(known[-1][1], high)
            else:
                known.append([low, high])
        out: list[list[int]] = [[] for _ in range(len(starts) - 1)]
        for (d, item), parts in stretches.items():
            if any(self.holds(numbers[a:b].tolist(), item) for a, b in parts):
                out[d].append(self.items.ids[item])
        for d, item in self.exact(numbers, starts):
            out[d].append(self.items.ids[item])
        return [sorted(set(x)) for x in out]

    def close_words(self, numbers: np.ndarray, starts: np.ndarray) -> Iterator[tuple[int, int, int, int]]:
        """Candidates of light items: all stretches with enough of their words for holds(), without any index."""
        for i in self.light:
            n = len(self.items.words[i])
            width = n + n // 2
            inside = np.concatenate(([0], np.cumsum(self.has[i][numbers])))
            ends = np.minimum(np.arange(len(numbers)) + width, len(numbers))
            at = np.flatnonzero(inside[ends] - inside[:-1] >= PARAPHRASE * n)
            d = np.searchsorted(starts, at, "right") - 1
            new = np.flatnonzero(np.concatenate(([True], (np.diff(at) > 1) | (np.diff(d) != 0)))) if len(at) else at
            for a, b in zip(new.tolist(), [*new[1:].tolist(), len(at)]):
                yield int(d[a]), i, int(at[a]), min(int(at[b - 1]) + width, int(starts[d[a] + 1]))

    def copied(self, numbers: np.ndarray, starts: np.ndarray) -> Iterator[tuple[int, int, int, int]]:
        """Candidates that have RUN words of an item in a row: where the whole item could stand around them."""
        slots = np.zeros(1 << 20, bool)
        slots[self.seeds >> np.uint64(44)] = True
        h = _run_hashes(numbers, RUN)
        at = np.flatnonzero(slots[h >> np.uint64(44)])
        first, last = np.searchsorted(self.seeds, h[at]), np.searchsorted(self.seeds, h[at], "right")
        some = last > first
        at, first, last = at[some], first[some], last[some]
        d = np.searchsorted(starts, at, "right") - 1
        for x, doc, a, b in zip(at.tolist(), d.tolist(), first.tolist(), last.tolist()):
            low, high = int(starts[doc]), int(starts[doc + 1])
            if x + RUN <= high:
                for i in self.seeded[a:b].tolist():
                    n = len(self.items.words[i])
                    yield doc, i, max(low, x + RUN - n), min(high, x + n)

    def exact(self, numbers: np.ndarray, starts: np.ndarray) -> Iterator[tuple[int, int]]:
        """(document, short item) for items of less than LEAST_WORDS words that stand in a document word by word."""
        for n, items in self.runs.items():
            h = _run_hashes(numbers, n)
            for at in np.flatnonzero(np.isin(h, np.array(list(items), np.uint64))).tolist():
                d = int(np.searchsorted(starts, at, "right")) - 1
                if at + n <= starts[d + 1]:
                    yield from ((d, i) for i in items[int(h[at])] if numbers[at : at + n].tolist() == self.items.words[i])

    def holds(self, stretch: list[int], item: int) -> bool:
        """Whether some part of a stretch, half as long again as the item, has enough of the item in order."""
        words, answer = self.items.words[item], self.answers[item]
        n = len(words)
        own = set(words)
        if n < LEAST_WORDS:
            return n > 0 and any(stretch[i : i + n] == words for i in range(len(stretch) - n + 1))
        hits = [w in own for w in stretch]
        width, step = n + n // 2, max(1, n // 4)
        inside = np.concatenate(([0], np.cumsum(hits)))
        for i in range(0, max(1, len(stretch) - width + step), step):
            j = min(len(stretch), i + width)
            if inside[j] - inside[i] < PARAPHRASE * n:
                continue
            part = stretch[i:j]
            share = lcs(words, part) / n
            if share >= COPY or share >= PARAPHRASE and len(answer & set(part)) >= ANSWER * len(answer):
                return True
        return False


def _batch(items: Items, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Term numbers of all texts of a batch, and where each begins."""
    hashes, starts = word_hashes(texts)
    return items.numbers(hashes), starts


def _frequencies(docs: DataFrame, text: str, items: Items) -> tuple[int, np.ndarray]:
    """The number of passages, and how often each term occurs, over all documents."""
    n = len(items.terms)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = np.zeros(n + 1, np.int64)
        for b in slices(batches):
            numbers, starts = _batch(items, b.column(0))
            f += np.bincount(numbers, minlength=n + 1)
            f[n] += int((-(-np.diff(starts) // PASSAGE)).sum()) - int((numbers == n).sum())  # the last place counts passages
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(n + 1)), pa.array(f)], names=["i", "n"])

    sums = docs.select(text).mapInArrow(each, "i long, n long").groupBy("i").agg(F.sum("n").alias("n")).collect()
    f = np.zeros(n + 1)
    for r in sums:
        f[r.i] = r.n
    return int(f[n]), f[:n]


def _sketch(docs: DataFrame, text: str, items: Items, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A random matrix, and the weighted Gram matrix of the passages of all documents times it."""
    n, k = len(items.terms), min(LATENT, max(1, len(items.terms)))
    weight = np.append(idf, 0)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        random = np.zeros((n + 1, k))
        random[:n] = np.random.default_rng(11).standard_normal((n, k)) * idf[:, None]
        total = np.zeros((n, k))
        for b in slices(batches):
            numbers, starts = _batch(items, b.column(0))
            some = np.flatnonzero(weight[numbers] > 0)
            lengths = -(-np.diff(starts) // PASSAGE)
            doc = np.searchsorted(starts, some, "right") - 1
            numbers, row = numbers[some], (np.cumsum(lengths) - lengths)[doc] + (some - starts[doc]) // PASSAGE
            low = 0
            while low < len(numbers):  # whole passages, about _WORDS words at a time
                high = int(np.searchsorted(row, row[min(low + _WORDS, len(row)) - 1], "right"))
                own, place = numbers[low:high], row[low:high]
                new = np.concatenate(([True], place[1:] != place[:-1]))
                y = np.add.reduceat(random[own], np.flatnonzero(new), axis=0)
                order = np.argsort(own, kind="stable")
                terms, first = np.unique(own[order], return_index=True)
                total[terms] += np.add.reduceat(y[(np.cumsum(new) - 1)[order]], first, axis=0)
                low = high
        total *= idf[:, None]
        rows = np.flatnonzero(np.abs(total).sum(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(rows), pa.array(list(total[rows]), pa.list_(pa.float64()))], names=["i", "c"])

    sums = docs.select(text).mapInArrow(each, "i long, c array<double>").groupBy("i").agg(*[F.sum(F.col("c")[j]).alias(f"c{j}") for j in range(k)])
    # terms that no document has keep a direction of their own
    out = np.random.default_rng(12).standard_normal((n, k))
    for r in sums.collect():
        out[r[0]] += r[1:]
    return np.random.default_rng(11).standard_normal((n, k)) * idf[:, None], out


def learn(docs: DataFrame, items: Items, text: str = "text") -> Index:
    found = _frequencies(docs, text, items)
    idf = idf_of(*found, items.words)
    # the random matrix stands for the unweighted side, so that weights enter once on each side of the Gram matrix
    random, sketch = _sketch(docs, text, items, idf)
    return Index.of(items, idf, random / np.where(idf > 0, idf, 1)[:, None], sketch, light_items(*found, items.words))


def blocks(benchmark: DataFrame, item_key: str = "item_id", item_text: str = "text", most: int = MOST_ITEMS, most_words: int = MOST_WORDS) -> Iterator[Items]:
    """The benchmark in blocks of at most `most` items and about `most_words` words."""
    rows: list[tuple[int, str]] = []
    words = 0
    for r in benchmark.select(F.col(item_key).alias("i"), F.col(item_text).alias("t")).filter(F.col("i").isNotNull() & F.col("t").isNotNull()).orderBy("i", "t").toLocalIterator():
        own = len(r.t.split())
        if rows and (len(rows) == most or words + own > most_words):
            yield Items.of(rows)
            rows, words = [], 0
        rows.append((r.i, r.t))
        words += own
    if rows:
        yield Items.of(rows)


def find(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item_key: str = "item_id", item_text: str = "text") -> DataFrame:
    """The columns of `docs` and `items`, the ids of the benchmark's items that the text holds, sorted."""
    out = docs.drop("items").withColumn("items", F.array().cast("array<bigint>"))
    for block in blocks(benchmark, item_key, item_text):
        out = _searched(out, learn(docs, block, text), text)
    return out


def _searched(docs: DataFrame, index: Index, text: str) -> DataFrame:
    schema = T.StructType([f for f in docs.schema if f.name != "items"] + [T.StructField("items", T.ArrayType(T.LongType()))])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            found = index.found_in(*_batch(index.items, b.column(text)))
            had = b.column("items").to_pylist()
            items = pa.array([sorted({*x, *y}) for x, y in zip(had, found)], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([*(b.column(f.name) for f in schema.fields[:-1]), items], names=schema.names)
        _powers.clear()

    return docs.mapInArrow(each, schema)


def keep_clean(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of documents that hold no item of the benchmark, with the columns of `docs`."""
    # the check needs the text alone; a column named items comes back untouched
    whole = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text"), F.struct(*docs.columns).alias("_row"))
    return find(whole, benchmark, "_key", "_text").filter(F.size("items") == 0).select("_row.*")
