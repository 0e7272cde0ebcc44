"""Byte-level BPE: encoding and decoding of whole texts with a public vocabulary.

A text is cut into words by the vocabulary's pattern. Each short word is held as an array of part ids and one array of
the ranks of adjacent parts; the smallest rank is sought by a scan, its boundary deleted and the two neighbouring ranks
are looked up again. Words of more than `SCAN_LIMIT` bytes go through a heap over a linked list, which gives the same
parts in n log n steps.

Defined results: null is encoded as an empty text; an empty text has no ids; ids outside the vocabulary decode to
nothing; byte sequences that aren't UTF-8 decode to U+FFFD. Rows keep their order within a partition, repeated rows
get the same result each, and other columns stay as they are, unless their name is that of an output column, which
replaces them.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json
from array import array
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from relrank.llm.common import slices

#: How byte-level vocabularies of this family cut a text. White space is Unicode's White_Space property.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
SCAN_LIMIT = 128
CACHE_WORDS = 120_000
_NONE = 1 << 60
_ID = (1 << 24) - 1


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself if it is printable Latin-1, else one from 256 on."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in printable else next(spare)) for b in range(256)]


class Vocabulary:
    """A vocabulary file of the tokenizers library, for encoding and decoding."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.id_of: dict[str, int] = spec["model"]["vocab"]
        added = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        alphabet = byte_alphabet()
        self.byte_id = [self.id_of[c] for c in alphabet]
        #: A pair's rank and the id that it becomes, in one number that orders by rank.
        self.merges: dict[tuple[int, int], int] = {}
        for rank, pair in enumerate(spec["model"]["merges"]):
            left, right = pair.split(" ") if isinstance(pair, str) else pair
            self.merges.setdefault((self.id_of[left], self.id_of[right]), rank << 24 | self.id_of[left + right])
        byte_of = {c: b for b, c in enumerate(alphabet)}
        top = max([*self.id_of.values(), *added.values()]) + 1
        self.bytes_of: list[bytes] = [b""] * top
        for token, i in {**self.id_of, **added}.items():
            known = all(c in byte_of for c in token)
            self.bytes_of[i] = bytes(byte_of[c] for c in token) if known else token.encode("utf-8")
        self.added = {content: array("I", [i]).tobytes() for content, i in added.items()}
        self.special = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(added, key=len, reverse=True)) + ")") if added else None
        self.words = regex.compile(SPLIT).findall
        #: Words since the last change of generation, and those of the generation before, at most CACHE_WORDS each.
        self.cache: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def merged(self, ids: list[int]) -> list[int]:
        """Merges the parts of one word."""
        return self._by_scan(ids) if len(ids) <= SCAN_LIMIT else self._by_heap(ids)

    def _by_scan(self, ids: list[int]) -> list[int]:
        get = self.merges.get
        ranks = [get(pair, _NONE) for pair in zip(ids, ids[1:])]
        while ranks:
            least = min(ranks)
            if least == _NONE:
                break
            at = ranks.index(least)
            ids[at] = new = least & _ID
            del ids[at + 1], ranks[at]
            if at < len(ranks):
                ranks[at] = get((new, ids[at + 1]), _NONE)
            if at:
                ranks[at - 1] = get((ids[at - 1], new), _NONE)
        return ids

    def _by_heap(self, ids: list[int]) -> list[int]:
        get, n = self.merges.get, len(ids)
        after, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap = [(m, i, ids[i], ids[i + 1]) for i in range(n - 1) if (m := get((ids[i], ids[i + 1]), _NONE)) < _NONE]
        heapq.heapify(heap)
        while heap:
            least, i, left, right = heapq.heappop(heap)
            j = after[i]
            if not alive[i] or j >= n or ids[i] != left or ids[j] != right:
                continue
            ids[i], alive[j], after[i] = least & _ID, False, after[j]
            if after[j] < n:
                before[after[j]] = i
            for a in (before[i], i):
                if a >= 0 and after[a] < n and (m := get((ids[a], ids[after[a]]), _NONE)) < _NONE:
                    heapq.heappush(heap, (m, a, ids[a], ids[after[a]]))
        return [x for x, live in zip(ids, alive) if live]

    def _word(self, word: str) -> bytes:
        packed = self.older.get(word)
        if packed is None:
            packed = array("I", self.merged(list(map(self.byte_id.__getitem__, word.encode("utf-8"))))).tobytes()
        if len(word) <= 64:
            if len(self.cache) >= CACHE_WORDS:
                self.older, self.cache = self.cache, {}
            self.cache[word] = packed
        return packed

    def encode(self, text: str | None) -> bytes:
        """The ids of a text as little-endian unsigned 32-bit integers."""
        if not text:
            return b""
        pieces = self.special.split(text) if self.special and any(t in text for t in self.added) else [text]
        out: list[bytes] = []
        for piece in pieces:
            if piece in self.added:
                out.append(self.added[piece])
            elif piece:
                words = self.words(piece)
                got = list(map(self.cache.get, words))
                if None in got:
                    got = [x if x is not None else self._word(w) for x, w in zip(got, words)]
                out += got
        return b"".join(out)

    def decode(self, packed: bytes) -> str:
        ids = array("I")
        ids.frombytes(packed)
        table, top = self.bytes_of, len(self.bytes_of)
        if ids and max(ids) >= top:
            return b"".join(table[i] for i in ids if i < top).decode("utf-8", "replace")
        return b"".join(map(table.__getitem__, ids)).decode("utf-8", "replace")


@functools.lru_cache(maxsize=4)
def vocabulary(path: str) -> Vocabulary:
    """One vocabulary for each Python worker."""
    return Vocabulary(path)


def _with_columns(df: DataFrame, fields: list[T.StructField]) -> tuple[list[str], T.StructType]:
    new = {f.name for f in fields}
    kept = [c for c in df.columns if c not in new]
    return kept, T.StructType([df.schema[c] for c in kept] + fields)


def _added(batch: pa.RecordBatch, kept: list[str], new: dict[str, pa.Array]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([batch.column(c) for c in kept] + list(new.values()), names=[*kept, *new])


def encode(df: DataFrame, path: str, text: str = "text", into: str = "ids") -> DataFrame:
    """Adds the ids of `text` as binary, four little-endian bytes each."""
    kept, schema = _with_columns(df, [T.StructField(into, T.BinaryType())])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(path)
        for b in slices(batches):
            ids = [v.encode(x.as_py()) for x in b.column(text)]
            yield _added(b, kept, {into: pa.array(ids, pa.binary())})

    return df.mapInArrow(each, schema)


def decode(df: DataFrame, path: str, ids: str = "ids", into: str = "decoded") -> DataFrame:
    """Adds the text of binary `ids`; null decodes to an empty text."""
    kept, schema = _with_columns(df, [T.StructField(into, T.StringType())])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(path)
        for b in slices(batches):
            yield _added(b, kept, {into: pa.array([v.decode(x.as_py() or b"") for x in b.column(ids)], pa.string())})

    return df.mapInArrow(each, schema)


def round_trip(df: DataFrame, path: str, key: str = "doc_id", text: str = "text", keep_ids: bool = False) -> DataFrame:
    """Encodes and decodes in one pass over the rows: `key`, n_tokens, ids_sha256, decoded_sha256, and on request the
    ids as binary. The digests are taken of what encode() and decode() return."""
    fields = [T.StructField(key, df.schema[key].dataType), T.StructField("n_tokens", T.LongType()), T.StructField("ids_sha256", T.StringType()), T.StructField("decoded_sha256", T.StringType())]
    fields += [T.StructField("ids", T.BinaryType())] * keep_ids

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v, sha = vocabulary(path), hashlib.sha256
        for b in slices(batches):
            ids = [v.encode(x.as_py()) for x in b.column(text)]
            cols = [b.column(key), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([sha(x).hexdigest() for x in ids]), pa.array([sha(v.decode(x).encode("utf-8")).hexdigest() for x in ids])]
            yield pa.RecordBatch.from_arrays(cols + [pa.array(ids, pa.binary())] * keep_ids, names=[f.name for f in fields])

    return df.select(key, text).mapInArrow(each, T.StructType(fields))
