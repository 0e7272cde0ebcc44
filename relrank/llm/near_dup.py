"""Near-duplicate documents by circulant MinHash, confirmed on whole shingle sets.

Two permutations make a signature of any length: the first (a mixing hash) places each shingle on a circle of 2^20
slots, the second (a shuffled table of ranks) is read from there onwards, one slot further for each coordinate, so that
coordinate k is the least rank k slots behind any of the shingles. Coordinates are cut into bands; documents that agree
in a band are candidates.

Documents with equal sets are one class. Within a band's bucket every class is first compared with one leader, the
member that meets most others in all its buckets (of a text and its edited copies, the text itself); the exact
intersection of whole sets confirms a link. Buckets whose members are then in different components choose a leader anew,
by the members of other components that it meets, for `ROUNDS` rounds. Of what is still apart, those outside the largest
component are compared with all members in blocks, except where the shingles that one shares with anyone in reach can't
make up the similarity; so no link that could join two components is left out, and no group is expanded into its pairs.

Defined results: null, empty and blank texts have no shingles and are linked with nothing; fewer words than a shingle
takes make one shingle of all words; rows that share an id count as one document as far as links go, and are all
returned; a null id is kept, alone, and links nothing; of tied leaders the greatest id leads; texts of any length are
read whole; an empty table gives an empty result; other columns of the input, whatever their names, are not read by
find() and kept by keep_one(). With the bands used here a pair of similarity 0.8 is missed by chance one time in
a million.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relrank.llm.common import ascii_words, slices, staged

SLOTS = 1 << 20
BANDS, ROWS = 45, 6
ROUNDS = 2
#: Members of a cluster are compared with those outside its largest component in blocks of about so many.
BLOCK = 256
#: A list of ids up to this length may be broadcast.
BROADCAST_IDS = 1_000_000
#: Keys over which the rows of one cluster are dealt if facts on clusters are too many to be broadcast.
SALTS = 64
CACHE_WORDS = 120_000
_STEP, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_S32 = np.uint64(32)
_cache: dict[bytes, int] = {}


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _S32)) * _MIX
    x = (x ^ (x >> _S32)) * _MIX
    return x ^ (x >> _S32)


def _hashes(words: list[bytes]) -> np.ndarray:
    got = list(map(_cache.get, words))
    if None in got:
        if len(_cache) > CACHE_WORDS:
            _cache.clear()
        for i, x in enumerate(got):
            if x is None:
                got[i] = _cache[words[i]] = xxhash.xxh3_64_intdigest(words[i])
    return np.array(got, np.uint64)


def shingles(text: str | None, width: int) -> np.ndarray:
    """The set of a text's shingles as sorted 64-bit hashes."""
    words = ascii_words(text)
    if not words:
        return np.empty(0, np.uint64)
    h = _hashes(words)
    n = max(1, len(h) - width + 1)
    out = np.full(n, len(words) if len(words) < width else width, np.uint64)
    for k in range(min(width, len(h))):
        out = _mixed(out * _STEP + h[k : k + n])
    return np.unique(out)


@functools.lru_cache(maxsize=2)
def _circle(length: int) -> np.ndarray:
    """Row s: the ranks of `length` slots from slot s onwards."""
    ranks = np.random.default_rng(20240607).permutation(SLOTS).astype(np.uint32)
    return np.lib.stride_tricks.sliding_window_view(np.concatenate((ranks, ranks[:length])), length)


def signature(found: np.ndarray, length: int) -> np.ndarray:
    rows, slots = _circle(length), (found >> np.uint64(44)).astype(np.int64)
    out = np.full(length, SLOTS, np.uint32)
    for i in range(0, len(slots), 1024):
        np.minimum(out, rows[slots[i : i + 1024]].min(axis=0), out=out)
    return out


def band_keys(sig: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    """One key for each band, the band's number mixed in."""
    part, key = sig.reshape(bands, rows).astype(np.uint64), np.arange(1, bands + 1, dtype=np.uint64)
    for k in range(rows):
        key = _mixed(key * _STEP + part[:, k])
    return key.astype(np.int64)


def sketch(docs: DataFrame, key: str, text: str, width: int) -> DataFrame:
    """key, n (set size), fa and fb (128 bits that name the set), bands (keys; empty without shingles)."""
    fields = [T.StructField(key, docs.schema[key].dataType), T.StructField("n", T.LongType()), T.StructField("fa", T.LongType()), T.StructField("fb", T.LongType()), T.StructField("bands", T.ArrayType(T.LongType()))]

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            n, fa, fb, bands = [], [], [], []
            for t in b.column(1):
                s = shingles(t.as_py(), width)
                name = xxhash.xxh3_128_digest(s.tobytes())
                n.append(len(s))
                fa.append(int.from_bytes(name[:8], "little", signed=True))
                fb.append(int.from_bytes(name[8:], "little", signed=True))
                bands.append(band_keys(signature(s, BANDS * ROWS)) if len(s) else [])
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(fa, pa.int64()), pa.array(fb, pa.int64()), pa.array(bands, pa.list_(pa.int64()))], names=[f.name for f in fields])
        _cache.clear()

    return docs.select(key, text).mapInArrow(each, T.StructType(fields))


def _sets(docs: DataFrame, key: str, text: str, nodes: DataFrame, width: int) -> DataFrame:
    """node and its whole set, for the nodes given."""
    schema = T.StructType([T.StructField("node", docs.schema[key].dataType), T.StructField("s", T.ArrayType(T.LongType()))])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shingles(t.as_py(), width).astype(np.int64) for t in b.column(1)], pa.list_(pa.int64()))], names=["node", "s"])
        _cache.clear()

    few = F.broadcast(nodes) if nodes.count() <= BROADCAST_IDS else nodes
    return docs.select(F.col(key).alias("node"), F.col(text).alias("t")).join(few, "node", "left_semi").mapInArrow(each, schema)


def _confirmed(pairs: DataFrame, docs: DataFrame, key: str, text: str, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose whole sets are similar enough."""
    nodes = staged(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct())
    sets = staged(_sets(docs, key, text, nodes, width))
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("node").alias("b"), F.col("s").alias("sb")), "b")
    sizes = F.size("sa") + F.size("sb")
    close = 100 * F.least(F.size("sa"), F.size("sb")) >= percent * F.greatest(F.size("sa"), F.size("sb"))
    common = F.when(close, F.size(F.array_intersect("sa", "sb"))).otherwise(0)
    return both.withColumn("_common", common).filter((F.col("_common") > 0) & (100 * F.col("_common") >= percent * (sizes - F.col("_common")))).select("a", "b").distinct()


def components(links: DataFrame) -> DataFrame:
    """node and component (the least node that it is linked with, directly or not) for the nodes of links (a, b).

    Every node points to its least neighbour, pointers are followed to their ends, and the links are drawn anew between
    the ends, where few are left: rounds fall with the logarithm of a component's diameter, links from round to round."""
    edges, total = staged(links.select("a", "b").distinct()), None
    while True:
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        to = staged(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("c")))
        while True:
            ends = to.select(F.col("node").alias("c"), F.col("c").alias("end"))
            on = staged(to.join(ends, "c").select("node", F.col("end").alias("c"), (F.col("end") != F.col("c")).alias("moved")))
            to = on.select("node", "c")
            if on.filter("moved").isEmpty():
                break
        if total is None:
            total = to
        else:
            total = staged(total.join(to.select(F.col("node").alias("c"), F.col("c").alias("end")), "c", "left").select("node", F.coalesce("end", "c").alias("c")))
        ends_a, ends_b = (to.select(F.col("node").alias(n), F.col("c").alias(f"c{n}")) for n in "ab")
        left = edges.join(ends_a, "a").join(ends_b, "b").filter(F.col("ca") != F.col("cb"))
        edges = staged(left.select(F.col("ca").alias("a"), F.col("cb").alias("b")).distinct())
        if edges.isEmpty():
            return total.select("node", F.col("c").alias("component"))


def _merged(found: DataFrame | None, new: DataFrame) -> DataFrame:
    """Components after more links: only the components that the links touch are joined anew."""
    if found is None:
        return components(new)
    ends = new.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    found = staged(found.unionByName(ends.join(found, "node", "left_anti").withColumn("component", F.col("node"))))
    of_a, of_b = (found.select(F.col("node").alias(n), F.col("component").alias(f"c{n}")) for n in "ab")
    between = staged(new.join(of_a, "a").join(of_b, "b").filter(F.col("ca") != F.col("cb")).select(F.col("ca").alias("a"), F.col("cb").alias("b")))
    if between.isEmpty():
        return found
    over = components(between).select(F.col("node").alias("component"), F.col("component").alias("least"))
    return staged(found.join(over, "component", "left").select("node", F.coalesce("least", "component").alias("component")))


def _apart(held: DataFrame, found: DataFrame | None) -> DataFrame:
    """bucket, node, component of the buckets whose members are in different components."""
    if found is None:
        return held.withColumn("component", F.col("node"))
    placed = held.join(found, "node", "left").select("bucket", "node", F.coalesce("component", "node").alias("component"))
    mixed = placed.groupBy("bucket").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.count("*").alias("n"))
    mixed = mixed.filter((F.col("x") != F.col("y")) & (F.col("n") > 2)).select("bucket")  # of two, one is the leader
    return placed.join(mixed, "bucket", "left_semi")


def _to_leaders(placed: DataFrame) -> DataFrame:
    """Pairs (a, b) of each member with its bucket's leader, if they are in different components. The leader is the
    member that meets most members of other components, by all its buckets."""
    in_bucket = placed.groupBy("bucket").agg(F.count("*").alias("size"))
    of_component = placed.groupBy("bucket", "component").agg(F.count("*").alias("own"))
    met = placed.join(of_component, ["bucket", "component"]).join(in_bucket, "bucket").withColumn("others", F.col("size") - F.col("own"))
    rank = met.groupBy("node").agg(F.sum("others").alias("rank"))
    leader = placed.join(rank, "node").groupBy("bucket").agg(F.max_by(F.struct("node", "component"), F.struct("rank", "node")).alias("l"))
    to = placed.join(leader, "bucket").filter(F.col("component") != F.col("l.component"))
    return to.select(F.least("node", "l.node").alias("a"), F.greatest("node", "l.node").alias("b")).distinct()


def _across(placed: DataFrame, docs: DataFrame, key: str, text: str, width: int, percent: int) -> DataFrame:
    """Links (a, b) of those that are outside the largest component of their cluster (of buckets that share members),
    found by comparing them with the cluster's members, block by block.

    A shingle that no other member of a cluster has can't be in an intersection: who has too many of these is linked
    with nobody and needs no comparison."""
    cluster = components(_to_leaders(placed.withColumn("component", F.col("node")))).withColumnRenamed("component", "cluster")
    members = staged(cluster.join(placed.select("node", "component").distinct(), "node"))
    sets = staged(_sets(docs, key, text, staged(members.select("node")), width).join(members, "node"))
    each = sets.select("node", "cluster", F.explode("s").alias("x"))
    alone = each.groupBy("cluster", "x").agg(F.count("*").alias("n"), F.min("node").alias("node")).filter(F.col("n") == 1).groupBy("node").agg(F.count("*").alias("alone"))
    counts = members.groupBy("cluster", "component").agg(F.count("*").alias("n"))
    largest = counts.groupBy("cluster").agg(F.max_by("component", F.struct("n", "component")).alias("largest"), F.sum("n").alias("members"))
    rows = _with_facts(sets.join(alone, "node", "left"), largest).withColumn("met", F.size("s") - F.coalesce("alone", F.lit(0)))
    outside = (F.col("component") != F.col("largest")) & (100 * F.col("met") >= percent * F.size("s"))
    rows = staged(rows.select("cluster", "node", "s", "members", outside.alias("asks")))
    asked = rows.filter("asks").groupBy("cluster").agg(F.count("*").alias("askers"))
    blocks = lambda n: F.ceil(F.col(n) / BLOCK).cast("int")
    own = lambda n: F.pmod(F.xxhash64("node"), blocks(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), blocks(n) - 1))
    rows = _with_facts(rows, asked)
    told = rows.select("cluster", "node", "s", F.lit(False).alias("asks"), own("members").alias("mb"), every("askers").alias("ab"))
    asks = rows.filter("asks").select("cluster", "node", "s", "asks", own("askers").alias("ab"), every("members").alias("mb"))
    kind = placed.schema["node"].dataType
    out = T.StructType([T.StructField("a", kind), T.StructField("b", kind)])
    return told.unionByName(asks).groupBy("cluster", "mb", "ab").applyInPandas(lambda pdf: _linked(pdf, percent), out).distinct()


def _with_facts(rows: DataFrame, facts: DataFrame) -> DataFrame:
    """Adds what is known of each cluster, one row for each: by broadcast if they were counted and are few, else with
    every cluster's rows, as one may hold most of them, dealt over SALTS keys."""
    facts = staged(facts)
    if facts.count() <= BROADCAST_IDS:
        return rows.join(F.broadcast(facts), "cluster")
    every = facts.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")).join(every, ["cluster", "_salt"]).drop("_salt")


def _linked(pdf: pd.DataFrame, percent: int) -> pd.DataFrame:
    """The links between the askers of a block and its other rows, by whole sets."""
    told = pdf[~pdf["asks"]]
    nodes = told["node"].tolist()
    if not nodes or len(told) == len(pdf):
        return pd.DataFrame({"a": pd.Series([], pdf["node"].dtype), "b": pd.Series([], pdf["node"].dtype)})
    sizes = np.array([len(s) for s in told["s"]])
    every, owner = np.concatenate(told["s"].tolist()), np.repeat(np.arange(len(nodes)), sizes)
    order = np.argsort(every, kind="stable")
    every, owner = every[order], owner[order]
    found: set[tuple[int, int]] = set()
    for node, s in zip(pdf["node"][pdf["asks"]], pdf["s"][pdf["asks"]]):
        low, high = np.searchsorted(every, s, "left"), np.searchsorted(every, s, "right")
        n = high - low
        at = np.repeat(low - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
        common = np.bincount(owner[at], minlength=len(nodes))
        for i in np.flatnonzero((common > 0) & (100 * common >= percent * (sizes + len(s) - common))).tolist():
            if nodes[i] != node:
                found.add((min(node, nodes[i]), max(node, nodes[i])))
    return pd.DataFrame(sorted(found), columns=["a", "b"]).astype(pdf["node"].dtype)


def find(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """key, n_shingles, component_id and kept (the document is its component's least id) for every row."""
    made = staged(sketch(docs, key, text, width))
    # one class for each set; the least id stands for it
    classes = staged(made.filter(F.col("n") > 0).groupBy("fa", "fb").agg(F.min(key).alias("node"), F.count("*").alias("rows")))
    nodes = classes.filter(F.col("node").isNotNull()).select(F.col("node").alias(key))
    bands = made.filter(F.col("n") > 0).join(nodes, key, "left_semi").select(F.col(key).alias("node"), F.explode("bands").alias("bucket"))
    shared = staged(bands.groupBy("bucket").agg(F.count("*").alias("size")).filter(F.col("size") > 1))
    held = staged(bands.join(shared, "bucket").select("bucket", "node").distinct())
    found, tested, placed = None, None, held.withColumn("component", F.col("node"))
    for turn in range(ROUNDS + 1):
        if turn < ROUNDS:
            pairs = _to_leaders(placed)
            pairs = staged(pairs if tested is None else pairs.join(tested, ["a", "b"], "left_anti"))
            tested = pairs if tested is None else tested.unionByName(pairs)
            new = staged(_confirmed(pairs, docs, key, text, width, percent))
        else:
            new = staged(_across(placed, docs, key, text, width, percent))
        if not new.isEmpty():
            found = _merged(found, new)
        placed = staged(_apart(held, found))
        if placed.isEmpty():
            break
    if found is None:
        found = held.filter(F.lit(False)).select("node", F.col("node").alias("component"))
    # sets that stand for more than one document, or whose component is another document
    moved = classes.join(found, "node", "left").select("fa", "fb", F.coalesce("component", "node").alias("component_id"))
    out = made.select(key, F.col("n").alias("n_shingles"), "fa", "fb").join(moved, ["fa", "fb"], "left")
    mine = F.when(F.col("n_shingles") > 0, F.coalesce("component_id", F.col(key))).otherwise(F.col(key))
    return out.select(key, "n_shingles", mine.alias("component_id")).withColumn("kept", F.col(key).eqNullSafe(F.col("component_id")))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", width: int = 5, percent: int = 80) -> DataFrame:
    """The rows of documents without those whose component has a lesser id, with the columns of `docs`."""
    gone = staged(find(docs, key, text, width, percent).filter(~F.col("kept")).select(F.col(key).alias("_gone")).distinct())
    gone = F.broadcast(gone) if gone.count() <= BROADCAST_IDS else gone
    return docs.join(gone, docs[key] == F.col("_gone"), "left_anti")
