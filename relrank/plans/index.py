"""An index of a relation: sorted access by postings, random access by a keyed base.

The base holds the rows in the order of their key, in files of about `ROWS` rows; a row's address is its file's number
and its place there. Postings hold an entry (attribute, value, address) for each indexed cell, ordered by attribute,
value and address, in numbered files with numbered places. A directory tells for each value where its entries stand:
file, first place, how many; a numeric attribute has an entry of the directory for every `FENCE` postings instead of
every value. So a block of a value's list is a range of places of known files: the scan opens these files alone, and
skips their pages by the places' bounds. The looked-up rows' files follow from the addresses by partition pruning at run
time. Blocks tell for each file of the base which values occur there, and between which bounds numbers lie.

Everything is written once; no window numbers the entries: each task counts its own rows as they are written, sorted.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relrank.query import RelationProfile, number, text_key
from relrank.sources.stored import new_path

#: Rows of a base file, entries of a postings file, entries between two fences of a numeric attribute.
ROWS, ENTRIES, FENCE = 16_384, 131_072, 1024
#: Files that a build may make at most; larger relations get larger files.
MOST_FILES = 100_000
_PLACE = (1 << 33) - 1


@dataclass
class Run:
    """Places `first` to `first + n` of a file of postings."""

    part: int
    first: int
    n: int


@dataclass
class Index:
    spark: SparkSession
    path: str
    profile: RelationProfile
    n: int

    @property
    def base(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/base")

    @property
    def postings(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/postings")

    @property
    def directory(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/directory")

    @property
    def blocks(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/blocks")

    @classmethod
    def build(cls, df: DataFrame, profile: RelationProfile, path: str | None = None) -> Index:
        spark, path = df.sparkSession, path or new_path(df.sparkSession, "index")
        columns = [*profile.tid, *[a for a in (*profile.categorical, *profile.numeric) if a not in profile.tid]]
        n = df.count()
        files = lambda rows, each: min(max(1, -(-rows // each)), MOST_FILES)
        place = F.monotonically_increasing_id().bitwiseAND(F.lit(_PLACE))
        rows = df.select(*columns).repartitionByRange(files(n, ROWS), *profile.tid).sortWithinPartitions(*profile.tid)
        rows.select("*", F.spark_partition_id().alias("bpart"), place.alias("ridx")).write.partitionBy("bpart").parquet(f"{path}/base")
        index = cls(spark, path, profile, n)
        index._write_postings(files(n * len(columns), ENTRIES), place)
        return index

    def _write_postings(self, files: int, place: Column) -> None:
        base, null = self.base, F.lit(None)
        schema = base.schema
        cell = lambda a, val, num: F.struct(F.lit(a).alias("attr"), val.cast("string").alias("val"), num.cast("double").alias("num"))
        cells = [cell(a, text_key(F.col(a), schema[a].dataType), null) for a in self.profile.categorical]
        cells += [cell(a, null, number(F.col(a), schema[a].dataType)) for a in self.profile.numeric]
        entries = base.select("bpart", "ridx", F.explode(F.array(*cells)).alias("c")).select("c.*", "bpart", "ridx").filter(F.col("val").isNotNull() | F.col("num").isNotNull())
        order = ["attr", "val", "num", "bpart", "ridx"]
        placed = entries.repartitionByRange(files, *order).sortWithinPartitions(*order).select("*", F.spark_partition_id().alias("part"), place.alias("place"))
        placed.write.partitionBy("part").parquet(f"{self.path}/postings")
        block = F.when(F.col("num").isNotNull(), F.floor(F.col("place") / FENCE)).alias("block")
        found = self.postings.groupBy("attr", "val", "part", block).agg(F.min("place").alias("first"), F.count("*").alias("n"), F.min("num").alias("low"), F.max("num").alias("high"))
        found.drop("block").sortWithinPartitions("attr", "val", "low").write.parquet(f"{self.path}/directory")
        blocks = self.postings.groupBy("attr", "val", "bpart").agg(F.count("*").alias("n"), F.min("num").alias("low"), F.max("num").alias("high"))
        blocks.sortWithinPartitions("attr", "val", "bpart").write.parquet(f"{self.path}/blocks")

    def runs(self, keys: dict[str, list[str]]) -> dict[str, dict[str, list[Run]]]:
        """Where the entries of categorical attributes' values stand: one look-up in the directory for all of them."""
        out: dict[str, dict[str, list[Run]]] = {a: {k: [] for k in own} for a, own in keys.items()}
        if any(keys.values()):
            wanted = functools.reduce(lambda x, y: x | y, [(F.col("attr") == a) & F.col("val").isin(list(own)) for a, own in keys.items() if own])
            for r in sorted(self.directory.filter(wanted).collect(), key=lambda r: (r.part, r["first"])):
                out[r.attr][r.val].append(Run(r.part, r["first"], r.n))
        return out

    def split(self, attr: str, lo: float, hi: float) -> tuple[list[Run], list[Run], list[Run]]:
        """Where the entries of a numeric attribute below lo, from lo to hi, and above hi stand, each in rising order.
        From the fences, and at most two reads of a block that a bound cuts."""
        parts = self.directory.filter((F.col("attr") == attr) & F.col("low").isNotNull()).groupBy("part")
        rows = parts.agg(
            F.min("first").alias("first"), F.sum("n").alias("n"), F.sum(F.when(F.col("high") < lo, F.col("n")).otherwise(0)).alias("below"), F.sum(F.when(F.col("low") > hi, F.col("n")).otherwise(0)).alias("above"),
            F.min(F.when((F.col("low") < lo) & (F.col("high") >= lo), F.col("first"))).alias("cut_lo"), F.max(F.when((F.col("low") <= hi) & (F.col("high") > hi), F.col("first"))).alias("cut_hi")).orderBy("part").collect()
        cuts = [(F.col("part") == r.part) & F.col("place").between(r[c], r[c] + FENCE) & (F.col("num") < lo if c == "cut_lo" else F.col("num") > hi) for r in rows for c in ("cut_lo", "cut_hi") if r[c] is not None]
        if cuts:
            near = functools.reduce(lambda a, b: a | b, cuts)
            # whole blocks are counted by the fences; the rest is what of the cut ones lies beyond the bound
            got = {r.part: r for r in self.postings.filter((F.col("attr") == attr) & near).groupBy("part").agg(F.min(F.when(F.col("num") < lo, F.col("place"))).alias("from_lo"), F.max(F.when(F.col("num") < lo, F.col("place"))).alias("to_lo"), F.min(F.when(F.col("num") > hi, F.col("place"))).alias("from_hi")).collect()}
        below, inside, above = [], [], []
        for r in rows:
            own = got.get(r.part) if cuts else None
            a = r["first"] + r.below if own is None or own.to_lo is None else max(r["first"] + r.below, own.to_lo + 1)
            b = r["first"] + r.n - r.above if own is None or own.from_hi is None else min(r["first"] + r.n - r.above, own.from_hi)
            for runs, i, j in ((below, r["first"], a), (inside, a, b), (above, b, r["first"] + r.n)):
                if i < j:
                    runs.append(Run(r.part, i, j - i))
        return below, inside, above


def taken(runs: list[Run], start: int, n: int, backwards: bool = False) -> list[tuple[int, int, int]]:
    """The places (file, first, last) of entries number `start` to `start + n` of runs, from either end."""
    out, at = [], 0
    for r in reversed(runs) if backwards else runs:
        lo, hi = max(start, at), min(start + n, at + r.n)
        if lo < hi:
            i, j = lo - at, hi - at
            out.append((r.part, r.first + r.n - j, r.first + r.n - i - 1) if backwards else (r.part, r.first + i, r.first + j - 1))
        at += r.n
    return out


def at_places(places: list[tuple[int, int, int]]) -> Column:
    """The postings at these places; partition pruning by file, page pruning by place. The conditions are joined in pairs,
    pairs of pairs and so on: a list may stand in hundreds of files, and expressions nested as deep overflow the stack."""
    tests = [(F.col("part") == p) & F.col("place").between(i, j) for p, i, j in places] or [F.lit(False)]
    while len(tests) > 1:
        tests = [functools.reduce(lambda a, b: a | b, tests[i : i + 2]) for i in range(0, len(tests), 2)]
    return tests[0]


def rows_scanned(df: DataFrame) -> tuple[int, int]:
    """Rows and bytes that the scans of a collected frame have read, by the plan's own metrics."""

    def walk(node) -> tuple[int, int]:
        name = node.getClass().getSimpleName()
        if name == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if name.endswith("QueryStageExec"):
            return walk(node.plan())
        rows = size = 0
        if name == "FileSourceScanExec":
            metric = lambda k: node.metrics().apply(k).value() if node.metrics().contains(k) else 0
            rows, size = metric("numOutputRows"), metric("filesSize")
        children = node.children()
        for i in range(children.size()):
            a, b = walk(children.apply(i))
            rows, size = rows + a, size + b
        return rows, size

    return walk(df._jdf.queryExecution().executedPlan())
