"""Side tables of the given relations, made once for a session and a folder of tables, and read by every query after:
value weights, densities, pairs, the parsed log, demand, and indexes. This is the pre-processing half of the engine; what
a query then does is a look-up and an evaluation."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relrank.operators import prep
from relrank.plans.index import Index
from relrank.query import Model, RelationProfile
from relrank.sources import logs, tables
from relrank.sources.stored import stored

_MADE: dict[tuple, object] = {}
#: Seconds that each side table took to make, by its name.
SECONDS: dict[tuple, float] = {}


def once(spark: SparkSession, sf_dir: str, name: str, make: Callable):
    """What `make` gives, made at the first call for this session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _MADE:
        began = time.perf_counter()
        _MADE[key] = make()
        SECONDS[key] = time.perf_counter() - began
    return _MADE[key]


def _weights(idf: DataFrame) -> DataFrame:
    """Weights without a log."""
    return idf.withColumns({"rqf": F.lit(0).cast("long"), "rqf_max": F.lit(0).cast("long"), "qf": F.lit(0.0), "qf_smooth": F.lit(1.0), "qfidf": F.col("idf")})


def relation_model(spark: SparkSession, sf_dir: str, name: str, df: DataFrame, profile: RelationProfile) -> Model:
    """Rarities of all attributes of a relation."""

    def make() -> Model:
        weights = stored(_weights(prep.build_idf(df, list(profile.categorical))), f"weights-{name}", ["attr", "val"])
        return Model(weights, df.count(), {a: prep.density(df, a) for a in profile.numeric})

    return once(spark, sf_dir, f"model-{name}", make)


def lineitem_model(spark: SparkSession, sf_dir: str) -> Model:
    return relation_model(spark, sf_dir, "lineitem", tables.read(spark, sf_dir, "lineitem"), tables.LINEITEM)


def lineitem_index(spark: SparkSession, sf_dir: str) -> Index:
    return once(spark, sf_dir, "index-lineitem", lambda: Index.build(tables.read(spark, sf_dir, "lineitem"), tables.LINEITEM))


def conditions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The parsed log of baskets."""
    return once(spark, sf_dir, "conditions", lambda: stored(logs.parse_log(logs.log_baskets(spark, sf_dir))[0], "conditions"))


def demand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return once(spark, sf_dir, "demand", lambda: stored(prep.build_qf(conditions(spark, sf_dir)), "demand", ["attr", "val"]))


def pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return once(spark, sf_dir, "pairs", lambda: stored(prep.build_pairs(conditions(spark, sf_dir), demand(spark, sf_dir)), "pairs", ["attr", "q"]))


def part_model(spark: SparkSession, sf_dir: str, with_pairs: bool = False) -> Model:
    """Rarities, demand, densities of the data and the log, and on request pairs of the parts."""

    def make() -> Model:
        part, log, qf = tables.read(spark, sf_dir, "part"), conditions(spark, sf_dir), demand(spark, sf_dir)
        weights = stored(prep.build_qfidf(prep.build_idf(part, list(tables.PART.categorical)), qf), "weights-part", ["attr", "val"])
        top = qf.agg(F.max("rqf_max")).first()[0] or 0
        found = {a: prep.density(prep.points(log, a), "v") for a in tables.PART.numeric}
        return Model(weights, part.count(), {a: prep.density(part, a) for a in tables.PART.numeric}, found, None, float(top))

    model = once(spark, sf_dir, "model-part", make)
    return Model(model.weights, model.n, model.data, model.log, pairs(spark, sf_dir) if with_pairs else None, model.rqf_max)


def part_index(spark: SparkSession, sf_dir: str) -> Index:
    return once(spark, sf_dir, "index-part", lambda: Index.build(tables.read(spark, sf_dir, "part"), tables.PART))


def listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The view of listings, materialised."""
    return once(spark, sf_dir, "listings", lambda: stored(tables.listings(spark, sf_dir), "listings"))


def listings_index(spark: SparkSession, sf_dir: str) -> Index:
    return once(spark, sf_dir, "index-listings", lambda: Index.build(listings(spark, sf_dir), tables.LISTINGS))
