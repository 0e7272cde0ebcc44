"""The user study on listings, with planted judges in the place of people, and the study of index subsets.

For each test query a list is pooled: the best rows of every measure, filled up with rows drawn by their key's hash.
Judges mark the rows of a list by a utility that follows the hidden demand of the planted log (the share of queries that
ask for a value in the long run, weighted by rarity) and noise. Each measure then orders the list, and the R metric tells
how far up the relevant rows stand.

All measures of all queries run as one batch over the relation. What comes to the driver is bounded by parameters: the
lists (queries x LIST rows) and the weights of the values that stand in queries or lists.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relrank import store
from relrank.functions.coefficients import bind
from relrank.operators import metrics, prep
from relrank.plans import topk
from relrank.query import Condition, Model, RankedQuery, text_key
from relrank.sources import logs, tables
from relrank.sources.stored import stored
from relrank.sources.tables import LINEITEM_TID, LISTINGS

ATTRS = ["city", "has_a", "has_b", "style"]
LOGGED, TESTS, JUDGES, LIST, BEST = 84, 8, 5, 25, 5
NOISE, RELEVANT = 0.3, 0.45
FRACTIONS, SEEDS = (0.1, 0.25, 0.5, 0.75, 1.0), (1, 2, 3, 4)
CLASSES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
#: The share of the planted log's queries that ask for a value, in the long run of its rule.
DEMAND = {("city", "NATION_0"): 3 / 7, ("city", "NATION_1"): 2 / 7, ("city", "NATION_2"): 2 / 7, ("has_a", "true"): 2 / 3, ("has_b", "true"): 1 / 7, ("style", "Brand#1"): 5 / 18, ("style", "Brand#2"): 5 / 18, ("style", "Brand#3"): 5 / 18}
_TID = (*LINEITEM_TID, *ATTRS)
_WEIGHTS = "measure string, attr string, val string, w double"


def _hash01(*parts: Column) -> Column:
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[p.cast("string") for p in parts])), 1, 8), 16, 10).cast("double") / F.lit(float(16**8))


def _log(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """Conditions of the logged queries, and of the test queries, which follow the same rule and aren't in the log."""
    c = logs.parse_log(logs.log_planted(spark, queries=LOGGED + TESTS))[0]
    asked = c.filter(F.col("query_id") >= LOGGED).select((F.col("query_id") - LOGGED).alias("query_id"), "attr", "val").distinct()
    return c.filter(F.col("query_id") < LOGGED), asked


def _local(df: DataFrame) -> DataFrame:
    """A result whose size is bounded by parameters, as local rows, so that later steps don't compute it again."""
    return df.sparkSession.createDataFrame(df.collect(), df.schema)


def _cells(df: DataFrame) -> DataFrame:
    """query_id, tid, attr, val of the rows of lists."""
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), text_key(F.col(a), df.schema[a].dataType).alias("val")) for a in ATTRS])
    return df.select("query_id", "tid", F.explode(cells).alias("c")).select("query_id", "tid", "c.*")


def _value_weights(rows: DataFrame, logged: DataFrame, values: DataFrame | None = None) -> DataFrame:
    """attr, val, idf, qf, rqf, qfidf of the values given (or all)."""
    w = prep.build_qfidf(prep.build_idf(rows, ATTRS), prep.build_qf(logged)).filter(F.col("attr").isin(ATTRS))
    w = w if values is None else w.join(F.broadcast(values), ["attr", "val"], "left_semi")
    return w.select("attr", "val", F.coalesce("idf", F.lit(0.0)).alias("idf"), "qf", "rqf", F.coalesce("qfidf", F.lit(0.0)).alias("qfidf"))


def _stacked(w: DataFrame, measures: dict[str, Column]) -> DataFrame:
    each = F.array(*[F.struct(F.lit(m).alias("measure"), "attr", "val", c.cast("double").alias("w")) for m, c in measures.items()])
    return w.select(F.explode(each).alias("x")).select("x.*")


def _utility(w: DataFrame) -> DataFrame:
    """attr, val, u of what judges look for."""
    known = F.create_map(*[x for (a, v), d in DEMAND.items() for x in (F.lit(f"{a}={v}"), F.lit(d))])
    top = w.agg(F.max("idf")).first()[0] or 1.0
    demand = F.coalesce(F.try_element_at(known, F.concat_ws("=", "attr", "val")), F.lit(0.0))
    return w.select("attr", "val", (demand * (0.5 + 0.5 * F.col("idf") / F.lit(top))).alias("u"))


def _best(rows: DataFrame, terms: DataFrame, attrs: list[str]) -> DataFrame:
    """The BEST rows of every query by every measure, in one batch. terms: query_id, measure, attr, val, w."""
    named = terms.select(F.concat_ws("|", F.col("query_id").cast("string"), "measure").alias("query_id"), "attr", "val", "w")
    out = topk.batch_topk(rows, _TID, named, attrs, BEST)
    return out.withColumn("query_id", F.split("query_id", "\\|")[0].cast("long")).select("query_id", *_TID).distinct()


def _filled(best: DataFrame, drawn: DataFrame) -> DataFrame:
    """Lists of LIST rows: the best, then drawn rows (query_id, key and attributes, draw) that are not among them."""
    both = best.withColumn("draw", F.lit("")).unionByName(drawn.join(best, ["query_id", *LINEITEM_TID], "left_anti"))
    place = F.row_number().over(Window.partitionBy("query_id").orderBy("draw", *LINEITEM_TID))
    lists = both.withColumn("_n", place).filter(F.col("_n") <= LIST)
    return _local(lists.select("query_id", F.concat_ws("-", *[text_key(F.col(c), lists.schema[c].dataType) for c in LINEITEM_TID]).alias("tid"), *ATTRS))


def _r_scores(lists: DataFrame, cells: DataFrame, weights: DataFrame, utility: DataFrame, measures: list[str]) -> DataFrame:
    """measure, query_id, user_id, r. `cells` are the values of the lists' rows that count; a measure without weights
    orders by hash alone."""
    every = lambda name, values: F.explode(F.array(*[F.lit(v) for v in values])).alias(name)
    score = cells.join(F.broadcast(weights), ["attr", "val"]).groupBy("query_id", "tid", "measure").agg(F.round(F.sum("w"), 10).alias("s"))
    rows = lists.select("query_id", "tid", every("measure", measures)).join(score, ["query_id", "tid", "measure"], "left")
    order = Window.partitionBy("query_id", "measure").orderBy(F.desc(F.coalesce("s", F.lit(0.0))), F.md5(F.concat_ws("|", "measure", "tid")))
    rows = rows.withColumn("rank", F.row_number().over(order))
    worth = cells.join(F.broadcast(utility), ["attr", "val"]).groupBy("query_id", "tid").agg(F.sum("u").alias("u"))
    seen = lists.select("query_id", "tid", every("user_id", range(JUDGES))).join(worth, ["query_id", "tid"], "left")
    seen = seen.withColumn("u", F.coalesce("u", F.lit(0.0)) + NOISE * _hash01(F.col("user_id"), F.col("query_id"), F.col("tid")))
    liked = F.row_number().over(Window.partitionBy("query_id", "user_id").orderBy(F.desc("u"), "tid"))
    seen = seen.withColumn("rel", (liked <= round(RELEVANT * LIST)).cast("int"))
    key = F.concat_ws("|", F.col("query_id").cast("string"), "measure")
    judged = seen.select("query_id", "tid", "user_id", "rel", every("measure", measures)).withColumn("query_id", key)
    r = metrics.r_metric(rows.withColumn("query_id", key), judged.drop("measure"))
    parts = F.split("query_id", "\\|", 2)
    return r.select(parts[1].alias("measure"), parts[0].cast("long").alias("query_id"), "user_id", "r")


def _few_answers(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame, DataFrame]:
    """Lists of the test queries, the cells that meet their conditions, weights by measure, utility, the log."""
    rows = store.listings(spark, sf_dir).select(*LINEITEM_TID, *ATTRS)
    logged, asked = _log(spark)
    asked = _local(asked)
    w = _local(_value_weights(rows, logged, asked.select("attr", "val").distinct()))
    weights = _stacked(w, {"overlap": F.lit(1.0), "idf": F.col("idf"), "qf": F.col("qf"), "qfidf": F.col("qfidf")})
    best = _best(rows, asked.join(weights, ["attr", "val"]), ATTRS)
    drawn = topk.random_topk(rows, _TID, TESTS * LIST)
    at = F.row_number().over(Window.orderBy("draw", *LINEITEM_TID)) - 1
    lists = _filled(best, drawn.withColumn("query_id", (at % TESTS).cast("long")))
    return lists, _local(_cells(lists).join(F.broadcast(asked), ["query_id", "attr", "val"], "left_semi")), weights, _utility(w), logged


def pooled_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _few_answers(spark, sf_dir)[0]


def quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean R of each measure, and of a random order, on queries with few answers."""
    lists, cells, weights, utility, _ = _few_answers(spark, sf_dir)
    scores = _r_scores(lists, cells, weights, utility, ["overlap", "idf", "qf", "qfidf", "random"])
    return scores.groupBy("measure").agg(F.round(F.avg("r"), 6).alias("mean_r"), F.count("*").alias("lists"))


def log_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean R of demand weights that are learnt from fractions of the log, over several draws of each."""
    lists, cells, _, utility, logged = _few_answers(spark, sf_dir)
    setups = [f"{f}|{s}" for f in FRACTIONS for s in SEEDS]
    part = logged.filter(F.col("val").isNotNull()).select("query_id", "attr", "val", F.explode(F.array(*[F.lit(x) for x in setups])).alias("measure"))
    fraction, seed = F.split("measure", "\\|")[0].cast("double"), F.split("measure", "\\|")[1]
    part = part.filter(_hash01(seed, F.col("query_id")) < fraction).distinct()
    rqf = part.groupBy("measure", "attr", "val").agg(F.count("*").alias("n"))
    weights = _local(rqf.select("measure", "attr", "val", (F.col("n") / F.max("n").over(Window.partitionBy("measure"))).alias("w")))
    scores = _r_scores(lists, cells, weights, utility, setups)
    return scores.groupBy(F.split("measure", "\\|")[0].cast("double").alias("fraction")).agg(F.round(F.avg("r"), 6).alias("mean_r"), F.count("*").alias("lists"))


def many_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean R of tie-breaks on queries that many rows satisfy: by demand, by rarity, and by commonness."""
    rows = store.listings(spark, sf_dir).select(*LINEITEM_TID, *ATTRS, "class").filter(F.col("class").isin(*CLASSES))
    logged, _ = _log(spark)
    # ln(rqf + 1) orders as the sum of logarithms of smoothed demand does: the denominators are the same for all rows
    ties = {"tie_qf": F.ln(F.col("rqf") + 1), "tie_idf_rare": F.col("idf"), "tie_idf_common": -F.col("idf")}
    w = _value_weights(rows, logged)
    open_terms = _stacked(w, ties)
    ids = F.explode(F.array(*[F.lit(i).cast("long") for i in range(len(CLASSES))])).alias("query_id")
    must = spark.createDataFrame([(i, m, "class", c, 1e6) for i, c in enumerate(CLASSES) for m in ties], "query_id long, " + _WEIGHTS)
    best = _best(rows, open_terms.select(ids, "*").unionByName(must), [*ATTRS, "class"])
    number = F.array_position(F.array(*[F.lit(c) for c in CLASSES]), F.col("class")) - 1
    draw = F.md5(F.concat_ws("|", *[text_key(F.col(c), rows.schema[c].dataType) for c in LINEITEM_TID]))
    drawn = rows.withColumn("draw", draw).withColumn("_n", F.row_number().over(Window.partitionBy("class").orderBy("draw", *LINEITEM_TID))).filter(F.col("_n") <= LIST)
    lists = _filled(best, drawn.select(number.cast("long").alias("query_id"), *_TID, "draw"))
    cells = _local(_cells(lists))
    w = _local(w.join(F.broadcast(cells.select("attr", "val").distinct()), ["attr", "val"], "left_semi"))
    scores = _r_scores(lists, cells, _stacked(w, ties), _utility(w), [*ties, "random"])
    return scores.groupBy("measure").agg(F.round(F.avg("r"), 6).alias("mean_r"), F.count("*").alias("lists"))


def _flag_model(rows: DataFrame, logged: DataFrame, attrs: list[str], numeric: tuple[str, ...] = ()) -> Model:
    w = prep.build_qfidf(prep.build_idf(rows, attrs), prep.build_qf(logged))
    return Model(w, 0, {a: prep.density(rows, a) for a in numeric})


def price_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A price and a rare flag: the mean score of rows with the flag at any price, and of rows at the price without it."""
    rows = store.listings(spark, sf_dir)
    q = RankedQuery.of(Condition.between("price", 20000, 40000), Condition.eq("has_a", True))
    model = _flag_model(rows, _log(spark)[0], ["has_a"], ("price",))
    near = F.col("price").between(20000, 40000)
    scores = {m: bind(rows, q, LISTINGS, model, m).total(rows) for m in ("overlap", "idf")}
    each = F.array(*[F.struct(F.lit(m).alias("measure"), s.alias("s")) for m, s in scores.items()])
    out = rows.filter(near | F.col("has_a")).select("has_a", near.alias("in_range"), F.explode(each).alias("x"))
    return out.groupBy("x.measure", "has_a", "in_range").agg(F.count("*").alias("n"), F.round(F.avg("x.s"), 6).alias("mean_score"))


def flag_flag(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two flags, about equally rare, one asked for much more often: the score of each combination."""
    rows = store.listings(spark, sf_dir).select(*LINEITEM_TID, "has_a", "has_b")
    q = RankedQuery.of(Condition.eq("has_a", True), Condition.eq("has_b", True))
    model = _flag_model(rows, _log(spark)[0], ["has_a", "has_b"])
    scores = {m: bind(rows, q, LISTINGS, model, m).total(rows) for m in ("idf", "qf")}
    each = F.array(*[F.struct(F.lit(m).alias("measure"), s.alias("s")) for m, s in scores.items()])
    out = rows.groupBy("has_a", "has_b").agg(F.count("*").alias("n")).select("*", F.explode(each).alias("x"))
    return out.select("x.measure", "has_a", "has_b", "n", F.round("x.s", 6).alias("score"))


#: Attributes of listings that drawn queries use, and how many queries there are.
DRAWN, QUERIES = ["city", "has_a", "has_b", "has_c", "bedrooms", "style", "class"], 25


def subset_study(spark: SparkSession, sf_dir: str, queries: int = QUERIES, conditions: int = 4, k: int = 10) -> list[tuple]:
    """For drawn queries on so many attributes each, the rows that lock-step reading by demand touches with every subset
    of them indexed: query_id, attributes of the subset, rows touched, rows of the relation, stopped before the end."""

    def make() -> list[tuple]:
        rows = store.listings(spark, sf_dir)
        w = stored(prep.build_qfidf(prep.build_idf(rows, DRAWN), prep.build_qf(_log(spark)[0])), "weights-drawn")
        asked: dict[int, list] = {}
        for r in topk.drawn_queries(rows, LINEITEM_TID, w.select("attr", "val", F.col("qfidf").alias("idf")), DRAWN, queries, sizes=(conditions, conditions)).collect():
            asked.setdefault(r.query_id, []).append((r.attr, r.val, r.w))
        n, out = rows.count(), []
        for q, profiles in sorted(topk.batch_subset_profiles(rows, LINEITEM_TID, {q: sorted(own) for q, own in asked.items()}, k).items()):
            out += [(q, subset, seen if at is not None else n, n, at is not None) for subset, (at, _, seen) in profiles.items()]
        return out

    return store.once(spark, sf_dir, f"subsets-{queries}-{conditions}-{k}", make)


def index_subsets(size: int, queries: int = QUERIES):
    """With `size` of four attributes indexed, over drawn queries: the mean share of the relation that is touched by the
    best choice for each query, found by trying all, and by a random one, and how many queries stop early."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        by: dict[int, list] = {}
        for q, subset, cost, n, stopped in subset_study(spark, sf_dir, queries):
            if len(subset) == size:
                by.setdefault(q, []).append((cost / max(n, 1), subset, stopped))
        rows = []
        for choice, pick in (("best", min), ("random", lambda x: sorted(x, key=lambda y: hashlib.md5("|".join(y[1]).encode()).digest())[0])):
            chosen = [pick(x) for x in by.values()]
            rows.append((choice, len(chosen), round(sum(x[0] for x in chosen) / max(len(chosen), 1), 6), sum(x[2] for x in chosen)))
        return spark.createDataFrame(rows, "choice string, queries long, share double, stopped long")

    return run


def queries() -> dict:
    found = {f"e7_n{size}": index_subsets(size) for size in (1, 2, 3, 4)}
    return found | {"pooled_lists": pooled_lists, "e1_quality": quality, "e2_log_size": log_size, "e3_many": many_answers, "e4_price_flag": price_flag, "e4_flag_flag": flag_flag}
