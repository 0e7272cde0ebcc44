"""Registered queries of the ranking engine and their SQL oracles."""

from __future__ import annotations

import statistics
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relrank import experiments, store
from relrank.functions.coefficients import Bound, bind, bucketed
from relrank.operators import metrics, prep
from relrank.operators.text import text_cosine
from relrank.plans import topk
from relrank.plans.index import Index
from relrank.query import Condition, Model, RankedQuery
from relrank.sources import logs, tables
from relrank.sources.stored import stored
from relrank.sources.tables import LINEITEM, LINEITEM_TID, PART, read
from relrank.streaming import workload

TID = LINEITEM_TID
ATTRS = ["l_returnflag", "l_linestatus", "l_linenumber", "l_discount", "l_tax"]
SIX = RankedQuery.of(Condition.eq("l_returnflag", "R"), Condition.eq("l_linestatus", "F"), Condition.eq("l_linenumber", 3), Condition.eq("l_quantity", 17.0), Condition.eq("l_discount", 0.03), Condition.eq("l_tax", 0.05))
TWO = RankedQuery.of(Condition.eq("l_returnflag", "R"), Condition.eq("l_linestatus", "F"))
PARTS = RankedQuery.of(Condition.eq("p_brand", "Brand#1"), Condition.eq("p_type", "PROMO"))


def _lineitem(spark, d) -> DataFrame:
    return read(spark, d, "lineitem")


def _bound(spark, d, query: RankedQuery, measure: str = "idf", **options) -> tuple[DataFrame, Bound]:
    df = _lineitem(spark, d)
    return df, bind(df, query, LINEITEM, store.lineitem_model(spark, d), measure, **options)


def _indexed(spark, d, query: RankedQuery, measure: str = "idf") -> tuple[Index, Bound]:
    return store.lineitem_index(spark, d), _bound(spark, d, query, measure)[1]


def _demand(spark, d, pairs: bool = False) -> tuple[DataFrame, Model]:
    return read(spark, d, "part"), store.part_model(spark, d, pairs)


def _scan(query, measure="idf", **options):
    def run(spark: SparkSession, d: str) -> DataFrame:
        df, b = _bound(spark, d, query, measure)
        return topk.scan_topk(df, b, **options).select("rank", *TID, "score")

    return run


def _parts(measure):
    def run(spark, d):
        part, model = _demand(spark, d, measure == "cooccur")
        return topk.scan_topk(part, bind(part, PARTS, PART, model, measure)).select("rank", "p_partkey", "score")

    return run


def _waves(query, measure="idf", **options):
    def run(spark, d):
        return topk.threshold_topk(*_indexed(spark, d, query, measure), **options)[0].select("rank", *TID, "score")

    return run


SIZE = RankedQuery.of(Condition.eq("p_size", 20.0))


def _part_waves(measure, query=PARTS):
    def run(spark, d):
        part, model = _demand(spark, d, measure == "cooccur")
        return topk.threshold_topk(store.part_index(spark, d), bind(part, query, PART, model, measure), block=64)[0].select("rank", "p_partkey", "score")

    return run


NUMERIC = RankedQuery.of(Condition.eq("l_extendedprice", 30000.0))
MIXED = RankedQuery.of(Condition.eq("l_returnflag", "R"), Condition.eq("l_linenumber", 3), Condition.eq("l_extendedprice", 30000.0))
SETS = RankedQuery.of(Condition.isin("l_linenumber", 1, 3, 5), Condition.eq("l_returnflag", "R"))
SIDES = RankedQuery.from_sql("SELECT * FROM lineitem WHERE l_extendedprice >= 20000 AND l_extendedprice < 40000 AND l_returnflag = 'R'")
RANGE = RankedQuery.of(Condition.between("l_extendedprice", 20000, 40000), Condition.eq("l_returnflag", "R"))


def idf_weights(spark, d):
    return prep.build_idf(_lineitem(spark, d), list(LINEITEM.categorical)).select("attr", "val", "freq", "n", F.round("idf", 6).alias("idf"))


def kernel_idf_points(spark, d):
    points = spark.createDataFrame([(float(x),) for x in (50000, 100000, 150000, 200000, 450000)], "q double")
    return prep.kernel_idf_exact(read(spark, d, "orders"), "o_totalprice", points).select("q", F.round("idf", 6).alias("idf"))


def smooth_hist(spark, d):
    return prep.build_smooth(read(spark, d, "part"), "p_size", h=2.0, bins_per_h=4).select("bin", F.round("center", 6).alias("center"), "cnt", F.round("idf", 6).alias("idf"))


def _demand_now(spark, d) -> DataFrame:
    """Demand computed from the given tables at every call: these queries' result is the weights themselves, and a side
    table of an earlier call would answer without looking at the data."""
    return prep.build_qf(logs.parse_log(logs.log_baskets(spark, d))[0])


def qf_weights(spark, d):
    return _demand_now(spark, d).select("attr", "val", "rqf", "rqf_max", F.round("qf", 6).alias("qf"), F.round("qf_smooth", 6).alias("qf_smooth"))


def qfidf_weights(spark, d):
    weights = prep.build_qfidf(prep.build_idf(read(spark, d, "part"), list(PART.categorical)), _demand_now(spark, d))
    return weights.select("attr", "val", "freq", "rqf", F.round("idf", 6).alias("idf"), F.round("qf_smooth", 6).alias("qf_smooth"), F.round("qfidf", 6).alias("qfidf"))


def part_size(measure):
    def run(spark, d):
        part, model = _demand(spark, d)
        return topk.scan_topk(part, bind(part, SIZE, PART, model, measure)).select("rank", "p_partkey", "score")

    return run


def jaccard_pairs(spark, d):
    return store.pairs(spark, d).select("attr", "t", "q", "n_both", "n_either", F.round("jaccard", 6).alias("jaccard"), F.round("coeff", 6).alias("coeff"))


def fpgrowth_pairs(spark, d):
    c = store.conditions(spark, d)
    return prep.build_pairs(c, store.demand(spark, d), miner="fpgrowth").select("attr", "t", "q", "n_both", "n_either", F.round("jaccard", 6).alias("jaccard"), F.round("coeff", 6).alias("coeff"))


def sequence_pairs(spark, d):
    return prep.pairs_from_sequences(logs.log_events(spark, d))


def expert_topk(spark, d):
    df, b = _bound(spark, d, RankedQuery.of(Condition.eq("l_returnflag", "R"), Condition.eq("l_linenumber", 3)), "expert", expert={("l_returnflag", "R"): 2.0, ("l_linenumber", 3): 1.5})
    return topk.scan_topk(df, b).select("rank", *TID, "score")


def bucket_topk(method):
    def run(spark, d):
        df = read(spark, d, "orders")
        rows = df.select("o_orderkey", F.round(bucketed(df, "o_totalprice", 150000.0, 20, method), 10).alias("_s"))
        return topk._finish(rows, ("o_orderkey",), 10)

    return run


def tfidf_cosine(spark, d):
    return text_cosine(read(spark, d, "documents"), read(spark, d, "benchmark"), 5)


def score_classes(spark, d):
    return topk.score_classes(*_bound(spark, d, SIX))


def tie_qf(spark, d):
    part, model = _demand(spark, d)
    b = bind(part, RankedQuery.of(Condition.eq("p_type", "PROMO")), PART, model, "idf")
    return topk.topk_with_ties(part, b, model.weights, ["p_name", "p_brand"], "qf", model.rqf_max)


def tie_idf(how):
    def run(spark, d):
        df, b = _bound(spark, d, TWO)
        return topk.topk_with_ties(df, b, store.lineitem_model(spark, d).weights, ["l_linenumber", "l_quantity"], how)

    return run


def many_answers(spark, d):
    part, model = _demand(spark, d)
    return topk.rank_many(part, RankedQuery.of(Condition.eq("p_type", "PROMO")), ("p_partkey",), model.weights, ["p_brand"], "qf", model.rqf_max)


def access_profile(spark, d):
    return topk.access_profile(*_indexed(spark, d, SIX))


def block_topk(spark, d):
    return topk.block_topk(*_indexed(spark, d, SIX))[0].select("rank", *TID, "score")


def other_plan(plan):
    def run(spark, d):
        return plan(*_bound(spark, d, SIX)).select("rank", *TID, "score")

    return run


def inverted(spark, d):
    return topk.inverted_topk(*_indexed(spark, d, SIX)).select("rank", *TID, "score")


def signature_sets(spark, d):
    return topk.signature_topk(*_bound(spark, d, SETS)).select("rank", *TID, "score")


def threshold_ties(spark, d):
    ties = topk.Ties(store.lineitem_model(spark, d).weights, ["l_linenumber", "l_quantity"], "idf_rare")
    return topk.threshold_topk(*_indexed(spark, d, TWO), ties=ties)[0].select("rank", *TID, "score", "tie")


def tie_numeric(spark, d):
    """Two conditions, and a number among what they leave open as the tie-break."""
    df, b = _bound(spark, d, TWO)
    model = store.lineitem_model(spark, d)
    return topk.topk_with_ties(df, b, model.weights, ["l_linenumber", "l_extendedprice"], "idf_rare", data=model.data)


def access_counts(spark, d):
    """What the waves read for one query list by list, how many different rows were looked up, and of how many."""
    index, b = _indexed(spark, d, SIX)
    _, seen = topk.threshold_topk(index, b, policy="rarest")
    rows = spark.createDataFrame(sorted(seen.lists.items()), "attr string, entries long")
    return rows.withColumns({"distinct_tuples": F.lit(seen.distinct(index)).cast("long"), "n": F.lit(index.n).cast("long")})


def vector_topk(spark, d):
    e = read(spark, d, "embeddings")
    return topk.vector_topk(e, e.filter("vec_id = 0").first()["embedding"])


#: All eleven columns of the fact table as categories, as the published experiments take theirs.
COLUMNS = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]


def drawn(least: int, most: int, k: int = 10, n: int = 100):
    """n queries, each on a number of attributes from `least` to `most`; attributes and values are drawn from the data."""

    def run(spark, d):
        df = _lineitem(spark, d)
        weights = store.once(spark, d, "weights-columns", lambda: stored(prep.build_idf(df, COLUMNS), "weights-columns", ["attr", "val"]))
        return topk.batch_topk(df, TID, topk.drawn_queries(df, TID, weights, COLUMNS, n, sizes=(least, most)), COLUMNS, k)

    return run


def fixed_batch(spark, d):
    """20 queries on the same four attributes."""
    df, attrs = _lineitem(spark, d), ATTRS[:4]
    return topk.batch_topk(df, TID, topk.drawn_queries(df, TID, store.lineitem_model(spark, d).weights, attrs, 20), attrs, 10)


def skew(z: float, n: int = 100):
    """n queries on 1 to 5 attributes of a view whose values follow a power law."""

    def run(spark, d):
        attrs = [f"z_{a}" for a in tables.SKEWED]
        df = store.once(spark, d, f"skew-{z}", lambda: stored(tables.skewed(_lineitem(spark, d), TID, tables.SKEWED, z), "skew"))
        return topk.batch_topk(df, TID, topk.drawn_queries(df, TID, prep.build_idf(df, attrs), attrs, n, sizes=(1, 5)), attrs, 10)

    return run


def boolean_select(spark, d):
    return topk.boolean_select(_lineitem(spark, d), RankedQuery.of(*SIX.conditions[:3], Condition.between("l_extendedprice", 20000, 40000))).select(*TID)


def random_topk(spark, d):
    return topk.random_topk(_lineitem(spark, d), TID, 25)


def _judged(spark, d):
    ranked = drawn(3, 3)(spark, d).select("query_id", "rank", F.concat_ws("-", *[F.col(c).cast("string") for c in TID[:4]]).alias("tid"))
    rel = (F.conv(F.substring(F.md5(F.concat_ws("|", F.col("query_id").cast("string"), "tid")), 1, 4), 16, 10).cast("long") < 30000).cast("int")
    return ranked, ranked.select("query_id", F.lit(1).cast("long").alias("user_id"), "tid", rel.alias("rel")).distinct()


def r_metric(spark, d):
    return metrics.r_metric(*_judged(spark, d)).select("query_id", "user_id", F.round("r", 6).alias("r"))


def log_sample_qf(spark, d):
    return prep.build_qf(prep.sample_log(store.conditions(spark, d), 0.25)).select("attr", "val", "rqf")


def star_topk(spark, d):
    df = store.listings(spark, d)
    q = RankedQuery.of(Condition.eq("city", "NATION_1"), Condition.eq("class", "PROMO"), Condition.eq("bedrooms", 3))
    return topk.scan_topk(df, bind(df, q, tables.LISTINGS, store.relation_model(spark, d, "listings", df, tables.LISTINGS), "idf")).select("rank", *TID, "score")


def parse_log(spark, d):
    return store.conditions(spark, d).select("query_id", "attr", "op", "val", "lo", "hi")


def windows(spark, d):
    return workload.windowed_rqf(logs.log_events(spark, d), "1 day")


def time_ratios(spark: SparkSession, sf_dir: str, queries: int = 5, k: int = 10) -> dict[str, dict]:
    """For drawn queries on 1 to 5 attributes: seconds of the waves over seconds of the scan, the share of the rows that
    the waves look up, and the share of rows and postings that their scans read; medians over the queries, by measure."""
    df, index = _lineitem(spark, sf_dir), store.lineitem_index(spark, sf_dir)
    model, attrs, out = store.lineitem_model(spark, sf_dir), list(LINEITEM.categorical), {}
    kinds = {a: df.schema[a].dataType.typeName() for a in attrs}
    value = lambda a, v: float(v) if kinds[a] == "double" else int(v) if kinds[a] in ("integer", "long") else v
    attrs = [a for a in attrs if not kinds[a].startswith("timestamp")]
    for m in range(1, 6):
        asked: dict[int, list] = {}
        for r in topk.drawn_queries(df, TID, model.weights, attrs, queries, sizes=(m, m)).select("query_id", "attr", "val").collect():
            asked.setdefault(r.query_id, []).append(Condition.eq(r.attr, value(r.attr, r.val)))
        for measure in ("overlap", "idf"):
            ratio, looked, read = [], [], []
            for conditions in asked.values():
                b = bind(df, RankedQuery.of(*conditions, k=k), LINEITEM, model, measure)
                began = time.perf_counter()
                topk.scan_topk(df, b).collect()
                scan, began = time.perf_counter() - began, time.perf_counter()
                got, seen = topk.threshold_topk(index, b, policy="rarest")
                got.collect()
                ratio.append((time.perf_counter() - began) / scan)
                looked.append(seen.distinct(index) / index.n)
                read.append(seen.rows_read / index.n)
            out[f"{measure}_w{m}"] = {"time_ratio": round(statistics.median(ratio), 2), "looked_up": round(statistics.median(looked), 5), "rows_read": round(statistics.median(read), 3)}
    return out


def queries() -> dict:
    out = {
        "overlap_topk": _scan(SIX, "overlap"), "idf_weights": idf_weights, "idf_topk": _scan(SIX), "kernel_idf_points": kernel_idf_points, "numeric_idf_topk": _scan(NUMERIC), "smooth_hist": smooth_hist,
        "qf_weights": qf_weights, "qf_topk": _parts("qf"), "qf_numeric_topk": part_size("qf"), "qfidf_numeric_topk": part_size("qfidf"), "qfidf_weights": qfidf_weights, "qfidf_topk": _parts("qfidf"), "in_set_max": _scan(SETS), "in_set_avg": _scan(SETS, set_agg="avg"),
        "range_grid": _scan(RANGE, range_max="grid"), "range_clamp": _scan(RANGE), "two_sided_range": _scan(SIDES), "mixed_topk": _scan(MIXED), "jaccard_pairs": jaccard_pairs, "fpgrowth_pairs": fpgrowth_pairs, "cooccur_topk": _parts("cooccur"), "sequence_pairs": sequence_pairs,
        "expert_topk": expert_topk, "bucket_width_topk": bucket_topk("width"), "bucket_depth_topk": bucket_topk("depth"), "tfidf_cosine": tfidf_cosine, "score_classes": score_classes, "tie_qf": tie_qf, "tie_idf_rare": tie_idf("idf_rare"),
        "tie_idf_common": tie_idf("idf_common"), "tie_numeric": tie_numeric, "many_answers": many_answers, "threshold_overlap": _waves(SIX, "overlap"), "threshold_idf": _waves(SIX), "threshold_qf": _part_waves("qf"), "threshold_qfidf": _part_waves("qfidf"), "threshold_numeric": _waves(MIXED),
        "threshold_qf_numeric": _part_waves("qf", SIZE), "threshold_range": _waves(RANGE), "threshold_partial_index": _waves(SIX, indexed=["l_quantity", "l_discount"]), "threshold_in_set": _waves(SETS), "threshold_cooccur": _part_waves("cooccur"), "threshold_rarest": _waves(SIX, policy="rarest"),
        "threshold_steepest": _waves(SIX, policy="steepest"), "threshold_dedupe": _waves(SIX, dedupe=True), "threshold_ties": threshold_ties, "access_profile": access_profile, "access_counts": access_counts, "full_first_topk": _scan(SETS, full_first=True),
        "block_topk": block_topk, "inverted_topk": inverted, "signature_topk": other_plan(topk.signature_topk), "signature_sets": signature_sets, "full_sort_topk": other_plan(topk.full_sort_topk), "vector_topk": vector_topk, "batch_topk": fixed_batch,
        "boolean_select": boolean_select, "random_topk": random_topk, "r_metric": r_metric, "log_sample_qf": log_sample_qf, "star_topk": star_topk, "parse_log": parse_log, "stream_qf_windows": windows,
    }
    out |= {f"e5_w{m}": drawn(m, m) for m in range(1, 6)} | {f"e6_k{k}": drawn(1, 5, k) for k in (1, 10, 50, 100, 500)} | {f"e8_skew_z{str(z).replace('.', '')}": skew(z) for z in (0.5, 1.0, 2.0, 3.0)}
    return out | experiments.queries()


def oracle_sql() -> dict[str, str]:
    from relrank import oracle_texts

    return oracle_texts.oracle_sql()
