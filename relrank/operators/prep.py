"""Side tables that scores are made of: value rarity, value demand, densities, pairs of values."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relrank.query import BINS_PER_H, MOST_POINTS, Model, RelationProfile, Smooth, number, text_key

#: Columns with at most so many different values are smoothed value by value, not by bins.
FEW_VALUES = 4096
_DENSITY = "kind string, attr string, h double, n long, low double, high double, width double, peak double, `values` array<double>, counts array<double>"


def build_idf(df: DataFrame, attrs: list[str]) -> DataFrame:
    """attr, val, freq, n, idf for all values of the attributes, in one scan: rows are unpivoted, counted within tasks,
    and only counts are shuffled. n counts all rows (one more count, from the files' footers where they tell), nulls
    have no frequency."""
    if not attrs:
        return df.sparkSession.createDataFrame([], "attr string, val string, freq long, n long, idf double")
    n = F.lit(df.count()).cast("long")
    cells = F.array(*[F.struct(F.lit(a).alias("attr"), text_key(F.col(a), df.schema[a].dataType).alias("val")) for a in attrs])
    counts = df.select(F.explode(cells).alias("c")).filter(F.col("c.val").isNotNull()).groupBy("c.attr", "c.val").agg(F.count("*").alias("freq"))
    return counts.select("attr", "val", "freq", n.alias("n"), F.ln(n / F.col("freq")).alias("idf"))


def bandwidth(df: DataFrame, attr: str, h: float | None = None) -> tuple[float | None, int, float | None, float | None]:
    """h (1.06 sigma n^-1/5 unless given; None for a constant column), n, least and greatest value."""
    x = number(F.col(attr), df.schema[attr].dataType)
    r = df.agg(F.stddev_samp(x), F.count(F.lit(1)), F.min(x), F.max(x), F.count(x)).first()
    own = h if h is not None else 1.06 * r[0] * r[4] ** -0.2 if r[0] else None
    return own, r[1], r[2], r[3]


def value_counts(df: DataFrame, attr: str) -> DataFrame:
    return df.select(number(F.col(attr), df.schema[attr].dataType).alias("v")).filter(F.col("v").isNotNull()).groupBy("v").agg(F.count("*").alias("cnt"))


def density(df: DataFrame, attr: str, h: float | None = None) -> Smooth:
    """The smoothed density of an attribute as a table of bounded size: its values if they are few, else bins of a
    sixteenth of the bandwidth, wider if the column's span takes more than MOST_POINTS of them. Two scans of one column."""
    own, n, low, high = bandwidth(df, attr, h)
    if own is None or low is None:
        return Smooth(None, n, low=low, high=high)
    values = value_counts(df, attr)
    got = values.limit(FEW_VALUES + 1).toArrow() if values.limit(FEW_VALUES + 1).count() <= FEW_VALUES else None
    width = None
    if got is None:
        width = max(own / BINS_PER_H, (high - low) / (MOST_POINTS - 2))
        bins = values.groupBy(F.floor((F.col("v") - F.lit(low)) / F.lit(width)).alias("bin")).agg(F.sum("cnt").alias("cnt"))
        got = bins.select((F.lit(low) + (F.col("bin") + 0.5) * F.lit(width)).alias("v"), "cnt").toArrow()
    v, cnt = got["v"].to_numpy(), got["cnt"].to_numpy().astype(float)
    order = np.argsort(v)
    out = Smooth(own, n, v[order], cnt[order], low, high, width)
    out.peak = _peak(out)
    return out


def _peak(s: Smooth) -> float:
    """The largest kernel sum at any of the values; over bins by a convolution."""
    if s.width is None:
        return float(s.rqf(s.values).max())
    dense = np.zeros(int(round((s.values[-1] - s.values[0]) / s.width)) + 1)
    dense[np.round((s.values - s.values[0]) / s.width).astype(int)] = s.counts
    reach = math.ceil(8 * s.h / s.width)
    kernel = np.exp(-0.5 * (np.arange(-reach, reach + 1) * s.width / s.h) ** 2)
    return float(np.convolve(dense, kernel, "same").max()) if len(dense) >= len(kernel) else float(s.rqf(s.values).max())


def kernel_idf_exact(df: DataFrame, attr: str, points: DataFrame, h: float | None = None) -> DataFrame:
    """q, idf: log of n over the kernel sum over all rows, at each point: the definition, for tests and for measuring
    what the tables are worth. Points without data nearby get a large finite weight: the sum is taken relative to the
    nearest value."""
    own, n, _, _ = bandwidth(df, attr, h)
    near = value_counts(df, attr).crossJoin(F.broadcast(points.select("q").distinct()))
    z = F.pow((F.col("v") - F.col("q")) / F.lit(own), 2) / 2
    least = near.groupBy("q").agg(F.min(z).alias("least"))
    total = near.join(F.broadcast(least), "q").groupBy("q").agg(F.first("least").alias("least"), F.sum(F.col("cnt") * F.exp(F.col("least") - z)).alias("s"))
    return total.select("q", (F.lit(math.log(n)) + F.col("least") - F.ln("s")).alias("idf"))


def build_smooth(df: DataFrame, attr: str, h: float | None = None, bins_per_h: int = 16, cut: int = 4) -> DataFrame:
    """bin, center, cnt, mass, idf: values are counted by bin and the kernel is applied to the bins. One scan, then
    work in proportion to the number of bins; the convolution spreads every bin by an equi-join on bin numbers."""
    own, n, low, _ = bandwidth(df, attr, h)
    if own is None:  # a constant column: one bin, no rarity
        only = df.filter(F.col(attr).isNotNull()).groupBy(F.lit(0).cast("long").alias("bin")).agg(F.count("*").alias("cnt"))
        return only.select("bin", F.lit(low).cast("double").alias("center"), "cnt", F.col("cnt").cast("double").alias("mass"), (F.lit(math.log(max(n, 1))) - F.ln("cnt")).alias("idf"))
    width = own / bins_per_h
    x = number(F.col(attr), df.schema[attr].dataType)
    bins = df.filter(x.isNotNull()).select(F.floor((x - F.lit(low)) / F.lit(width)).alias("bin")).groupBy("bin").agg(F.count("*").alias("cnt"))
    reach = cut * bins_per_h
    step = F.col("d") / F.lit(float(bins_per_h))
    spread = bins.withColumn("d", F.explode(F.sequence(F.lit(-reach), F.lit(reach)))).select((F.col("bin") + F.col("d")).alias("bin"), (F.col("cnt") * F.exp(-0.5 * step * step)).alias("m"))
    mass = spread.groupBy("bin").agg(F.sum("m").alias("mass"))
    return bins.join(mass, "bin").select("bin", (F.lit(low) + (F.col("bin") + 0.5) * F.lit(width)).alias("center"), "cnt", "mass", (F.lit(math.log(n)) - F.ln("mass")).alias("idf"))


def smooth_error(df: DataFrame, attr: str, bins_per_h: int = 16) -> float:
    """The largest difference of the histogram's and the exact weight at the bins' centres."""
    hist = build_smooth(df, attr, bins_per_h=bins_per_h)
    exact = kernel_idf_exact(df, attr, hist.select(F.col("center").alias("q")))
    return hist.join(exact, hist["center"] == exact["q"]).agg(F.max(F.abs(hist["idf"] - exact["idf"]))).first()[0]


def build_qf(conditions: DataFrame, scope: str = "workload", count_repeats: bool = False) -> DataFrame:
    """attr, val, rqf, rqf_max, qf, qf_smooth from the parsed log. The greatest frequency is that of the workload, or
    of the attribute (scope='attribute'); a value counts once in a query unless count_repeats."""
    rows = conditions.filter(F.col("val").isNotNull()).select("query_id", "attr", "val")
    rows = rows if count_repeats else rows.distinct()
    rqf = rows.groupBy("attr", "val").agg(F.count("*").alias("rqf"))
    # the frequencies are few beside the log; the greatest is a sum over them, not a window over all in one task. Nothing
    # runs here: both sides of the join have the counts' exchange in common, so that the log is read once
    if scope == "attribute":
        top = rqf.groupBy("attr").agg(F.max("rqf").alias("rqf_max"))
        rqf = rqf.join(top, "attr")
    else:
        rqf = rqf.crossJoin(F.broadcast(rqf.agg(F.coalesce(F.max("rqf"), F.lit(0)).alias("rqf_max"))))
    return rqf.select("attr", "val", "rqf", "rqf_max", (F.col("rqf") / F.col("rqf_max")).alias("qf"), ((F.col("rqf") + 1) / (F.col("rqf_max") + 1)).alias("qf_smooth"))


def build_qfidf(idf: DataFrame, qf: DataFrame) -> DataFrame:
    """All weights of a value. A value that was never asked for has rqf 0 and the smoothed share of one count."""
    top = qf.agg(F.coalesce(F.max("rqf_max"), F.lit(0)).alias("rqf_max"))
    both = idf.join(qf.drop("rqf_max"), ["attr", "val"], "full").crossJoin(F.broadcast(top))
    smooth = F.coalesce("qf_smooth", 1 / (F.col("rqf_max") + 1))
    return both.select("attr", "val", "freq", "n", "idf", F.coalesce("rqf", F.lit(0)).alias("rqf"), "rqf_max", F.coalesce("qf", F.lit(0.0)).alias("qf"), smooth.alias("qf_smooth"), (smooth * F.col("idf")).alias("qfidf"))


def build_pairs(conditions: DataFrame, qf: DataFrame, theta: float = 0.0, w_scope: str = "in", miner: str = "join") -> DataFrame:
    """attr, t, q, n_both, n_either, jaccard, coeff: how alike two values are by the queries that ask for both.

    With a threshold, values asked for too seldom to reach it are left out before pairs are made. Miners: `join`, or
    `fpgrowth` (itemsets of two values, the same pairs)."""
    ops = ["in"] if w_scope == "in" else ["in", "eq"]
    rows = conditions.filter(F.col("op").isin(ops) & F.col("val").isNotNull()).select("query_id", "attr", "val").distinct()
    if theta > 0:
        rows = rows.join(qf.filter(F.col("qf") >= theta).select("attr", "val"), ["attr", "val"], "left_semi")
    sizes = rows.groupBy("attr", "val").agg(F.count("*").alias("w"))
    if miner == "fpgrowth":
        both = _pairs_by_growth(rows)
    else:
        a, b = rows.select("query_id", "attr", F.col("val").alias("t")), rows.select("query_id", "attr", F.col("val").alias("q"))
        both = a.join(b, ["query_id", "attr"]).filter(F.col("t") < F.col("q")).groupBy("attr", "t", "q").agg(F.count("*").alias("n_both"))
    sym = both.unionByName(both.select("attr", F.col("q").alias("t"), F.col("t").alias("q"), "n_both"))
    sym = sym.join(sizes.select("attr", F.col("val").alias("t"), F.col("w").alias("wt")), ["attr", "t"]).join(sizes.select("attr", F.col("val").alias("q"), F.col("w").alias("wq")), ["attr", "q"])
    out = sym.withColumn("n_either", F.col("wt") + F.col("wq") - F.col("n_both")).withColumn("jaccard", F.col("n_both") / F.col("n_either"))
    out = out.join(qf.select("attr", F.col("val").alias("q"), "qf"), ["attr", "q"]).withColumn("coeff", F.col("jaccard") * F.col("qf"))
    return out.filter(F.col("coeff") >= theta).select("attr", "t", "q", "n_both", "n_either", "jaccard", "coeff")


def _pairs_by_growth(rows: DataFrame) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    items = rows.groupBy("query_id").agg(F.collect_set(F.concat_ws("=", "attr", "val")).alias("items"))
    n = items.count()
    found = FPGrowth(itemsCol="items", minSupport=1.0 / max(n, 1)).fit(items).freqItemsets.filter(F.size("items") == 2)
    s = F.array_sort("items")
    attr = lambda i: F.substring_index(F.get(s, F.lit(i)), "=", 1)
    val = lambda i: F.regexp_replace(F.get(s, F.lit(i)), "^[^=]*=", "")
    return found.filter(attr(0) == attr(1)).select(attr(0).alias("attr"), F.least(val(0), val(1)).alias("t"), F.greatest(val(0), val(1)).alias("q"), F.col("freq").alias("n_both"))


def pairs_from_sequences(log: DataFrame, horizon: int = 1) -> DataFrame:
    """attr, t, q, n: in how many pairs of a user's queries, the later at most `horizon` queries after the earlier, the
    earlier asks for t and the later for q of the same attribute. Only queries are numbered by user, one row each; the
    values of two queries meet by a join on user, attribute and number, and no user's queries are crossed."""
    queries = log.select("user_id", "ts", "query_id").distinct()
    numbered = queries.withColumn("no", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "query_id")))
    asked = log.filter(F.col("val").isNotNull()).select("user_id", "query_id", "attr", "val").distinct().join(numbered.drop("ts"), ["user_id", "query_id"])
    first = asked.select("user_id", "attr", F.col("val").alias("t"), F.explode(F.array(*[F.col("no") + d for d in range(1, horizon + 1)])).alias("no"))
    then = asked.select("user_id", "attr", F.col("val").alias("q"), "no")
    return first.join(then, ["user_id", "attr", "no"]).groupBy("attr", "t", "q").agg(F.count("*").alias("n"))


def sample_log(log: DataFrame, fraction: float, seed: int = 7) -> DataFrame:
    """A share of the log that is the same in every run and engine: by the hash of the query's id."""
    first = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("query_id").cast("string"))), 1, 8), 16, 10).cast("long")
    return log.filter(first < F.lit(int(fraction * 2**32)))


def build_model(df: DataFrame, profile: RelationProfile, conditions: DataFrame | None = None, theta: float = 0.0) -> Model:
    idf = build_idf(df, list(profile.categorical))
    if conditions is None:
        none = idf.select("attr", "val", F.lit(0).cast("long").alias("rqf"), F.lit(0).cast("long").alias("rqf_max"), F.lit(0.0).alias("qf"), F.lit(1.0).alias("qf_smooth"))
        return Model(build_qfidf(idf, none), df.count(), {a: density(df, a) for a in profile.numeric})
    qf = build_qf(conditions)
    top = qf.agg(F.max("rqf_max")).first()[0] or 0
    log = {a: density(points(conditions, a), "v") for a in profile.numeric}
    return Model(build_qfidf(idf, qf), df.count(), {a: density(df, a) for a in profile.numeric}, log, build_pairs(conditions, qf, theta), float(top))


def points(conditions: DataFrame, attr: str) -> DataFrame:
    own = conditions.filter((F.col("attr") == attr) & F.col("val").isNull())
    return own.select(F.explode(F.array("lo", "hi")).alias("v")).filter(F.col("v").isNotNull())


def save_model(model: Model, path: str) -> None:
    """Value weights and pairs by attribute and sorted by value, densities point by point, and the totals."""
    spark = model.weights.sparkSession
    model.weights.sortWithinPartitions("val").write.mode("overwrite").partitionBy("attr").parquet(f"{path}/value_weights")
    if model.pairs is not None:
        model.pairs.write.mode("overwrite").partitionBy("attr").parquet(f"{path}/pair_weights")
    rows = [(kind, a, s.h, s.n, s.low, s.high, s.width, s.peak, s.values.tolist(), s.counts.tolist()) for kind, of in (("data", model.data), ("log", model.log)) for a, s in of.items()]
    spark.createDataFrame(rows, _DENSITY).write.mode("overwrite").parquet(f"{path}/densities")
    spark.createDataFrame([(model.n, float(model.rqf_max))], "n long, rqf_max double").write.mode("overwrite").parquet(f"{path}/totals")


def load_model(spark, path: str) -> Model:
    pairs = spark.read.parquet(f"{path}/pair_weights") if _exists(spark, f"{path}/pair_weights") else None
    totals, found = spark.read.parquet(f"{path}/totals").first(), {"data": {}, "log": {}}
    for r in spark.read.schema(_DENSITY).parquet(f"{path}/densities").collect():
        found[r.kind][r.attr] = Smooth(r.h, r.n, np.array(r["values"]), np.array(r.counts), r.low, r.high, r.width, r.peak)
    return Model(spark.read.parquet(f"{path}/value_weights"), totals.n, found["data"], found["log"], pairs, totals.rqf_max)


def _exists(spark, path: str) -> bool:
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()).exists(at)


def model_size(model: Model) -> dict[str, int]:
    out = {"value_weights": model.weights.count()}
    return out | ({"pair_weights": model.pairs.count()} if model.pairs is not None else {})
