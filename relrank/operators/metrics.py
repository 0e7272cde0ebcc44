"""Measures of ranking quality."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def _gain(rank: Column, half_life: int) -> Column:
    return F.pow(F.lit(2.0), -(rank - 1) / F.lit(float(half_life)))


def r_metric(ranked: DataFrame, judgements: DataFrame, half_life: int = 9, norm: str = "ideal") -> DataFrame:
    """query_id, user_id, r: relevant items count less the further down they stand, in shares of the best order of the
    same items (ideal) or of a list that is relevant throughout (all). ranked: query_id, rank, tid; judgements:
    query_id, user_id, tid, rel. Lists without a relevant item have r 0."""
    both = ranked.join(judgements, ["query_id", "tid"])
    sums = both.groupBy("query_id", "user_id").agg(F.sum(F.col("rel") * _gain(F.col("rank"), half_life)).alias("got"), F.sum("rel").alias("relevant"), F.count("*").alias("items"))
    top = F.col("relevant") if norm == "ideal" else F.col("items")
    step = 2.0 ** (-1 / half_life)
    most = (1 - F.pow(F.lit(step), top)) / F.lit(1 - step)
    return sums.select("query_id", "user_id", F.when(top > 0, F.col("got") / most).otherwise(0.0).alias("r"))


def mean_r(scores: DataFrame, by: str = "measure") -> DataFrame:
    return scores.groupBy(by).agg(F.avg("r").alias("mean_r"))


def precision_at(ranked: DataFrame, judgements: DataFrame, k: int) -> DataFrame:
    both = ranked.filter(F.col("rank") <= k).join(judgements, ["query_id", "tid"], "left")
    return both.groupBy("query_id").agg((F.sum(F.coalesce("rel", F.lit(0))) / F.lit(float(k))).alias("precision"))


def ndcg(ranked: DataFrame, judgements: DataFrame) -> DataFrame:
    both = ranked.join(judgements, ["query_id", "tid"])
    ideal = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("rel"), "rank"))
    both = both.withColumn("best", ideal)
    gain = lambda place: F.col("rel") / F.log2(F.col(place) + 1)
    sums = both.groupBy("query_id").agg(F.sum(gain("rank")).alias("dcg"), F.sum(gain("best")).alias("idcg"))
    return sums.select("query_id", F.when(F.col("idcg") > 0, F.col("dcg") / F.col("idcg")).otherwise(0.0).alias("ndcg"))


def kendall_tau(a: DataFrame, b: DataFrame) -> DataFrame:
    """query_id, tau of two rankings (query_id, tid, rank) over their common items."""
    both = a.select("query_id", "tid", F.col("rank").alias("x")).join(b.select("query_id", "tid", F.col("rank").alias("y")), ["query_id", "tid"])
    other = both.select("query_id", F.col("x").alias("x2"), F.col("y").alias("y2"))
    pairs = both.join(other, "query_id").filter(F.col("x") < F.col("x2"))
    return pairs.groupBy("query_id").agg(F.avg(F.signum(F.col("y2") - F.col("y"))).alias("tau"))


def topk_agreement(a: DataFrame, b: DataFrame, tid: list[str]) -> DataFrame:
    """common, only_a, only_b: how far two top-k results agree."""
    x, y = a.select(*tid), b.select(*tid)
    sides = x.withColumn("in_a", F.lit(1)).join(y.withColumn("in_b", F.lit(1)), tid, "full")
    one = lambda c: F.coalesce(c, F.lit(0))
    return sides.agg(F.sum(one(F.col("in_a")) * one(F.col("in_b"))).cast("long").alias("common"), F.sum(one(F.col("in_a")) * (1 - one(F.col("in_b")))).cast("long").alias("only_a"), F.sum(one(F.col("in_b")) * (1 - one(F.col("in_a")))).cast("long").alias("only_b"))
