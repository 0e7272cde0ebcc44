"""TF-IDF cosine over words, the measure from which value rarity is borrowed."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def term_counts(df: DataFrame, key: str, text: str) -> DataFrame:
    words = F.filter(F.split(F.lower(F.coalesce(F.col(text), F.lit(""))), "[^a-z]+"), lambda w: w != "")
    return df.select(F.col(key).alias("id"), F.explode(words).alias("term")).groupBy("id", "term").agg(F.count("*").alias("tf"))


def text_cosine(docs: DataFrame, queries: DataFrame, k: int = 10, key: str = "doc_id", query_key: str = "item_id", text: str = "text") -> DataFrame:
    """query_id, rank, doc_id, score: the k documents nearest each query by the cosine of tf * ln(n / df). Only terms
    of queries are joined; document norms need the whole texts and are one more sum over the same counts."""
    d, q = term_counts(docs, key, text), term_counts(queries, query_key, text)
    n = docs.count()
    df = d.groupBy("term").agg(F.count("*").alias("df"))
    idf = df.select("term", F.ln(F.lit(float(n)) / F.col("df")).alias("idf"))
    dw = d.join(idf, "term").select("id", "term", (F.col("tf") * F.col("idf")).alias("w"))
    qw = q.join(idf, "term").select(F.col("id").alias("query_id"), "term", (F.col("tf") * F.col("idf")).alias("v"))
    norm = dw.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("dn"))
    qnorm = qw.groupBy("query_id").agg(F.sqrt(F.sum(F.col("v") * F.col("v"))).alias("qn"))
    dot = dw.join(qw, "term").groupBy("query_id", "id").agg(F.sum(F.col("w") * F.col("v")).alias("dot"))
    s = dot.join(norm, "id").join(qnorm, "query_id").withColumn("score", F.round(F.col("dot") / (F.col("dn") * F.col("qn")), 5))
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "id")
    return s.withColumn("rank", F.row_number().over(w).cast("long")).filter(F.col("rank") <= k).select("query_id", "rank", F.col("id").alias(key), "score")
