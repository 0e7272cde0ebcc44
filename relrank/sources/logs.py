"""Query logs: parsing of logged SQL, and logs derived from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relrank.sources.tables import read

_LIT = r"(?:'(?:[^']|'')*'|[-+]?[0-9][0-9.]*(?:[eE][-+]?[0-9]+)?)"
_NAME = r"[A-Za-z_][A-Za-z0-9_.]*"
_ONE = rf"(?i)({_NAME}\s*(?:<=|>=|=|<|>)\s*{_LIT}|{_NAME}\s+in\s*\(\s*{_LIT}(?:\s*,\s*{_LIT})*\s*\)|{_NAME}\s+between\s+{_LIT}\s+and\s+{_LIT})"


def _plain(x: Column) -> Column:
    return F.when(x.startswith("'"), F.regexp_replace(F.expr("substr(lit, 2, length(lit) - 2)"), "''", "'")).otherwise(x)


def parse_log(log: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Conditions (query_id, user_id, ts, attr, op, val, lo, hi) of the logged queries, and the queries that are not
    conjunctions of simple conditions, with the reason. Regular expressions in generated plans, no row leaves the JVM:
    all conditions are taken out, and what is left between them must be AND."""
    where = F.regexp_extract("sql_text", r"(?is)^\s*select\s+.*?\s+from\s+[A-Za-z_][\w.]*\s+where\s+(.*?)\s*;?\s*$", 1)
    parts = log.withColumn("_where", where).withColumn("_c", F.regexp_extract_all("_where", F.lit(_ONE), 1))
    left = F.regexp_replace("_where", _ONE, "#")
    good = (F.col("_where") != "") & left.rlike(r"(?i)^\s*#(\s+and\s+#)*\s*$")
    reason = F.when(F.col("_where") == "", "no selection").otherwise("not a conjunction of simple conditions")
    rejects = parts.filter(~F.coalesce(good, F.lit(False))).select("query_id", F.coalesce(reason, F.lit("no text")).alias("reason"))
    c = parts.filter(good).select("query_id", "user_id", "ts", F.explode("_c").alias("c"))
    c = c.withColumn("attr", F.regexp_extract("c", rf"^({_NAME})", 1)).withColumn("rest", F.expr("substr(c, length(attr) + 1)"))
    op = F.when(F.col("rest").rlike(r"(?i)^\s+in\s*\("), "in").when(F.col("rest").rlike(r"(?i)^\s+between\s"), "range").otherwise(F.regexp_extract("rest", r"^\s*(<=|>=|=|<|>)", 1))
    c = c.withColumn("op", F.when(op == "=", "eq").otherwise(op)).withColumn("lits", F.regexp_extract_all("rest", F.lit(f"({_LIT})"), 1))
    values = c.filter(F.col("op").isin("eq", "in")).select("query_id", "user_id", "ts", "attr", "op", F.explode("lits").alias("lit"))
    values = values.select("query_id", "user_id", "ts", "attr", "op", _plain(F.col("lit")).alias("val"), F.lit(None).cast("double").alias("lo"), F.lit(None).cast("double").alias("hi"))
    number = lambda i: F.get("lits", i).try_cast("double")
    lo = F.when(F.col("op").isin("range", ">", ">="), number(0))
    hi = F.when(F.col("op") == "range", number(1)).when(F.col("op").isin("<", "<="), number(0))
    ranges = c.filter(~F.col("op").isin("eq", "in")).select("query_id", "user_id", "ts", "attr", F.lit("range").alias("op"), F.lit(None).cast("string").alias("val"), lo.alias("lo"), hi.alias("hi"))
    return values.unionByName(ranges), rejects


def log_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One query for each order: the brands, the types and the range of sizes of its parts."""
    lines = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(read(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    own = lines.groupBy("l_orderkey").agg(F.array_sort(F.collect_set("p_brand")).alias("brands"), F.array_sort(F.collect_set("p_type")).alias("types"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"))
    quoted = lambda c: F.concat(F.lit("('"), F.array_join(c, "', '"), F.lit("')"))
    text = F.concat(F.lit("SELECT * FROM part WHERE p_brand IN "), quoted("brands"), F.lit(" AND p_type IN "), quoted("types"), F.lit(" AND p_size BETWEEN "), F.col("lo").cast("string"), F.lit(" AND "), F.col("hi").cast("string"))
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    return own.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(F.col("o_orderkey").alias("query_id"), F.col("o_custkey").alias("user_id"), F.col("o_orderdate").alias("ts"), text.alias("sql_text"))


def log_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One condition row for each event: what a user asked for, and when."""
    e = read(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("query_id"), "user_id", "ts", F.lit("event_type").alias("attr"), F.lit("eq").alias("op"), F.col("event_type").alias("val"))


def log_planted(spark: SparkSession, users: int = 8, queries: int = 84) -> DataFrame:
    """A small log over listings with hidden demand: some values are asked for much more often than others."""
    cities, styles = [f"NATION_{i}" for i in (0, 1, 2, 3)], ["Brand#1", "Brand#2", "Brand#3"]
    rows = []
    for i in range(queries):
        conditions = [f"city = '{cities[(i * i) % 7 % 4]}'"]
        if i % 3:
            conditions.append("has_a = 'true'")
        if i % 7 == 0:
            conditions.append("has_b = 'true'")
        if i % 2:
            conditions.append(f"style IN ('{styles[i % 3]}', '{styles[(i // 3) % 3]}')")
        rows.append((i, i % users, f"SELECT * FROM listings WHERE {' AND '.join(conditions)}"))
    return spark.createDataFrame(rows, "query_id long, user_id long, sql_text string").withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz"))
