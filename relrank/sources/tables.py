"""Relations over the given tables, and views of them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from relrank.query import RelationProfile, text_key

LINEITEM_TID = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
LINEITEM = RelationProfile(LINEITEM_TID, ("l_returnflag", "l_linestatus", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_shipdate"), ("l_extendedprice",))
PART = RelationProfile(("p_partkey",), ("p_name", "p_brand", "p_type"), ("p_size", "p_retailprice"))
ORDERS = RelationProfile(("o_orderkey",), ("o_orderstatus", "o_orderpriority"), ("o_totalprice",))
LISTINGS = RelationProfile(LINEITEM_TID, ("city", "has_a", "has_b", "has_c", "bedrooms", "style", "class"), ("price", "size", "year_built"))


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def star_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fact rows with their dimensions; the dimensions are left to the optimiser, which broadcasts what is small."""
    t = lambda name: read(spark, sf_dir, name)
    out = t("lineitem").join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    out = out.join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return out.join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))


def listings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten attributes in the roles of a real-estate table."""
    flags = {"has_a": F.col("l_discount") >= 0.09, "has_b": F.col("l_tax") <= 0.01, "has_c": F.col("l_linestatus") == "F"}
    named = {"city": "n_name", "price": "l_extendedprice", "bedrooms": "l_linenumber", "size": "l_quantity", "style": "p_brand", "class": "p_type"}
    return star_view(spark, sf_dir).select(*LINEITEM_TID, *[F.col(c).alias(a) for a, c in named.items()], *[c.alias(a) for a, c in flags.items()], F.year("o_orderdate").alias("year_built"))


def draw(df: DataFrame, tid: tuple[str, ...], name: str) -> Column:
    """A number in [0, 1) that depends on the key and a name alone: 52 bits of an md5."""
    key = F.md5(F.concat_ws("|", *[text_key(F.col(c), df.schema[c].dataType) for c in tid], F.lit(name)))
    return F.conv(F.substring(key, 1, 13), 16, 10).cast("double") / F.lit(float(2**52))


#: Numbers of distinct values of the attributes of the skewed view.
SKEWED = {"a": 7, "b": 25, "c": 50, "d": 300, "e": 2000}


def skewed(df: DataFrame, tid: tuple[str, ...], attrs: dict[str, int], z: float = 2.0) -> DataFrame:
    """The attributes' values replaced by ranks that follow a power law of exponent z > 0 over so many distinct values:
    rank r is as likely as r ** -z says. A draw finds its rank in the shares' running sums, a table as long as there are
    ranks, by binary search."""
    if z <= 0:
        raise ValueError("z is greater than 0")

    def rank(a: str, d: int) -> Column:
        shares = np.arange(1, d + 1, dtype=float) ** -z
        edges = np.round(np.cumsum(shares) / shares.sum(), 12)[:-1]

        @F.pandas_udf("long")
        def place(u: pd.Series) -> pd.Series:
            return pd.Series(np.searchsorted(edges, u.to_numpy(), "right") + 1)

        return place(f"_u_{a}").alias(f"z_{a}")

    drawn = df.select(*tid, *[draw(df, tid, a).alias(f"_u_{a}") for a in attrs])
    return drawn.select(*tid, *[rank(a, d) for a, d in attrs.items()])
