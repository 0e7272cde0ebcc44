"""Registered queries against their SQL on the smallest tables."""

import os

import duckdb
import pytest

from relrank import workload_queries

SF = "/root/testdata/sf0.001"
SOME = ["idf_weights", "overlap_topk", "kernel_idf_points", "numeric_idf_topk", "smooth_hist", "qf_topk", "qfidf_weights", "qfidf_numeric_topk", "in_set_avg", "range_grid", "two_sided_range", "fpgrowth_pairs", "sequence_pairs", "cooccur_topk", "threshold_partial_index", "threshold_numeric", "threshold_ties", "access_profile", "tie_qf", "tie_numeric", "tfidf_cosine", "e5_w3", "star_topk", "parse_log", "e6_k1", "e8_skew_z05", "r_metric", "e4_flag_flag", "e4_price_flag", "bucket_depth_topk", "pooled_lists", "e1_quality", "e2_log_size", "e3_many"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM read_parquet('{SF}/{f}')")
    return con


def test_every_key_has_a_query():
    assert set(workload_queries.oracle_sql()) <= set(workload_queries.queries())


@pytest.mark.parametrize("name", SOME)
def test_query(spark, duck, name):
    a = workload_queries.queries()[name](spark, SF).toPandas()
    b = duck.execute(workload_queries.oracle_sql()[name]).df()
    columns = sorted(a.columns)
    assert columns == sorted(b.columns)
    text = lambda d: sorted("|".join(map(str, r)) for r in d[columns].astype(object).where(d[columns].notna(), None).values.tolist())
    assert text(a) == text(b)
