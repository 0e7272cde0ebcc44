"""The user study and the index subsets on the smallest tables: what the published behaviour says of order and size."""

from relrank import experiments

SF = "/root/testdata/sf0.001"


def test_lists_hold_the_same_number_of_different_rows(spark):
    rows = experiments.pooled_lists(spark, SF).collect()
    assert len(rows) == experiments.TESTS * experiments.LIST
    assert len({(r.query_id, r.tid) for r in rows}) == len(rows)


def test_measures_beat_a_random_order(spark):
    r = {x.measure: x.mean_r for x in experiments.quality(spark, SF).collect()}
    assert set(r) == {"overlap", "idf", "qf", "qfidf", "random"}
    assert all(0 <= x <= 1 for x in r.values())
    assert min(r, key=r.get) == "random"
    assert r["qfidf"] > r["random"] + 0.1


def test_fractions_of_the_log_are_all_there(spark):
    r = {x.fraction: x for x in experiments.log_size(spark, SF).collect()}
    assert sorted(r) == sorted(experiments.FRACTIONS)
    assert {x.lists for x in r.values()} == {experiments.TESTS * experiments.JUDGES * len(experiments.SEEDS)}


def test_demand_breaks_ties_better_than_rarity(spark):
    r = {x.measure: x.mean_r for x in experiments.many_answers(spark, SF).collect()}
    assert r["tie_qf"] >= r["tie_idf_rare"] > r["tie_idf_common"]


def test_a_rare_flag_gains_on_a_price_and_demand_parts_two_flags(spark):
    s = {(x.measure, x.has_a, x.in_range): x.mean_score for x in experiments.price_flag(spark, SF).collect()}
    assert s["overlap", True, False] == s["overlap", False, True] == 1.0
    assert s["idf", True, True] > max(s["idf", True, False], s["idf", False, True])
    s = {(x.measure, x.has_a, x.has_b): x.score for x in experiments.flag_flag(spark, SF).collect()}
    assert s["qf", True, False] > 2 * s["qf", False, True]
    assert s["idf", True, False] < 2 * s["idf", False, True]


def test_the_best_subset_is_at_most_as_costly_as_a_random_one(spark):
    """And with every attribute indexed there is no choice."""
    for size in (1, 2, 3, 4):
        r = {x.choice: x for x in experiments.index_subsets(size, 3)(spark, SF).collect()}
        assert 0 < r["best"].share <= r["random"].share <= 1 and r["best"].queries == 3
        assert size < 4 or r["best"].share == r["random"].share


def test_index_subsets_run_over_all_orders(spark):
    assert experiments.store.listings_index(spark, SF).n == experiments.tables.read(spark, SF, "lineitem").count()


def test_more_queries_take_no_more_jobs(spark):
    def jobs(queries: int) -> int:
        spark.sparkContext.setJobGroup(f"subsets-{queries}", "")
        assert len({q for q, *_ in experiments.subset_study(spark, SF, queries)}) == queries
        found = len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"subsets-{queries}"))
        spark.sparkContext.setJobGroup("others", "")
        return found

    experiments.store.listings(spark, SF)
    assert jobs(9) <= jobs(2) + 2
