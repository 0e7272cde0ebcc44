"""Worked examples with scores known by hand, and properties that follow from the definitions."""

import math

import pytest
from pyspark.sql import functions as F

from relrank import workload_queries
from relrank.functions.coefficients import bind
from relrank.operators import metrics, prep
from relrank.plans import index as index_module
from relrank.plans import topk
from relrank.plans.index import Index
from relrank.query import Condition, Model, RankedQuery, RelationProfile
from relrank.sources import logs, tables

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def cars(spark):
    rows = [(i, "convertible" if i == 0 else "sedan", "common" if i < 5 else f"m{i}", p) for i, p in enumerate([290.0, 300.0, 310.0, 900.0, 300.0, 305.0, 295.0, 100.0, 110.0, 120.0])]
    return spark.createDataFrame(rows, "id long, body string, maker string, price double")


CARS = RelationProfile(("id",), ("body", "maker"), ("price",))


def ranked(cars, query, measure="idf", log=None, **options):
    return topk.scan_topk(cars, bind(cars, query, CARS, prep.build_model(cars, CARS, log), measure), **options).orderBy("rank").collect()


def test_rare_value_before_common_one(cars):
    got = ranked(cars, RankedQuery.of(Condition.eq("body", "convertible"), Condition.eq("maker", "common")))
    assert got[0].id == 0 and got[0].score == pytest.approx(math.log(10) + math.log(2), abs=1e-6)
    assert [r.id for r in got[1:5]] == [1, 2, 3, 4] and got[1].score == pytest.approx(math.log(2), abs=1e-6)
    assert got[5].score == 0 and [r.id for r in got[5:]] == [5, 6, 7, 8, 9]


def test_numbers_rank_by_distance_and_spikes_act_as_values(spark, cars):
    got = ranked(cars, RankedQuery.of(Condition.eq("price", 300.0), k=7))
    assert [r.id for r in got] == [1, 4, 5, 6, 0, 2, 9]
    spiky = spark.createDataFrame([(i, 5.0 if i < 6 else 1e6 * i) for i in range(10)], "id long, price double")
    exact = prep.kernel_idf_exact(spiky, "price", spark.createDataFrame([(5.0,), (1e9,)], "q double"), h=1.0).orderBy("q").collect()
    assert exact[0].idf == pytest.approx(math.log(10 / 6), abs=1e-6) and math.isfinite(exact[1].idf)
    assert prep.density(spiky, "price", h=1.0).idf([5.0, 1e9]).tolist() == pytest.approx([r.idf for r in exact])


def test_demand_and_smoothing(spark):
    log = spark.createDataFrame([(i, 0, f"SELECT * FROM homes WHERE year = '{2001 if i else 1981}'") for i in range(10)], "query_id long, user_id long, sql_text string").withColumn("ts", F.lit(None).cast("timestamp_ntz"))
    qf = {r.val: r for r in prep.build_qf(logs.parse_log(log)[0]).collect()}
    assert qf["2001"].qf == 1 and qf["1981"].qf == pytest.approx(1 / 9) and qf["1981"].qf_smooth == pytest.approx(0.2)


def test_pairs(spark):
    rows = [(1, "x"), (1, "y"), (2, "x"), (2, "y"), (3, "x"), (3, "z")]
    c = spark.createDataFrame([(q, "a", "in", v) for q, v in rows], "query_id long, attr string, op string, val string")
    got = {(r.t, r.q): r for r in prep.build_pairs(c, prep.build_qf(c)).collect()}
    assert got["x", "y"].jaccard == pytest.approx(2 / 3) and got["x", "z"].jaccard == pytest.approx(1 / 3) and ("y", "z") not in got
    assert got["y", "x"].coeff == pytest.approx(2 / 3) and got["x", "y"].coeff == pytest.approx(4 / 9)
    assert {(r.t, r.q) for r in prep.build_pairs(c, prep.build_qf(c), theta=0.5).collect()} == {("y", "x")}


def test_sets_may_put_a_partial_match_first(spark):
    rows = [(0, "a", "c")] + [(i, "a", "x") for i in range(1, 50)] + [(50, "b", "x")] + [(i, "n", "c") for i in range(51, 70)]
    df = spark.createDataFrame(rows, "id long, p string, q string")
    profile = RelationProfile(("id",), ("p", "q"))
    b = bind(df, RankedQuery.of(Condition.isin("p", "a", "b"), Condition.eq("q", "c")), profile, prep.build_model(df, profile))
    assert topk.scan_topk(df, b).orderBy("rank").first().id == 50
    first = topk.scan_topk(df, b, full_first=True).orderBy("rank").collect()
    assert first[0].id == 0 and first[0].score == topk.scan_topk(df, b, k=70).filter("id = 0").first().score
    assert topk.signature_topk(df, b).collect() == topk.scan_topk(df, b).collect()


def test_ties_by_demand_and_the_flaw_of_common_first(spark):
    df = spark.createDataFrame([(0, "p", "no"), (1, "p", "yes"), (2, "p", "never")] + [(i, "z", "no") for i in range(3, 20)], "id long, a string, b string")
    profile = RelationProfile(("id",), ("a", "b"))
    c = spark.createDataFrame([(q, "b", "eq", "yes" if q < 5 else "no") for q in range(6)], "query_id long, attr string, op string, val string").withColumns({"lo": F.lit(None).cast("double"), "hi": F.lit(None).cast("double")})
    m = prep.build_model(df, profile, c)
    b = bind(df, RankedQuery.of(Condition.eq("a", "p"), k=3), profile, m)
    order = lambda how: [r.id for r in topk.topk_with_ties(df, b, m.weights, ["b"], how, m.rqf_max).orderBy("rank").collect()]
    assert order("qf") == [1, 0, 2]
    assert order("idf_common")[0] == 0 and order("idf_rare")[:2] == [1, 2]


def test_edges(spark, cars):
    some = cars.union(spark.createDataFrame([(10, None, None, None)], cars.schema))
    got = ranked(some, RankedQuery.of(Condition.eq("body", "nothing like it"), Condition.eq("price", 300.0), k=50))
    assert len(got) == 11 and got[-1].score <= got[0].score
    flat = spark.createDataFrame([(1, 3.0), (2, 3.0)], "id long, x double")
    p = RelationProfile(("id",), (), ("x",))
    assert topk.scan_topk(flat, bind(flat, RankedQuery.of(Condition.eq("x", 3.0)), p, Model(prep.build_idf(flat, []), 2, {"x": prep.density(flat, "x")}))).count() == 2
    for bad in (lambda: RankedQuery.of(Condition.eq("a", 1), k=0), lambda: Condition("a", "in"), lambda: RankedQuery.of(Condition.between("body", 1, 2)).check(CARS), lambda: RankedQuery.of(Condition.eq("nope", 1)).check(CARS)):
        with pytest.raises(ValueError):
            bad()


def test_r_metric(spark):
    ranking = spark.createDataFrame([(1, i, f"t{i}") for i in (1, 2, 3)], "query_id long, rank long, tid string")
    judged = spark.createDataFrame([(1, 7, "t1", 1), (1, 7, "t2", 0), (1, 7, "t3", 1)], "query_id long, user_id long, tid string, rel int")
    r = metrics.r_metric(ranking, judged).first().r
    assert r == pytest.approx((1 + 2 ** (-2 / 9)) / (1 + 2 ** (-1 / 9)))
    assert metrics.r_metric(ranking, judged, norm="all").first().r < r
    assert metrics.precision_at(ranking, judged, 2).first().precision == 0.5
    assert 0 < metrics.ndcg(ranking, judged).first().ndcg < 1
    assert metrics.kendall_tau(ranking, ranking).first().tau == 1


def test_smooth_histogram_is_near_the_exact_density(spark):
    assert prep.smooth_error(tables.read(spark, SF, "part"), "p_retailprice") < 0.02


def test_log_grammar(spark):
    texts = ["SELECT * FROM t WHERE a = 'x'' AND y' AND b IN ('p, q', 'r') and c BETWEEN 1 AND 2.5", "select a from t where n >= 3;", "SELECT * FROM t", "SELECT * FROM t WHERE a = 1 OR b = 2", "SELECT * FROM t WHERE a <> 1", None]
    log = spark.createDataFrame([(i, 0, t) for i, t in enumerate(texts)], "query_id long, user_id long, sql_text string").withColumn("ts", F.lit(None).cast("timestamp_ntz"))
    good, bad = logs.parse_log(log)
    got = {(r.query_id, r.attr, r.op, r.val, r.lo, r.hi) for r in good.collect()}
    assert got == {(0, "a", "eq", "x' AND y", None, None), (0, "b", "in", "p, q", None, None), (0, "b", "in", "r", None, None), (0, "c", "range", None, 1.0, 2.5), (1, "n", "range", None, 3.0, None)}
    assert {r.query_id for r in bad.collect()} == {2, 3, 4, 5}
    q = RankedQuery.from_sql(texts[0], 5)
    assert q.conditions[0].values == ("x' AND y",) and q.conditions[1].values == ("p, q", "r") and q.conditions[2].hi == 2.5


def lockstep(rows, query, weights, k):
    """Step by step: positions read, distinct rows, or None if the lists run out."""
    lists = [[i for i, r in enumerate(rows) if r[a] == v] for a, v in query]
    score = lambda i: round(sum(w for (a, v), w in zip(query, weights) if rows[i][a] == v), 10)
    seen, best, at = {}, [], 0
    for depth in range(max(map(len, lists))):
        for j, own in enumerate(lists):
            at = depth * len(lists) + j
            if depth < len(own) and own[depth] not in seen:
                seen[own[depth]] = score(own[depth])
            bound = round(sum(w for w, o in zip(weights, lists) if (depth + 1 < len(o)) or (depth < len(o) and o is not own and lists.index(o) > j) or depth + 1 < len(o)), 10)
            best = sorted(seen.values(), reverse=True)[:k]
            if len(best) == k and best[-1] >= bound - 1e-9:
                return at, len(seen)
    return None, len(seen)


ROWS = RelationProfile(("id",), ("z_a", "z_b", "z_c"), ("x",))


@pytest.fixture(scope="module")
def skewed(spark):
    view = tables.skewed(tables.read(spark, SF, "lineitem"), tables.LINEITEM_TID, {"a": 25, "b": 50, "c": 7})
    df = view.orderBy(*tables.LINEITEM_TID).coalesce(1).select(F.monotonically_increasing_id().alias("id"), "z_a", "z_b", "z_c", F.round(F.col("l_extendedprice") / 100).alias("x"))
    df = df.withColumn("x", F.when(F.col("id") % 97 > 0, F.col("x"))).cache()
    index_module.ROWS, index_module.ENTRIES, index_module.FENCE = 500, 700, 64
    index = Index.build(df, ROWS)
    index_module.ROWS, index_module.ENTRIES, index_module.FENCE = 16_384, 131_072, 1024
    return df, prep.build_model(df, ROWS), index


def same(got, want):
    return [(r.id, r.score) for r in got.orderBy("rank").collect()] == [(r.id, r.score) for r in want.orderBy("rank").collect()]


def test_access_profile_and_other_plans_against_the_scan(skewed):
    df, model, index = skewed
    names = ROWS.categorical
    rows = [(r.z_a, r.z_b, r.z_c) for r in df.orderBy("id").collect()]
    for values in ((1, 1, 1), (2, 1, 3), (25, 50, 7)):
        b = bind(df, RankedQuery.of(*[Condition.eq(a, v) for a, v in zip(names, values)]), ROWS, model)
        full = topk.scan_topk(df, b)
        weights = [b.weights[a][v] for a, v in zip(names, values)]
        stop, distinct = lockstep(rows, list(enumerate(values)), weights, 10)
        mine = topk.access_profile(index, b).first()
        assert mine.stop_at == stop and (stop is None or mine.distinct_tuples == distinct)
        of_all = topk.subset_profiles(index, b)
        assert of_all[names] == (mine.stop_at, mine.sorted_accesses, mine.distinct_tuples)
        for some in (["z_b"], ["z_a", "z_c"]):
            one = topk.access_profile(index, b, indexed=some).first()
            assert of_all[tuple(some)] == (one.stop_at, one.sorted_accesses, one.distinct_tuples)
        assert same(topk.inverted_topk(index, b), full) and same(topk.signature_topk(df, b), full) and same(topk.full_sort_topk(df, b), full)
        got, read = topk.block_topk(index, b)
        assert same(got, full) and read >= 1


def test_profiles_of_many_queries_at_once(skewed, monkeypatch):
    """As one by one from the index, however the relation is cut; a value that no row has has an empty list."""
    df, model, index = skewed
    asked = {7: (1, 1, 1), 8: (2, 1, 3), 9: (25, 50, 7), 11: (25, 999, 2)}
    bounds = {q: bind(df, RankedQuery.of(*[Condition.eq(a, v) for a, v in zip(ROWS.categorical, values)]), ROWS, model) for q, values in asked.items()}
    queries = {q: [(a, str(v), b.weights[a][v]) for a, v in zip(ROWS.categorical, asked[q])] for q, b in bounds.items()}
    want = {q: topk.subset_profiles(index, b) for q, b in bounds.items()}
    for rows in (1 << 16, 999):
        monkeypatch.setattr(topk, "PART_ROWS", rows)
        assert topk.batch_subset_profiles(df, ("id",), queries) == want
    assert topk.batch_subset_profiles(df, ("id",), {}) == {}


@pytest.fixture(scope="module")
def scattered(spark):
    """A relation whose values' lists stand in hundreds of files each."""
    df = spark.range(4000).select("id", *[F.when(F.col("id") % n > 0, "x").otherwise("y").alias(a) for a, n in (("a", 5), ("b", 7))])
    kept, index_module.ENTRIES = index_module.ENTRIES, 20
    index = Index.build(df, RelationProfile(("id",), ("a", "b")))
    index_module.ENTRIES = kept
    return df, index, bind(df, RankedQuery.of(Condition.eq("a", "x"), Condition.eq("b", "x"), k=3), index.profile, prep.build_model(df, index.profile))


def test_access_profiles_of_lists_in_hundreds_of_files(scattered):
    df, index, b = scattered
    assert index.postings.filter("attr = 'a' AND val = 'x'").select("part").distinct().count() > 200
    mine = topk.access_profile(index, b).first()
    assert topk.subset_profiles(index, b)["a", "b"] == tuple(mine)
    rows = [(r.a, r.b) for r in df.orderBy("id").collect()]
    assert (mine.stop_at, mine.distinct_tuples) == lockstep(rows, [(0, "x"), (1, "x")], [b.weights["a"]["x"], b.weights["b"]["x"]], 3)


def test_inverted_lists_in_hundreds_of_files(scattered):
    df, index, b = scattered
    assert same(topk.inverted_topk(index, b), topk.scan_topk(df, b))


@pytest.mark.parametrize("policy", ["lockstep", "steepest", "rarest"])
def test_waves_give_the_scan(skewed, policy):
    df, model, index = skewed
    queries = [
        ([Condition.eq("z_a", 2), Condition.eq("z_b", 1), Condition.eq("z_c", 3)], "idf"), ([Condition.isin("z_a", 3, 25, 7), Condition.eq("z_c", 2)], "idf"), ([Condition.eq("x", 300.0), Condition.eq("z_c", 2)], "idf"),
        ([Condition.between("x", 200, 400), Condition.eq("z_b", 9)], "idf"), ([Condition.at_least("x", 900)], "idf"), ([Condition.between("x", 200, 400), Condition.eq("z_a", 1)], "overlap"), ([Condition.eq("z_a", 24), Condition.eq("z_b", 999)], "idf"), ([Condition.eq("x", -5000.0)], "idf"),
    ]
    for conditions, measure in queries:
        b = bind(df, RankedQuery.of(*conditions), ROWS, model, measure)
        for options in ({}, {"dedupe": True, "indexed": [conditions[-1].attr]}):
            got, seen = topk.threshold_topk(index, b, block=64, policy=policy, **options)
            assert same(got, topk.scan_topk(df, b)), (conditions, measure, options)
            assert seen.waves + seen.scanned >= 1 and seen.sorted_accesses == sum(seen.lists.values()) and 0 < seen.distinct(index) <= max(seen.sorted_accesses, seen.scanned)


def test_waves_break_ties_as_the_scan_does(skewed):
    df, model, index = skewed
    b = bind(df, RankedQuery.of(Condition.eq("z_a", 1)), ROWS, model)
    for how in ("idf_rare", "idf_common"):
        want = topk.topk_with_ties(df, b, model.weights, ["z_b", "x"], how, data=model.data)
        got, _ = topk.threshold_topk(index, b, block=512, ties=topk.Ties(model.weights, ["z_b", "x"], how, data=model.data))
        assert [(r.id, r.score, r.tie) for r in got.orderBy("rank").collect()] == [(r.id, r.score, r.tie) for r in want.orderBy("rank").collect()]
    q = RankedQuery.of(Condition.eq("z_a", 1), Condition.eq("z_b", 2), Condition.eq("z_c", 2))
    for ties in (None, "idf_rare"):
        a, c = (topk.rank(index, q, model, "idf", ties=ties, method=m).orderBy("rank").collect() for m in ("threshold", "scan"))
        assert a == c


def test_selective_queries_read_little(spark):
    """Sorted and random access read the query's own entries and the looked-up rows' files, not the relation."""
    df = spark.range(200_000).select("id", (F.col("id") % 5000).alias("z_a"), F.floor(F.col("id") / 2000).alias("z_b"), F.lit(0).alias("z_c"), F.lit(0.0).alias("x"))
    profile = RelationProfile(("id",), ("z_a", "z_b"))
    index = Index.build(df, profile)
    model = prep.build_model(df, profile)
    b = bind(df, RankedQuery.of(Condition.eq("z_a", 77), Condition.eq("z_b", 40), k=1), profile, model)
    got, seen = topk.threshold_topk(index, b, block=32)
    assert same(got, topk.scan_topk(df, b)) and seen.sorted_accesses < 200 and seen.scanned == 0
    assert seen.rows_read < 3 * 200_000  # pages of postings and files of the base, in all waves
    b = bind(df, RankedQuery.of(Condition.eq("z_b", 40), k=5), profile, model)
    got, seen = topk.threshold_topk(index, b, block=16)
    assert same(got, topk.scan_topk(df, b)) and seen.waves == 1 and seen.rows_read < 0.1 * 3 * 200_000


def test_rows_in_a_range_get_their_own_weight(spark):
    """However many rows and whatever the bandwidth: rarity at the row's own value inside, less by distance outside."""
    for n in (200, 20_000):
        df = spark.range(n).select("id", (F.pow(F.col("id") / n, 2) * 100_000).alias("x"))
        p = RelationProfile(("id",), (), ("x",))
        for h in (None, 300.0, 5000.0):
            s = prep.density(df, "x", h)
            b = bind(df, RankedQuery.of(Condition.between("x", 20_000, 60_000)), p, Model(prep.build_idf(df, []), n, {"x": s}))
            rows = df.select("x", b.total(df).alias("s"), b.total(df, range_max="grid").alias("g")).filter("x > 0").sample(0.05, 3).collect()
            for r in rows:
                near = min(max(r.x, 20_000), 60_000)
                want = math.exp(-0.5 * ((r.x - near) / s.h) ** 2) * float(s.idf(near)[0])
                assert r.s == pytest.approx(want, abs=0.02) and r.g >= r.s - 1e-12
                assert b.at(b.query.conditions[0], r.x) == pytest.approx(r.s)
    two = RankedQuery.from_sql("SELECT * FROM t WHERE x >= 4000 AND x < 6000 AND x > 3000")
    assert two.conditions == (Condition("x", "range", (), 4000.0, 6000.0, False, True),)
    for bad in ("x > 5 AND x < 5", "x = 1 AND x = 2", "x = 1 AND x > 0"):
        with pytest.raises(ValueError):
            RankedQuery.from_sql(f"SELECT * FROM t WHERE {bad}")


def test_batch_fills_short_answers(spark, cars):
    asked = spark.createDataFrame([(1, "maker", "m7", 2.0), (1, "body", "sedan", 1.0), (2, "maker", "nobody", 5.0)], "query_id long, attr string, val string, w double")
    got = [(r.query_id, r.id, r.score) for r in topk.batch_topk(cars, ("id",), asked, ["maker", "body"], 4).orderBy("query_id", "rank").collect()]
    assert got == [(1, 7, 3.0), (1, 1, 1.0), (1, 2, 1.0), (1, 3, 1.0), (2, 0, 0.0), (2, 1, 0.0), (2, 2, 0.0), (2, 3, 0.0)]


def test_pairs_of_successive_queries(spark):
    rows = [(1, 0, "maker", "A"), (1, 0, "maker", "B"), (1, 0, "type", "X"), (2, 0, "maker", "C"), (3, 1, "maker", "A"), (4, 0, "type", "Y")]
    log = spark.createDataFrame(rows, "query_id long, user_id long, attr string, val string").withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz"))
    pairs = lambda d: {(r.attr, r.t, r.q): r.n for r in prep.pairs_from_sequences(log, d).collect()}
    assert pairs(1) == {("maker", "A", "C"): 1, ("maker", "B", "C"): 1}
    assert pairs(2) == pairs(1) | {("type", "X", "Y"): 1}


def test_choices(spark, skewed):
    df, model, index = skewed
    b = bind(df, RankedQuery.of(Condition.eq("z_a", 2), Condition.eq("z_b", 3)), ROWS, model)
    best = topk.best_index_subset(index, b, 1)
    assert best[1] <= topk.random_index_subset(index, b, 1)[1]
    assert topk.estimate_accesses(b, {"a": 10, "b": 20}, 1000, 10) <= 30
    with pytest.raises(ValueError):
        topk.threshold_topk(index, b, indexed=[])
    b.weights["z_a"] = {2: -1.0}
    with pytest.raises(ValueError):
        topk.threshold_topk(index, b)
    with pytest.raises(ValueError):
        topk.signature_topk(df, bind(df, RankedQuery.of(Condition.eq("x", 3.0)), ROWS, model))
    profile = RelationProfile.infer(tables.read(spark, SF, "lineitem"), tables.LINEITEM_TID)
    assert "l_returnflag" in profile.categorical and "l_shipdate" in profile.numeric


def test_save_and_load(spark, cars, tmp_path):
    m = prep.build_model(cars, CARS)
    prep.save_model(m, str(tmp_path))
    again = prep.load_model(spark, str(tmp_path))
    assert again.weights.count() == m.weights.count() == prep.model_size(m)["value_weights"] and again.n == 10 and again.rqf_max == m.rqf_max
    q = RankedQuery.of(Condition.eq("price", 300.0), Condition.eq("maker", "common"), Condition.eq("body", "sedan"))
    assert topk.scan_topk(cars, bind(cars, q, CARS, again)).collect() == topk.scan_topk(cars, bind(cars, q, CARS, m)).collect()


def test_a_constant_column(spark):
    flat = spark.createDataFrame([(1, 3.0), (2, 3.0), (3, None)], "id long, x double")
    assert [(r.cnt, round(r.idf, 6)) for r in prep.build_smooth(flat, "x").collect()] == [(2, round(math.log(1.5), 6))]
    p, q = RelationProfile(("id",), (), ("x",)), RankedQuery.of(Condition.between("x", 1, 5))
    assert topk.scan_topk(flat, bind(flat, q, p, prep.build_model(flat, p))).count() == 3


def test_power_law_views(spark):
    for z in (0.5, 1.0, 3.0):
        df = tables.skewed(tables.read(spark, SF, "lineitem"), tables.LINEITEM_TID, {"a": 25}, z)
        share = df.filter("z_a = 1").count() / df.count()
        assert share == pytest.approx(1 / sum(r**-z for r in range(1, 26)), abs=0.03)
    with pytest.raises(ValueError):
        tables.skewed(df, ("l_orderkey",), {"a": 2}, 0)


@pytest.mark.parametrize("name", ["qf_weights", "qfidf_weights"])
def test_weights_are_computed_from_the_tables(spark, name):
    """Also when an earlier query has stored the demand."""
    workload_queries.store.demand(spark, SF)
    read = {f.rsplit("/", 1)[1] for f in workload_queries.queries()[name](spark, SF).inputFiles()}
    assert {"lineitem.parquet", "part.parquet", "orders.parquet"} <= read
