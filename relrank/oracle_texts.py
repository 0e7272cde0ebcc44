"""DuckDB SQL for the registered queries, written from the definitions and not from the plans."""

from __future__ import annotations

from relrank import oracle_study

TID = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
SIX = ["l_returnflag = 'R'", "l_linestatus = 'F'", "l_linenumber = 3", "l_quantity = 17", "l_discount = 0.03", "l_tax = 0.05"]
CATEGORICAL = {"l_returnflag": "l_returnflag", "l_linestatus": "l_linestatus", "l_linenumber": "l_linenumber::VARCHAR", "l_quantity": "l_quantity::DECIMAL(18,4)::VARCHAR", "l_discount": "l_discount::DECIMAL(18,4)::VARCHAR", "l_tax": "l_tax::DECIMAL(18,4)::VARCHAR", "l_shipdate": "strftime(l_shipdate, '%Y-%m-%d')"}
ATTRS = ["l_returnflag", "l_linestatus", "l_linenumber", "l_discount", "l_tax"]

#: What the orders' parts ask for.
LOG = """cond AS (
  SELECT DISTINCT l_orderkey AS query_id, 'p_brand' AS attr, p_brand AS val FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey
  UNION SELECT DISTINCT l_orderkey, 'p_type', p_type FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey),
rq AS (SELECT attr, val, count(*)::BIGINT AS rqf FROM cond GROUP BY attr, val),
qf AS (SELECT attr, val, rqf, (SELECT max(rqf) FROM rq) AS rqf_max, rqf / (SELECT max(rqf) FROM rq) AS qf, (rqf + 1) / ((SELECT max(rqf) FROM rq) + 1) AS qf_smooth FROM rq)"""
PART_IDF = """pidf AS (
  SELECT attr, val, count(*)::BIGINT AS freq, ln((SELECT count(*) FROM part) / count(*)) AS idf FROM (
    SELECT 'p_name' AS attr, p_name AS val FROM part UNION ALL SELECT 'p_brand', p_brand FROM part UNION ALL SELECT 'p_type', p_type FROM part) GROUP BY attr, val)"""
PAIRS = """wt AS (SELECT attr, val, count(*) AS w FROM cond GROUP BY attr, val),
pairs AS (
  SELECT b.attr, b.t, b.q, b.n::BIGINT AS n_both, (x.w + y.w - b.n)::BIGINT AS n_either, b.n / (x.w + y.w - b.n) AS jaccard, b.n / (x.w + y.w - b.n) * qf.qf AS coeff
  FROM (SELECT a.attr, a.val AS t, c.val AS q, count(*) AS n FROM cond a JOIN cond c ON a.query_id = c.query_id AND a.attr = c.attr AND a.val <> c.val GROUP BY ALL) b
  JOIN wt x ON b.attr = x.attr AND b.t = x.val JOIN wt y ON b.attr = y.attr AND b.q = y.val JOIN qf ON qf.attr = b.attr AND qf.val = b.q)"""


def idf(match: str, table: str = "lineitem") -> str:
    return f"coalesce((SELECT ln(count(*) / nullif(sum(({match})::INT), 0)) FROM {table}), 0)"


def case(match: str, weight: str) -> str:
    return f"CASE WHEN {match} THEN {weight} ELSE 0 END"


def ranked(score: str, table: str = "lineitem", tid: str = TID, k: int = 10, head: str = "") -> str:
    return f"WITH {head + ', ' if head else ''}s AS (SELECT {tid}, round({score}, 10) AS s FROM {table}) SELECT row_number() OVER (ORDER BY s DESC, {tid}) AS rank, {tid}, round(s, 6) AS score FROM s ORDER BY s DESC, {tid} LIMIT {k}"


def bandwidth(col: str, table: str) -> str:
    return f"(SELECT 1.06 * stddev_samp({col}) * pow(count({col}), -0.2) FROM {table})"


def kernel_idf(q: str, col: str, table: str) -> str:
    """The kernel sum over all rows."""
    return f"(SELECT ln(count(*) / sum(exp(-0.5 * pow(({col} - {q}) / (SELECT h FROM hh), 2)))) FROM {table})"


def smooth(col: str, table: str) -> str:
    """Bandwidth and least value, the values in bins of a sixteenth of the bandwidth by their centres, and the rarity at
    the centres of all steps."""
    return f"""hh AS (SELECT 1.06 * stddev_samp({col}) * pow(count({col}), -0.2) AS h, min({col}) AS lo, max({col}) AS top, count(*) AS n FROM {table}),
bb AS (SELECT (SELECT lo FROM hh) + (bin + 0.5) * (SELECT h / 16 FROM hh) AS c, count(*)::DOUBLE AS n FROM (SELECT floor(({col} - (SELECT lo FROM hh)) / (SELECT h / 16 FROM hh)) AS bin FROM {table}) GROUP BY bin),
st AS (SELECT j, c0 AS c, {smooth_idf('c0')} AS w FROM (SELECT j, (SELECT lo FROM hh) + (j + 0.5) * (SELECT h / 16 FROM hh) AS c0 FROM (SELECT unnest(range(-3, (SELECT floor((top - lo) / (h / 16)) FROM hh)::BIGINT + 4)) AS j)))"""


def smooth_idf(q: str) -> str:
    return f"(SELECT ln((SELECT n FROM hh) / sum(bb.n * exp(-0.5 * pow((bb.c - {q}) / (SELECT h FROM hh), 2)))) FROM bb)"


def in_range(col: str, table: str, lo: str, hi: str, grid: bool = False) -> str:
    """k(v, s): the coefficient of each value v: of the nearest value in the range the rarity between its steps, less by
    distance; with grid the largest over the steps in the range as well."""
    near = f"least(greatest(v, {lo}), {hi})"
    own = f"""own AS (SELECT v, exp(-0.5 * pow((v - near) / (SELECT h FROM hh), 2)) * (a.w * (1 - (place - floor(place))) + b.w * (place - floor(place))) AS s
  FROM (SELECT v, {near} AS near, ({near} - (SELECT lo FROM hh)) / (SELECT h / 16 FROM hh) - 0.5 AS place FROM (SELECT DISTINCT {col}::DOUBLE AS v FROM {table})) x JOIN st a ON a.j = floor(place)::BIGINT JOIN st b ON b.j = floor(place)::BIGINT + 1)"""
    if not grid:
        return f"{smooth(col, table)}, {own}, k AS (SELECT * FROM own)"
    return f"""{smooth(col, table)}, {own}, k AS (SELECT v, greatest(any_value(own.s), max(exp(-0.5 * pow((v - st.c) / (SELECT h FROM hh), 2)) * st.w)) AS s FROM own, st WHERE st.c BETWEEN {lo} AND {hi} GROUP BY v)"""


def gauss(q: str, col: str) -> str:
    return f"exp(-0.5 * pow(({col} - {q}) / (SELECT h FROM hh), 2))"


COLUMNS = {"l_orderkey": "l_orderkey::VARCHAR", "l_partkey": "l_partkey::VARCHAR", "l_suppkey": "l_suppkey::VARCHAR", "l_extendedprice": "l_extendedprice::DECIMAL(18,4)::VARCHAR", **CATEGORICAL}


def batch(table: str, columns: dict[str, str], k: int, n: int, sizes: tuple[int, int] | None, head: str = "") -> str:
    """Every query against every row: n queries with the values of drawn rows, on drawn attributes."""
    each = " UNION ALL ".join(f"SELECT {TID}, '{a}' AS attr, {c} AS val FROM {table}" for a, c in columns.items())
    size = f"{sizes[0]} + ('0x' || substr(md5('m|' || query_id), 1, 8))::BIGINT % {sizes[1] - sizes[0] + 1}" if sizes else str(len(columns))
    return f"""WITH {head}cells AS ({each}), w AS (SELECT attr, val, ln((SELECT count(*) FROM {table}) / count(*)) AS w FROM cells GROUP BY attr, val),
q AS (SELECT row_number() OVER (ORDER BY md5(concat_ws('|', '7', {KEYS})), {TID}) AS query_id, {TID} FROM {table} QUALIFY query_id <= {n}),
c AS (SELECT query_id, attr, val, row_number() OVER (PARTITION BY query_id ORDER BY md5('a|' || query_id || '|' || attr)) AS place FROM q JOIN cells USING ({TID})),
asked AS (SELECT query_id, attr, val, w FROM c JOIN w USING (attr, val) WHERE place <= {size}),
hits AS (SELECT query_id, {TID}, round(sum(w), 10) AS s FROM asked JOIN cells USING (attr, val) GROUP BY query_id, {TID}),
s AS (SELECT q.query_id, {", ".join("t." + x for x in TID.split(", "))}, coalesce(hits.s, 0) AS s FROM (SELECT query_id FROM q) q CROSS JOIN {table} t
  LEFT JOIN hits ON hits.query_id = q.query_id AND {" AND ".join(f"hits.{x} = t.{x}" for x in TID.split(", "))})
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY s DESC, {TID}) AS rank, {TID}, round(s, 6) AS score FROM s QUALIFY rank <= {k}"""


def drawn(least: int, most: int, k: int = 10, n: int = 100) -> str:
    return batch("lineitem", COLUMNS, k, n, (least, most))


def profile() -> str:
    """Lock-step reading of six lists: where it stops, from the definition of its bound."""
    lists = " UNION ALL ".join(f"SELECT {TID}, {i} AS list, (row_number() OVER (ORDER BY {TID}) - 1) * 6 + {i} AS pos, {idf(m)} AS w FROM lineitem WHERE {m}" for i, m in enumerate(SIX))
    return f"""WITH e AS ({lists}), f AS (SELECT {TID}, min(pos) AS first, round(sum(w), 10) AS s FROM e GROUP BY {TID}),
ends AS (SELECT list, max(pos) AS last, any_value(w) AS w FROM e GROUP BY list),
phase AS (SELECT 0 AS begin, round(sum(w), 10) AS bound FROM ends UNION ALL SELECT x.last, round(coalesce(sum(y.w), 0), 10) FROM ends x LEFT JOIN ends y ON y.last > x.last GROUP BY x.last),
met AS (SELECT begin, first, row_number() OVER (PARTITION BY begin ORDER BY first) AS n FROM phase JOIN f ON s >= bound - 1e-9),
stop AS (SELECT min(greatest(begin, first)) AS pos_at FROM met WHERE n = 10)
SELECT pos_at::BIGINT AS stop_at, (SELECT count(*) FROM e WHERE pos_at IS NULL OR pos <= pos_at) AS sorted_accesses, (SELECT count(*) FROM f WHERE pos_at IS NULL OR first <= pos_at) AS distinct_tuples FROM stop"""


STAR = "lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
KEYS = "l_orderkey::VARCHAR, l_linenumber::VARCHAR, l_partkey::VARCHAR, l_suppkey::VARCHAR, l_extendedprice::DECIMAL(18,4)::VARCHAR"
#: The planted log's rule, value by value.
PLANTED = """g AS (SELECT range AS i FROM range(84)),
asked AS (
  SELECT i, 'city' AS attr, 'NATION_' || (i * i % 7 % 4) AS val FROM g UNION SELECT i, 'has_a', 'true' FROM g WHERE i % 3 > 0 UNION SELECT i, 'has_b', 'true' FROM g WHERE i % 7 = 0
  UNION SELECT i, 'style', 'Brand#' || (i % 3 + 1) FROM g WHERE i % 2 = 1 UNION SELECT i, 'style', 'Brand#' || (i // 3 % 3 + 1) FROM g WHERE i % 2 = 1),
demand AS (SELECT attr, val, count(*) AS n FROM asked GROUP BY attr, val)"""


SKEWED = {"a": 7, "b": 25, "c": 50, "d": 300, "e": 2000}


def skew(z: float) -> str:
    """Ranks by the running sums of r ** -z."""
    sums = ", ".join(f"h_{a} AS (SELECT r, round(sum(pow(r, -{z})) OVER (ORDER BY r) / (SELECT sum(pow(r, -{z})) FROM (SELECT unnest(range(1, {d + 1}))::DOUBLE AS r)), 12) AS up FROM (SELECT unnest(range(1, {d + 1}))::DOUBLE AS r))" for a, d in SKEWED.items())
    draw = lambda a: f"('0x' || substr(md5(concat_ws('|', {KEYS}, '{a}')), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"
    lists = ", ".join(f"(SELECT list(up ORDER BY r) FROM h_{a} WHERE r < {d})" + f" AS l_{a}" for a, d in SKEWED.items())
    place = ", ".join(f"(len(list_filter(l_{a}, lambda x: x <= u_{a})) + 1)::BIGINT AS z_{a}" for a in SKEWED)
    view = f"{sums}, edges AS (SELECT {lists}), u AS (SELECT {TID}, {', '.join(f'{draw(a)} AS u_{a}' for a in SKEWED)} FROM lineitem), z AS MATERIALIZED (SELECT {TID}, {place} FROM u, edges), "
    return batch("z", {f"z_{a}": f"z_{a}::VARCHAR" for a in SKEWED}, 10, 100, (1, 5), view)


def judged() -> str:
    tid = "concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey)"
    rel = f"(('0x' || substr(md5(concat_ws('|', query_id, {tid})), 1, 4))::BIGINT < 30000)::INT AS rel"
    most = "((1 - pow(pow(2, -1 / 9.0::DOUBLE), sum(rel))) / (1 - pow(2, -1 / 9.0::DOUBLE)))"
    return f"WITH j AS (SELECT query_id, rank, {rel} FROM ({drawn(3, 3)})) SELECT query_id, 1::BIGINT AS user_id, round(CASE WHEN sum(rel) > 0 THEN sum(rel * pow(2, -(rank - 1) / 9.0::DOUBLE)) / {most} ELSE 0 END, 6) AS r FROM j GROUP BY query_id"


def numeric_demand(measure: str) -> str:
    """A size by what the log asks for: kernel sums over the ends of its ranges, against the greatest of all."""
    head = f"""{LOG}, o AS (SELECT l_orderkey, min(p_size)::DOUBLE AS lo, max(p_size)::DOUBLE AS hi FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey),
e AS (SELECT lo AS v FROM o UNION ALL SELECT hi FROM o), c AS (SELECT v, count(*) AS n FROM e GROUP BY v),
m AS (SELECT p.v, sum(c.n * exp(-0.5 * pow((c.v - p.v) / {bandwidth('v', 'e')}, 2))) AS mass FROM c, (SELECT v FROM c UNION SELECT 20::DOUBLE) p GROUP BY p.v),
hh AS (SELECT {bandwidth('p_size', 'part')} AS h)"""
    own, top = "(SELECT mass FROM m WHERE v = 20)", "greatest((SELECT max(mass) FROM m), (SELECT max(rqf) FROM rq))"
    weight = f"{own} / {top}" if measure == "qf" else f"({own} + 1) / ({top} + 1) * {kernel_idf('20', 'p_size', 'part')}"
    return ranked(f"{gauss('20', 'p_size')} * ({weight})", "part", "p_partkey", head=head)


def two_flags() -> str:
    rare = lambda f: f"(SELECT ln(count(*) / sum({f}::INT)) FROM v)"
    often = lambda f: f"(SELECT n / (SELECT max(n) FROM demand) FROM demand WHERE attr = '{f}')"
    one = lambda m, w: f"SELECT '{m}' AS measure, has_a, has_b, n, round(has_a::INT * {w('has_a')} + has_b::INT * {w('has_b')}, 6) AS score FROM c"
    return f"WITH {PLANTED}, v AS (SELECT l_discount >= 0.09 AS has_a, l_tax <= 0.01 AS has_b FROM {STAR}), c AS (SELECT has_a, has_b, count(*) AS n FROM v GROUP BY ALL) {one('idf', rare)} UNION ALL {one('qf', often)}"


def price_or_flag() -> str:
    return f"""WITH vv AS (SELECT l_extendedprice AS price, l_discount >= 0.09 AS has_a FROM {STAR}), {in_range('price', 'vv', '20000', '40000')},
r AS (SELECT has_a, price BETWEEN 20000 AND 40000 AS in_range, s + has_a::INT * (SELECT ln(count(*) / sum(has_a::INT)) FROM vv) AS s FROM vv JOIN k ON price = v WHERE has_a OR price BETWEEN 20000 AND 40000)
SELECT 'idf' AS measure, has_a, in_range, count(*) AS n, round(avg(s), 6) AS mean_score FROM r GROUP BY ALL
UNION ALL SELECT 'overlap', has_a, in_range, count(*), (has_a::INT + in_range::INT)::DOUBLE FROM r GROUP BY ALL"""


def priced(score: str, head: str) -> str:
    """Ranks lineitem by a score that may use the price's coefficient k.s."""
    return f"WITH {head}, s AS (SELECT {TID}, round({score}, 10) AS s FROM lineitem JOIN k ON l_extendedprice = k.v) SELECT row_number() OVER (ORDER BY s DESC, {TID}) AS rank, {TID}, round(s, 6) AS score FROM s ORDER BY s DESC, {TID} LIMIT 10"


def oracle_sql() -> dict[str, str]:
    six = ranked(" + ".join(case(m, idf(m)) for m in SIX))
    overlap = ranked(" + ".join(f"({m})::INT::DOUBLE" for m in SIX))
    price = smooth("l_extendedprice", "lineitem")
    numeric = f"{gauss('30000', 'l_extendedprice')} * {smooth_idf('30000')}"
    mixed = ranked(f"{case(SIX[0], idf(SIX[0]))} + {case(SIX[2], idf(SIX[2]))} + {numeric}", head=price)
    sets = [f"l_linenumber = {v}" for v in (1, 3, 5)]
    in_max = "CASE " + " ".join(f"WHEN {m} THEN {idf(m)}" for m in sets) + " ELSE 0 END"
    flag, of_price = case(SIX[0], idf(SIX[0])), lambda grid=False: in_range("l_extendedprice", "lineitem", "20000", "40000", grid)
    clamp = priced(f"k.s + {flag}", of_price())
    weight = lambda name, a, v: f"(SELECT {name} FROM qf WHERE attr = '{a}' AND val = '{v}')"
    of_part = lambda f: ranked(f"{f('p_brand', 'Brand#1')} + {f('p_type', 'PROMO')}", "part", "p_partkey", head=f"{LOG}, {PART_IDF}, {PAIRS}")
    qf = of_part(lambda a, v: case(f"{a} = '{v}'", weight("qf", a, v)))
    qfidf = of_part(lambda a, v: case(f"{a} = '{v}'", f"{weight('qf_smooth', a, v)} * (SELECT idf FROM pidf WHERE attr = '{a}' AND val = '{v}')"))
    cooccur = of_part(lambda a, v: f"CASE WHEN {a} = '{v}' THEN {weight('qf', a, v)} ELSE coalesce((SELECT coeff FROM pairs WHERE pairs.attr = '{a}' AND pairs.q = '{v}' AND pairs.t = part.{a}), 0) END")
    cells = " UNION ALL ".join(f"SELECT '{a}' AS attr, {c} AS val FROM lineitem" for a, c in CATEGORICAL.items())
    jaccard = f"WITH {LOG}, {PAIRS} SELECT attr, t, q, n_both, n_either, round(jaccard, 6) AS jaccard, round(coeff, 6) AS coeff FROM pairs"
    two = [SIX[0], SIX[1]]
    ties = lambda sign: f"""WITH a AS (SELECT l_linenumber AS v, ln((SELECT count(*) FROM lineitem) / count(*)) AS w FROM lineitem GROUP BY 1), b AS (SELECT l_quantity AS v, ln((SELECT count(*) FROM lineitem) / count(*)) AS w FROM lineitem GROUP BY 1),
s AS (SELECT {TID}, round({" + ".join(case(m, idf(m)) for m in two)}, 10) AS s, round({sign}a.w + {sign}b.w, 10) AS t FROM lineitem JOIN a ON a.v = l_linenumber JOIN b ON b.v = l_quantity)
SELECT row_number() OVER (ORDER BY s DESC, t DESC, {TID}) AS rank, {TID}, round(s, 6) AS score, round(t, 6) AS tie FROM s ORDER BY s DESC, t DESC, {TID} LIMIT 10"""  # noqa: E731
    demand = f"round({{names}}coalesce((SELECT ln(qf_smooth) FROM qf WHERE attr = 'p_brand' AND val = p_brand), ln(1 / ((SELECT max(rqf) FROM rq) + 1))), 10)"
    out = {
        "overlap_topk": overlap, "threshold_overlap": overlap, "idf_topk": six, "expert_topk": ranked(f"{case(SIX[0], '2.0')} + {case(SIX[2], '1.5')}"), "numeric_idf_topk": ranked(numeric, head=price), "mixed_topk": mixed, "threshold_numeric": mixed,
        "in_set_max": ranked(f"{in_max} + {case(SIX[0], idf(SIX[0]))}"), "in_set_avg": ranked(f"({in_max}) / 3 + {case(SIX[0], idf(SIX[0]))}"), "range_grid": priced(f"k.s + {flag}", of_price(True)), "range_clamp": clamp, "two_sided_range": clamp, "threshold_range": clamp,
        "idf_weights": f"SELECT attr, val, count(*)::BIGINT AS freq, (SELECT count(*) FROM lineitem)::BIGINT AS n, round(ln((SELECT count(*) FROM lineitem) / count(*)), 6) AS idf FROM ({cells}) GROUP BY attr, val",
        "kernel_idf_points": f"WITH hh AS (SELECT {bandwidth('o_totalprice', 'orders')} AS h) SELECT q::DOUBLE AS q, round({kernel_idf('q', 'o_totalprice', 'orders')}, 6) AS idf FROM unnest([50000, 100000, 150000, 200000, 450000]) t(q)",
        "smooth_hist": "WITH b AS (SELECT floor((p_size - (SELECT min(p_size) FROM part)) / 0.5)::BIGINT AS bin, count(*)::BIGINT AS cnt FROM part GROUP BY 1), m AS (SELECT x.bin, x.cnt, sum(y.cnt * exp(-0.5 * pow((x.bin - y.bin) / 4.0, 2))) AS mass FROM b x JOIN b y ON abs(x.bin - y.bin) <= 16 GROUP BY x.bin, x.cnt) SELECT bin, round((SELECT min(p_size) FROM part) + (bin + 0.5) * 0.5, 6)::DOUBLE AS center, cnt, round(ln((SELECT count(*) FROM part) / mass), 6) AS idf FROM m",
        "qf_weights": f"WITH {LOG} SELECT attr, val, rqf, rqf_max, round(qf, 6) AS qf, round(qf_smooth, 6) AS qf_smooth FROM qf",
        "qfidf_weights": f"WITH {LOG}, {PART_IDF} SELECT attr, val, freq, coalesce(rqf, 0)::BIGINT AS rqf, round(idf, 6) AS idf, round(coalesce(qf_smooth, 1 / ((SELECT max(rqf) FROM rq) + 1)), 6) AS qf_smooth, round(coalesce(qf_smooth, 1 / ((SELECT max(rqf) FROM rq) + 1)) * idf, 6) AS qfidf FROM pidf FULL JOIN qf USING (attr, val)",
        "qf_topk": qf, "threshold_qf": qf, "qfidf_topk": qfidf, "cooccur_topk": cooccur, "threshold_cooccur": cooccur, "jaccard_pairs": jaccard, "fpgrowth_pairs": jaccard, "score_classes": f"SELECT round({' + '.join(case(m, idf(m)) for m in SIX)}, 6) AS score, count(*) AS n FROM lineitem GROUP BY 1",
        "sequence_pairs": "SELECT 'event_type' AS attr, t, q, count(*) AS n FROM (SELECT event_type AS t, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id, event_type) AS q FROM events) WHERE q IS NOT NULL GROUP BY t, q",
        "bucket_width_topk": "WITH e AS (SELECT min(o_totalprice) AS lo, (max(o_totalprice) - min(o_totalprice)) / 20 AS w, count(*) AS n FROM orders), b AS (SELECT o_orderkey, least(floor((o_totalprice - lo) / w), 19) = least(floor((150000 - lo) / w), 19) AS same FROM orders, e) SELECT row_number() OVER (ORDER BY s DESC, o_orderkey) AS rank, o_orderkey, round(s, 6) AS score FROM (SELECT o_orderkey, CASE WHEN same THEN ln((SELECT count(*) FROM b) / (SELECT count(*) FROM b WHERE same)) ELSE 0 END AS s FROM b) ORDER BY s DESC, o_orderkey LIMIT 10",
        "tfidf_cosine": """WITH d AS (SELECT doc_id AS id, term, count(*) AS tf FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS term FROM documents) WHERE term <> '' GROUP BY ALL),
q AS (SELECT item_id AS id, term, count(*) AS tf FROM (SELECT item_id, unnest(regexp_split_to_array(lower(text), '[^a-z]+')) AS term FROM benchmark) WHERE term <> '' GROUP BY ALL),
i AS (SELECT term, ln((SELECT count(*) FROM documents) / count(*)) AS idf FROM d GROUP BY term), dw AS (SELECT d.id, d.term, tf * idf AS w FROM d JOIN i USING (term)), qw AS (SELECT q.id, q.term, tf * idf AS w FROM q JOIN i USING (term)),
dn AS (SELECT id, sqrt(sum(w * w)) AS n FROM dw GROUP BY id), qn AS (SELECT id, sqrt(sum(w * w)) AS n FROM qw GROUP BY id),
s AS (SELECT qw.id AS query_id, dw.id AS doc_id, sum(qw.w * dw.w) AS dot FROM qw JOIN dw USING (term) GROUP BY ALL),
r AS (SELECT query_id, doc_id, round(dot / (dn.n * qn.n), 5) AS score FROM s JOIN dn ON dn.id = doc_id JOIN qn ON qn.id = query_id)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id) AS rank, doc_id, score FROM r QUALIFY rank <= 5""",
        "tie_idf_rare": ties(""), "tie_idf_common": ties("-"),
        "tie_qf": f"WITH {LOG}, s AS (SELECT p_partkey, round({case(chr(112) + '_type = ' + chr(39) + 'PROMO' + chr(39), idf(chr(112) + '_type = ' + chr(39) + 'PROMO' + chr(39), 'part'))}, 10) AS s, {demand.format(names='ln(1 / ((SELECT max(rqf) FROM rq) + 1)) + ')} AS t FROM part) SELECT row_number() OVER (ORDER BY s DESC, t DESC, p_partkey) AS rank, p_partkey, round(s, 6) AS score, round(t, 6) AS tie FROM s ORDER BY s DESC, t DESC, p_partkey LIMIT 10",
        "many_answers": f"WITH {LOG}, s AS (SELECT p_partkey, {demand.format(names='')} AS t FROM part WHERE p_type = 'PROMO') SELECT row_number() OVER (ORDER BY t DESC, p_partkey) AS rank, p_partkey, round(t, 6) AS tie FROM s ORDER BY t DESC, p_partkey LIMIT 10",
        "vector_topk": "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], (SELECT embedding FROM embeddings WHERE vec_id = 0)::DOUBLE[]), 5) AS score FROM embeddings ORDER BY score DESC, vec_id LIMIT 10",
        "boolean_select": f"SELECT {TID} FROM lineitem WHERE {' AND '.join(SIX[:3])} AND l_extendedprice BETWEEN 20000 AND 40000",
        "random_topk": f"SELECT {TID}, md5(concat_ws('|', '7', l_orderkey::VARCHAR, l_linenumber::VARCHAR, l_partkey::VARCHAR, l_suppkey::VARCHAR, l_extendedprice::DECIMAL(18,4)::VARCHAR)) AS draw FROM lineitem ORDER BY draw, {TID} LIMIT 25",
        "log_sample_qf": f"WITH {LOG} SELECT attr, val, count(*)::BIGINT AS rqf FROM cond WHERE ('0x' || substr(md5('7|' || query_id), 1, 8))::BIGINT < {int(0.25 * 2**32)} GROUP BY attr, val",
        "parse_log": "SELECT DISTINCT l_orderkey AS query_id, 'p_brand' AS attr, 'in' AS op, p_brand AS val, NULL::DOUBLE AS lo, NULL::DOUBLE AS hi FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey UNION ALL SELECT DISTINCT l_orderkey, 'p_type', 'in', p_type, NULL, NULL FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey UNION ALL SELECT l_orderkey, 'p_size', 'range', NULL, min(p_size)::DOUBLE, max(p_size)::DOUBLE FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey GROUP BY l_orderkey",
        "stream_qf_windows": "SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, 'event_type' AS attr, event_type AS val, count(*) AS rqf FROM events GROUP BY ALL",
        "batch_topk": batch("lineitem", {a: CATEGORICAL[a] for a in ATTRS[:4]}, 10, 20, None), "access_profile": profile(),
    }
    out |= {k: six for k in ("threshold_idf", "threshold_partial_index", "threshold_rarest", "threshold_steepest", "threshold_dedupe", "block_topk", "inverted_topk", "signature_topk", "full_sort_topk")}
    out |= {k: out["in_set_max"] for k in ("threshold_in_set", "signature_sets")} | {"threshold_ties": out["tie_idf_rare"], "threshold_qfidf": qfidf}
    met = f"(CASE WHEN {' OR '.join(sets)} THEN 1 ELSE 0 END + ({SIX[0]})::INT)"
    out["full_first_topk"] = f"WITH s AS (SELECT {TID}, {met} AS met, round({in_max} + {flag}, 10) AS s FROM lineitem) SELECT row_number() OVER (ORDER BY met DESC, s DESC, {TID}) AS rank, {TID}, round(s, 6) AS score FROM s ORDER BY met DESC, s DESC, {TID} LIMIT 10"
    whole = in_range("l_extendedprice", "lineitem", "(SELECT lo FROM hh)", "(SELECT top FROM hh)")
    out["tie_numeric"] = f"""WITH {whole}, a AS (SELECT l_linenumber AS v, ln((SELECT count(*) FROM lineitem) / count(*)) AS w FROM lineitem GROUP BY 1),
s AS (SELECT {TID}, round({" + ".join(case(m, idf(m)) for m in two)}, 10) AS s, round(a.w + k.s, 10) AS t FROM lineitem JOIN a ON a.v = l_linenumber JOIN k ON k.v = l_extendedprice)
SELECT row_number() OVER (ORDER BY s DESC, t DESC, {TID}) AS rank, {TID}, round(s, 6) AS score, round(t, 6) AS tie FROM s ORDER BY s DESC, t DESC, {TID} LIMIT 10"""
    city, kind = "n_name = 'NATION_1'", "p_type = 'PROMO'"
    out["star_topk"] = ranked(" + ".join(case(m, idf(m, "v")) for m in (city, kind, "l_linenumber = 3")), "v", head=f"v AS (SELECT * FROM {STAR})")
    out |= {f"e8_skew_z{str(z).replace('.', '')}": skew(z) for z in (0.5, 1.0, 2.0, 3.0)}
    out |= {"r_metric": judged(), "qf_numeric_topk": numeric_demand("qf"), "threshold_qf_numeric": numeric_demand("qf"), "qfidf_numeric_topk": numeric_demand("qfidf"), "e4_flag_flag": two_flags(), "e4_price_flag": price_or_flag()}
    out["bucket_depth_topk"] = "WITH e AS (SELECT unnest(quantile_disc(o_totalprice, [x / 20 for x in range(1, 20)])) AS edge FROM orders), b AS (SELECT o_orderkey, (SELECT count(*) FROM e WHERE o_totalprice > edge) = (SELECT count(*) FROM e WHERE 150000 > edge) AS same FROM orders), s AS (SELECT o_orderkey, CASE WHEN same THEN (SELECT ln(count(*) / sum(same::INT)) FROM b) ELSE 0 END AS s FROM b) SELECT row_number() OVER (ORDER BY s DESC, o_orderkey) AS rank, o_orderkey, round(s, 6) AS score FROM s ORDER BY s DESC, o_orderkey LIMIT 10"
    out |= oracle_study.oracle_sql()
    return out | {f"e5_w{m}": drawn(m, m) for m in range(1, 6)} | {f"e6_k{k}": drawn(1, 5, k) for k in (1, 10, 50, 100, 500)}
