"""DuckDB SQL for the user study with planted judges, written from its definitions and not from the plans."""

from __future__ import annotations

TID = "l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
KEYS = "l_orderkey::VARCHAR, l_linenumber::VARCHAR, l_partkey::VARCHAR, l_suppkey::VARCHAR, l_extendedprice::DECIMAL(18,4)::VARCHAR"
STAR = "lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
ATTRS = ["city", "has_a", "has_b", "style"]
CLASSES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
LISTINGS = f"SELECT {TID}, n_name AS city, l_discount >= 0.09 AS has_a, l_tax <= 0.01 AS has_b, p_brand AS style, p_type AS class FROM {STAR}"
#: What judges look for: the share of queries that ask for a value, in the long run of the planted log.
WANTED = "(VALUES ('city', 'NATION_0', 3 / 7), ('city', 'NATION_1', 2 / 7), ('city', 'NATION_2', 2 / 7), ('has_a', 'true', 2 / 3), ('has_b', 'true', 1 / 7), ('style', 'Brand#1', 5 / 18), ('style', 'Brand#2', 5 / 18), ('style', 'Brand#3', 5 / 18)) AS d(attr, val, share)"


def planted(name: str, first: int, end: int) -> str:
    """The planted log's queries from number `first` on, value by value."""
    g = f"(SELECT unnest(range({first}, {end})) AS i)"
    style = f"SELECT i, 'style', 'Brand#' || ({{0}} % 3 + 1) FROM {g} WHERE i % 2 = 1"
    return f"""{name} AS (SELECT i - {first} AS query_id, attr, val FROM (SELECT i, 'city' AS attr, 'NATION_' || (i * i % 7 % 4) AS val FROM {g} UNION SELECT i, 'has_a', 'true' FROM {g} WHERE i % 3 > 0
  UNION SELECT i, 'has_b', 'true' FROM {g} WHERE i % 7 = 0 UNION {style.format('i')} UNION {style.format('(i // 3)')}))"""


def weights(keep: str) -> str:
    """idf, rqf, qf and qfidf of the listings' and the log's values that meet a condition."""
    cells = " UNION ALL ".join(f"SELECT '{a}' AS attr, {a}::VARCHAR AS val FROM v" for a in ATTRS)
    return f"""{planted('logged', 0, 84)}, rq AS (SELECT attr, val, count(*) AS rqf FROM logged GROUP BY attr, val),
rare AS (SELECT attr, val, ln((SELECT count(*) FROM v) / count(*)) AS idf FROM ({cells}) GROUP BY attr, val),
every AS (SELECT attr, val, coalesce(idf, 0) AS idf, coalesce(rqf, 0) AS rqf, coalesce(rqf, 0) / (SELECT max(rqf) FROM rq) AS qf, (coalesce(rqf, 0) + 1) / ((SELECT max(rqf) FROM rq) + 1) * coalesce(idf, 0) AS qfidf FROM rare FULL JOIN rq USING (attr, val)),
w AS (SELECT * FROM every WHERE {keep})"""


def stacked(measures: dict[str, str]) -> str:
    return "m AS (" + " UNION ALL ".join(f"SELECT '{name}' AS measure, attr, val, {w}::DOUBLE AS w FROM w" for name, w in measures.items()) + ")"


def lists(best: str, drawn: str) -> str:
    """Lists of 25: the best rows, then the drawn ones that aren't among them. Both have query_id, the key, attributes."""
    return f"""best AS ({best}), drawn AS ({drawn}),
filled AS (SELECT query_id, {TID}, {', '.join(ATTRS)}, '' AS draw FROM best UNION ALL SELECT query_id, {TID}, {', '.join(ATTRS)}, draw FROM drawn ANTI JOIN best USING (query_id, {TID})),
lists AS (SELECT query_id, concat_ws('-', {KEYS}) AS tid, {', '.join(ATTRS)} FROM filled QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY draw, {TID}) <= 25),
of_rows AS ({" UNION ALL ".join(f"SELECT query_id, tid, '{a}' AS attr, {a}::VARCHAR AS val FROM lists" for a in ATTRS)})"""


def few() -> str:
    """The lists of the eight test queries, from the five best rows of each measure."""
    by_row = " UNION ALL ".join(f"SELECT query_id, measure, {TID}, w FROM v JOIN terms ON attr = '{a}' AND val = {a}::VARCHAR" for a in ATTRS)
    best = f"""SELECT DISTINCT query_id, {TID}, {', '.join(ATTRS)} FROM (
  SELECT query_id, {TID} FROM (SELECT q.query_id, q.measure, {TID}, coalesce(s, 0) AS s FROM (SELECT DISTINCT query_id, measure FROM terms) q CROSS JOIN v
    LEFT JOIN (SELECT query_id, measure, {TID}, round(sum(w), 10) AS s FROM ({by_row}) GROUP BY ALL) h USING (query_id, measure, {TID}))
  QUALIFY row_number() OVER (PARTITION BY query_id, measure ORDER BY s DESC, {TID}) <= 5) JOIN v USING ({TID})"""
    draw = f"md5(concat_ws('|', '7', {KEYS}, {', '.join(a + '::VARCHAR' for a in ATTRS)}))"
    drawn = f"SELECT (row_number() OVER (ORDER BY draw, {TID}) - 1) % 8 AS query_id, * FROM (SELECT {TID}, {', '.join(ATTRS)}, {draw} AS draw FROM v ORDER BY draw, {TID} LIMIT 200)"
    measures = {"overlap": "1", "idf": "idf", "qf": "qf", "qfidf": "qfidf"}
    asked = weights("(attr, val) IN (SELECT (attr, val) FROM asked)")
    return f"WITH v AS ({LISTINGS}), {planted('asked', 84, 92)}, {asked}, {stacked(measures)}, terms AS (SELECT query_id, measure, attr, val, w FROM asked JOIN m USING (attr, val)), {lists(best, drawn)}, cells AS (SELECT * FROM of_rows SEMI JOIN asked USING (query_id, attr, val))"


def judged(measures: list[str], weights_of: str = "m") -> str:
    """r of each measure for each query and judge, from lists, cells, w and the measures' weights."""
    names = ", ".join(f"('{m}')" for m in measures)
    return f"""u AS (SELECT attr, val, coalesce(share, 0) * (0.5 + 0.5 * idf / (SELECT coalesce(nullif(max(idf), 0), 1) FROM w)) AS u FROM w LEFT JOIN {WANTED} USING (attr, val)),
sums AS (SELECT query_id, tid, measure, round(sum(w), 10) AS s FROM cells JOIN {weights_of} USING (attr, val) GROUP BY ALL),
placed AS (SELECT query_id, tid, measure, row_number() OVER (PARTITION BY query_id, measure ORDER BY coalesce(s, 0) DESC, md5(concat_ws('|', measure, tid))) AS rank FROM (SELECT query_id, tid, measure FROM lists, (VALUES {names}) AS x(measure)) LEFT JOIN sums USING (query_id, tid, measure)),
worth AS (SELECT query_id, tid, sum(u) AS u FROM cells JOIN u USING (attr, val) GROUP BY ALL),
seen AS (SELECT query_id, tid, user_id, coalesce(u, 0) + 0.3::DOUBLE * (('0x' || substr(md5(concat_ws('|', user_id, query_id, tid)), 1, 8))::BIGINT / 4294967296.0::DOUBLE) AS u FROM (SELECT query_id, tid, unnest(range(5)) AS user_id FROM lists) LEFT JOIN worth USING (query_id, tid)),
liked AS (SELECT query_id, tid, user_id FROM seen QUALIFY row_number() OVER (PARTITION BY query_id, user_id ORDER BY u DESC, tid) <= 11),
r AS (SELECT measure, query_id, user_id, sum(pow(2, -(rank - 1) / 9.0::DOUBLE)) / ((1 - pow(pow(2, -1 / 9.0::DOUBLE), count(*))) / (1 - pow(2, -1 / 9.0::DOUBLE))) AS r FROM placed JOIN liked USING (query_id, tid) GROUP BY ALL)"""


def log_size() -> str:
    setups = [f"{f}|{s}" for f in (0.1, 0.25, 0.5, 0.75, 1.0) for s in (1, 2, 3, 4)]
    parts = f"""setups AS (SELECT * FROM (VALUES {", ".join(f"('{x}', '{x.split('|')[1]}', {x.split('|')[0]}::DOUBLE)" for x in setups)}) AS x(measure, seed, fraction)),
counts AS (SELECT measure, attr, val, count(*) AS n FROM logged, setups WHERE ('0x' || substr(md5(concat_ws('|', seed, query_id)), 1, 8))::BIGINT / 4294967296.0::DOUBLE < fraction GROUP BY ALL),
learnt AS (SELECT measure, attr, val, n / max(n) OVER (PARTITION BY measure) AS w FROM counts)"""
    return f"{few()}, {parts}, {judged(setups, 'learnt')} SELECT split_part(measure, '|', 1)::DOUBLE AS fraction, round(avg(r), 6) AS mean_r, count(*) AS lists FROM r GROUP BY 1"


def many() -> str:
    """Ties among the rows of a class, by what their open attributes are worth."""
    ties = {"tie_qf": "ln(rqf + 1)", "tie_idf_rare": "idf", "tie_idf_common": "-idf"}
    number = f"list_position([{', '.join(repr(c) for c in CLASSES)}], class) - 1"
    joins = " ".join(f"JOIN m AS m_{a} ON m_{a}.attr = '{a}' AND m_{a}.val = v.{a}::VARCHAR" + (f" AND m_{a}.measure = m_{ATTRS[0]}.measure" if a != ATTRS[0] else "") for a in ATTRS)
    scores = f"SELECT {number} AS query_id, m_city.measure, {TID}, {', '.join(ATTRS)}, round({' + '.join(f'm_{a}.w' for a in ATTRS)}, 10) AS s FROM v {joins}"
    best = f"SELECT DISTINCT query_id, {TID}, {', '.join(ATTRS)} FROM (SELECT * FROM ({scores}) QUALIFY row_number() OVER (PARTITION BY query_id, measure ORDER BY s DESC, {TID}) <= 5)"
    drawn = f"SELECT {number} AS query_id, {TID}, {', '.join(ATTRS)}, md5(concat_ws('|', {KEYS})) AS draw FROM v QUALIFY row_number() OVER (PARTITION BY class ORDER BY draw, {TID}) <= 25"
    return f"""WITH v AS (SELECT * FROM ({LISTINGS}) WHERE class IN ({', '.join(repr(c) for c in CLASSES)})), {weights('true')}, {stacked(ties)}, {lists(best, drawn)}, cells AS (SELECT * FROM of_rows), {judged([*ties, 'random'])}
SELECT measure, round(avg(r), 6) AS mean_r, count(*) AS lists FROM r GROUP BY measure"""


def oracle_sql() -> dict[str, str]:
    quality = judged(["overlap", "idf", "qf", "qfidf", "random"])
    return {
        "pooled_lists": f"{few()} SELECT * FROM lists",
        "e1_quality": f"{few()}, {quality} SELECT measure, round(avg(r), 6) AS mean_r, count(*) AS lists FROM r GROUP BY measure",
        "e2_log_size": log_size(),
        "e3_many": many(),
    }
