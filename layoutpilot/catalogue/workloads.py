"""The benchmark-like query workload on the given tables: texts that both engines read."""

from __future__ import annotations

from layoutpilot.registry import both

REV = "l_extendedprice * (1 - l_discount)"
H = {
    "h1": f"SELECT l_returnflag, l_linestatus, sum(l_quantity) AS qty, round(sum(l_extendedprice), 2) AS price, round(sum({REV}), 2) AS disc_price, round(avg(l_discount), 6) AS avg_disc, count(*) AS n FROM {{lineitem}} WHERE l_shipdate <= TIMESTAMP '2001-09-02 00:00:00' GROUP BY l_returnflag, l_linestatus",
    "h2": "SELECT n_name, count(*) AS suppliers, min(s_acctbal) AS least FROM {supplier} JOIN {nation} ON s_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey WHERE r_name = 'EUROPE' AND s_suppkey IN (SELECT l_suppkey FROM {lineitem} JOIN {part} ON l_partkey = p_partkey WHERE p_size = 15 AND p_type LIKE 'STAND%') GROUP BY n_name",
    "h3": f"SELECT o_orderkey, round(sum({REV}), 2) AS revenue, o_orderdate FROM {{customer}} JOIN {{orders}} ON c_custkey = o_custkey JOIN {{lineitem}} ON l_orderkey = o_orderkey WHERE c_mktsegment = 'BUILDING' AND o_orderdate < TIMESTAMP '1997-03-15 00:00:00' AND l_shipdate > TIMESTAMP '1997-03-15 00:00:00' GROUP BY o_orderkey, o_orderdate ORDER BY revenue DESC, o_orderkey LIMIT 10",
    "h4": "SELECT o_orderpriority, count(*) AS n FROM {orders} WHERE o_orderdate >= TIMESTAMP '1997-07-01 00:00:00' AND o_orderdate < TIMESTAMP '1997-10-01 00:00:00' AND EXISTS (SELECT 1 FROM {lineitem} WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') GROUP BY o_orderpriority",
    "h5": f"SELECT n_name, round(sum({REV}), 2) AS revenue FROM {{customer}} JOIN {{orders}} ON c_custkey = o_custkey JOIN {{lineitem}} ON l_orderkey = o_orderkey JOIN {{supplier}} ON l_suppkey = s_suppkey JOIN {{nation}} ON s_nationkey = n_nationkey JOIN {{region}} ON n_regionkey = r_regionkey WHERE r_name = 'ASIA' AND o_orderdate >= TIMESTAMP '1996-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1997-01-01 00:00:00' GROUP BY n_name",
    "h6": "SELECT round(sum(l_extendedprice * l_discount), 2) AS revenue FROM {lineitem} WHERE l_shipdate >= TIMESTAMP '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1997-01-01 00:00:00' AND l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24",
    "h7": f"SELECT s.n_name AS supp, c.n_name AS cust, CAST(year(l_shipdate) AS INT) AS y, round(sum({REV}), 2) AS revenue FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey JOIN {{customer}} ON o_custkey = c_custkey JOIN {{supplier}} ON l_suppkey = s_suppkey JOIN {{nation}} s ON s_nationkey = s.n_nationkey JOIN {{nation}} c ON c_nationkey = c.n_nationkey WHERE l_shipdate >= TIMESTAMP '1996-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1998-01-01 00:00:00' AND ((s.n_name = 'NATION_3' AND c.n_name = 'NATION_7') OR (s.n_name = 'NATION_7' AND c.n_name = 'NATION_3')) GROUP BY s.n_name, c.n_name, year(l_shipdate)",
    "h8": f"SELECT CAST(year(o_orderdate) AS INT) AS y, round(sum(CASE WHEN n_name = 'NATION_5' THEN {REV} ELSE 0 END) / sum({REV}), 6) AS share FROM {{lineitem}} JOIN {{orders}} ON l_orderkey = o_orderkey JOIN {{part}} ON l_partkey = p_partkey JOIN {{supplier}} ON l_suppkey = s_suppkey JOIN {{nation}} ON s_nationkey = n_nationkey WHERE o_orderdate >= TIMESTAMP '1997-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1999-01-01 00:00:00' AND p_type = 'ECONOMY' GROUP BY year(o_orderdate)",
    "h9": f"SELECT n_name, CAST(year(o_orderdate) AS INT) AS y, round(sum({REV}), 2) AS profit FROM {{lineitem}} JOIN {{part}} ON l_partkey = p_partkey JOIN {{orders}} ON l_orderkey = o_orderkey JOIN {{supplier}} ON l_suppkey = s_suppkey JOIN {{nation}} ON s_nationkey = n_nationkey WHERE p_name LIKE '%bolt%' GROUP BY n_name, year(o_orderdate)",
    "h10": f"SELECT c_custkey, round(sum({REV}), 2) AS revenue FROM {{customer}} JOIN {{orders}} ON c_custkey = o_custkey JOIN {{lineitem}} ON l_orderkey = o_orderkey WHERE o_orderdate >= TIMESTAMP '1997-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1997-04-01 00:00:00' AND l_returnflag = 'R' GROUP BY c_custkey ORDER BY revenue DESC, c_custkey LIMIT 20",
    "h11": "WITH v AS (SELECT n_name, sum(l_quantity) AS v FROM {lineitem} JOIN {supplier} ON l_suppkey = s_suppkey JOIN {nation} ON s_nationkey = n_nationkey GROUP BY n_name) SELECT n_name, v FROM v WHERE v > (SELECT sum(v) * 0.03 FROM v)",
    "h12": "SELECT CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 'high' ELSE 'low' END AS class, count(*) AS n FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey WHERE l_shipdate >= TIMESTAMP '1998-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1999-01-01 00:00:00' GROUP BY CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 'high' ELSE 'low' END",
    "h13": "SELECT orders_of, count(*) AS customers FROM (SELECT c_custkey, count(o_orderkey) AS orders_of FROM {customer} LEFT JOIN {orders} ON c_custkey = o_custkey AND o_orderpriority <> '5-LOW' GROUP BY c_custkey) t GROUP BY orders_of",
    "h14": f"SELECT round(100.0 * sum(CASE WHEN p_type = 'PROMO' THEN {REV} ELSE 0 END) / sum({REV}), 6) AS promo FROM {{lineitem}} JOIN {{part}} ON l_partkey = p_partkey WHERE l_shipdate >= TIMESTAMP '1997-09-01 00:00:00' AND l_shipdate < TIMESTAMP '1997-10-01 00:00:00'",
    "h15": f"WITH r AS (SELECT l_suppkey, round(sum({REV}), 2) AS total FROM {{lineitem}} WHERE l_shipdate >= TIMESTAMP '1997-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1997-04-01 00:00:00' GROUP BY l_suppkey) SELECT s_suppkey, s_name, total FROM {{supplier}} JOIN r ON s_suppkey = l_suppkey WHERE total = (SELECT max(total) FROM r)",
    "h16": "SELECT p_brand, p_type, p_size, count(DISTINCT l_suppkey) AS suppliers FROM {part} JOIN {lineitem} ON p_partkey = l_partkey WHERE p_brand <> 'Brand#4' AND p_size IN (9, 14, 19, 23, 36, 45, 49, 3) GROUP BY p_brand, p_type, p_size",
    "h17": "SELECT round(sum(l_extendedprice) / 7.0, 2) AS yearly FROM {lineitem} l JOIN {part} p ON l.l_partkey = p.p_partkey JOIN (SELECT l_partkey AS pk, avg(l_quantity) AS aq FROM {lineitem} GROUP BY l_partkey) a ON a.pk = l.l_partkey WHERE p_brand = 'Brand#3' AND l_quantity < 0.4 * aq",
    "h18": "SELECT o_orderkey, sum(l_quantity) AS q FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey GROUP BY o_orderkey HAVING sum(l_quantity) > 250",
    "h19": f"SELECT round(sum({REV}), 2) AS revenue FROM {{lineitem}} JOIN {{part}} ON p_partkey = l_partkey WHERE (p_brand = 'Brand#12' AND l_quantity BETWEEN 1 AND 11 AND p_size BETWEEN 1 AND 15) OR (p_brand = 'Brand#23' AND l_quantity BETWEEN 10 AND 20 AND p_size BETWEEN 1 AND 30) OR (p_brand = 'Brand#3' AND l_quantity BETWEEN 20 AND 30 AND p_size BETWEEN 1 AND 45)",
    "h20": "SELECT s_name FROM {supplier} WHERE s_suppkey IN (SELECT l_suppkey FROM {lineitem} JOIN {part} ON l_partkey = p_partkey WHERE p_name LIKE 'red%' AND l_shipdate >= TIMESTAMP '1997-01-01 00:00:00' AND l_shipdate < TIMESTAMP '1998-01-01 00:00:00' GROUP BY l_suppkey HAVING sum(l_quantity) > 100)",
    "h21": "SELECT s_name, count(*) AS waiting FROM {supplier} JOIN {lineitem} a ON s_suppkey = a.l_suppkey JOIN {orders} ON o_orderkey = a.l_orderkey WHERE o_orderstatus = 'F' AND EXISTS (SELECT 1 FROM {lineitem} b WHERE b.l_orderkey = a.l_orderkey AND b.l_suppkey <> a.l_suppkey) AND NOT EXISTS (SELECT 1 FROM {lineitem} c WHERE c.l_orderkey = a.l_orderkey AND c.l_suppkey <> a.l_suppkey AND c.l_returnflag = 'R') GROUP BY s_name",
    "h22": "SELECT c_nationkey, count(*) AS n, round(sum(c_acctbal), 2) AS bal FROM {customer} WHERE c_acctbal > (SELECT avg(c_acctbal) FROM {customer} WHERE c_acctbal > 0) AND NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey) GROUP BY c_nationkey",
    "e1": "SELECT event_type, count(*) AS n, round(sum(value), 2) AS v FROM {events} WHERE ts >= TIMESTAMP '2024-01-10 00:00:00' AND ts < TIMESTAMP '2024-01-11 00:00:00' GROUP BY event_type",
    "e2": "SELECT event_id, ts, value FROM {events} WHERE user_id = 10",
    "e3": "SELECT user_id, count(*) AS n FROM {events} WHERE event_type = 'purchase' AND ts >= TIMESTAMP '2024-01-20 00:00:00' AND ts < TIMESTAMP '2024-01-21 00:00:00' GROUP BY user_id",
    "e4": "SELECT event_type, count(*) AS n FROM {events} WHERE props LIKE '%\"k\": 7_' GROUP BY event_type",
    "d1": "SELECT doc_id, n_chars FROM {documents} WHERE lang = 'en' AND n_chars BETWEEN 500 AND 1500",
    "d2": "SELECT source, count(*) AS n, sum(n_chars) AS chars FROM {documents} WHERE source = 'src3' GROUP BY source",
    "d3": "SELECT d.lang, count(*) AS n FROM {documents} d JOIN {labels} l ON d.doc_id = l.doc_id WHERE l.quality = 1 AND d.doc_id BETWEEN 100 AND 600 GROUP BY d.lang",
    "p1": "SELECT page_id, url FROM {pages} WHERE url LIKE 'https://m%'",
    "v1": "SELECT role, count(*) AS n, max(turn) AS last_turn FROM {conversations} WHERE conv_id BETWEEN 10 AND 60 GROUP BY role",
    "b1": "SELECT label, count(*) AS n, min(vec_id) AS first FROM {embeddings} WHERE label = 3 GROUP BY label",
}
for _name, _text in H.items():
    both(_name, _text)
#: Channels of the two table families: sales and returns keyed on the date, and the dated snapshot.
for _c in range(3):
    both(f"channel_sales_{_c}", f"SELECT CAST(year(l_shipdate) AS INT) AS y, count(*) AS n, round(sum({REV}), 2) AS revenue FROM {{lineitem}} WHERE l_suppkey % 3 = {_c} AND l_shipdate >= TIMESTAMP '1998-01-01 00:00:00' AND l_shipdate < TIMESTAMP '2000-01-01 00:00:00' GROUP BY year(l_shipdate)".replace("{{", "{").replace("}}", "}"))
    both(f"channel_returns_{_c}", f"SELECT CAST(month(l_shipdate) AS INT) AS m, count(*) AS n FROM {{lineitem}} WHERE l_suppkey % 3 = {_c} AND l_returnflag = 'R' AND l_shipdate >= TIMESTAMP '1999-01-01 00:00:00' AND l_shipdate < TIMESTAMP '2000-01-01 00:00:00' GROUP BY month(l_shipdate)".replace("{{", "{").replace("}}", "}"))
