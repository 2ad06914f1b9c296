"""The same answers in SQL, phrased plainly on the raw tables."""

REV = "CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2)))"
OFFERS = "offers AS MATERIALIZED (SELECT l_partkey AS ps_partkey, l_suppkey AS ps_suppkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS BIGINT) AS ps_availqty, min(l_extendedprice) AS ps_supplycost FROM lineitem GROUP BY ALL)"

SQL = {
    "q01": f"""SELECT l_returnflag, l_linestatus, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS sum_qty,
        CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS sum_base, CAST(sum({REV}) AS DOUBLE) AS sum_disc,
        CAST(sum({REV} * (1 + CAST(l_tax AS DECIMAL(18,2)))) AS DOUBLE) AS sum_charge,
        CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_qty,
        CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_price,
        CAST(sum(CAST(l_discount AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_disc, count(*) AS cnt
        FROM lineitem WHERE l_shipdate <= TIMESTAMP '2001-06-01' GROUP BY ALL""",
    "q02": f"""WITH {OFFERS},
        local AS MATERIALIZED (SELECT s_acctbal, s_name, n_name, p_partkey, ps_supplycost FROM offers JOIN part ON p_partkey = ps_partkey
            JOIN supplier ON s_suppkey = ps_suppkey JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey
            WHERE r_name = 'EUROPE' AND p_size <= 15 AND p_type = 'ECONOMY'),
        least AS MATERIALIZED (SELECT p_partkey, min(ps_supplycost) AS c FROM local GROUP BY 1)
        SELECT local.* FROM local JOIN least ON local.p_partkey = least.p_partkey AND ps_supplycost = c
        ORDER BY s_acctbal DESC, n_name, s_name, local.p_partkey LIMIT 100""",
    "q03": f"""SELECT l_orderkey, CAST(sum({REV}) AS DOUBLE) AS revenue, o_orderdate FROM customer, orders, lineitem
        WHERE c_custkey = o_custkey AND o_orderkey = l_orderkey AND c_mktsegment = 'BUILDING'
        AND o_orderdate < TIMESTAMP '1998-03-15' AND l_shipdate > TIMESTAMP '1998-03-15'
        GROUP BY l_orderkey, o_orderdate ORDER BY sum({REV}) DESC, o_orderdate, l_orderkey LIMIT 10""",
    "q04": """SELECT o_orderpriority, count(*) AS order_count FROM orders
        WHERE o_orderdate >= TIMESTAMP '1997-07-01' AND o_orderdate < TIMESTAMP '1997-10-01'
        AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_shipdate < o_orderdate) GROUP BY 1""",
    "q05": f"""SELECT n_name, CAST(sum({REV}) AS DOUBLE) AS revenue FROM customer, orders, lineitem, supplier, nation, region
        WHERE c_custkey = o_custkey AND l_orderkey = o_orderkey AND l_suppkey = s_suppkey AND c_nationkey = s_nationkey
        AND s_nationkey = n_nationkey AND n_regionkey = r_regionkey AND r_name = 'ASIA'
        AND o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01' GROUP BY 1""",
    "q06": """SELECT CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2)) * CAST(l_discount AS DECIMAL(18,2))) AS DOUBLE) AS revenue FROM lineitem
        WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01'
        AND CAST(l_discount AS DECIMAL(18,2)) BETWEEN 0.05 AND 0.07 AND l_quantity < 24""",
    "q07": f"""SELECT a.n_name AS supp_nation, b.n_name AS cust_nation, CAST(year(l_shipdate) AS INTEGER) AS l_year, CAST(sum({REV}) AS DOUBLE) AS revenue
        FROM supplier, lineitem, orders, customer, nation a, nation b
        WHERE s_suppkey = l_suppkey AND o_orderkey = l_orderkey AND c_custkey = o_custkey AND s_nationkey = a.n_nationkey AND c_nationkey = b.n_nationkey
        AND ((a.n_name = 'NATION_6' AND b.n_name = 'NATION_7') OR (a.n_name = 'NATION_7' AND b.n_name = 'NATION_6'))
        AND l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1999-01-01' GROUP BY 1, 2, 3""",
    "q08": f"""SELECT CAST(year(o_orderdate) AS INTEGER) AS o_year,
        CAST(sum(CASE WHEN sn.n_name = 'NATION_6' THEN {REV} ELSE 0 END) AS DOUBLE) / CAST(sum({REV}) AS DOUBLE) AS mkt_share
        FROM part, supplier, lineitem, orders, customer, nation cn, nation sn, region
        WHERE p_partkey = l_partkey AND s_suppkey = l_suppkey AND l_orderkey = o_orderkey AND o_custkey = c_custkey
        AND c_nationkey = cn.n_nationkey AND cn.n_regionkey = r_regionkey AND r_name = 'AMERICA' AND s_nationkey = sn.n_nationkey
        AND o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1999-01-01' AND p_type = 'ECONOMY' GROUP BY 1""",
    "q09": f"""WITH {OFFERS} SELECT n_name AS nation, CAST(year(o_orderdate) AS INTEGER) AS o_year,
        CAST(sum({REV} - CAST(ps_supplycost AS DECIMAL(18,2)) * CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS profit
        FROM part, supplier, lineitem, offers, orders, nation
        WHERE s_suppkey = l_suppkey AND ps_suppkey = l_suppkey AND ps_partkey = l_partkey AND p_partkey = l_partkey
        AND o_orderkey = l_orderkey AND s_nationkey = n_nationkey AND p_name LIKE '%red%' GROUP BY 1, 2""",
    "q10": f"""SELECT c_custkey, c_name, CAST(sum({REV}) AS DOUBLE) AS revenue, c_acctbal, n_name FROM customer, orders, lineitem, nation
        WHERE c_custkey = o_custkey AND l_orderkey = o_orderkey AND c_nationkey = n_nationkey AND l_returnflag = 'R'
        AND o_orderdate >= TIMESTAMP '1997-10-01' AND o_orderdate < TIMESTAMP '1998-01-01'
        GROUP BY c_custkey, c_name, c_acctbal, n_name ORDER BY sum({REV}) DESC, c_custkey LIMIT 20""",
    "q11": f"""WITH {OFFERS}, sums AS MATERIALIZED (SELECT ps_partkey, sum(CAST(ps_supplycost AS DECIMAL(18,2)) * CAST(ps_availqty AS DECIMAL(12,0))) AS v
            FROM offers JOIN supplier ON s_suppkey = ps_suppkey WHERE s_nationkey IN (7, 15) GROUP BY 1)
        SELECT ps_partkey, CAST(v AS DOUBLE) AS value FROM sums WHERE CAST(v AS DOUBLE) > 1.5::DOUBLE * (SELECT CAST(sum(v) AS DOUBLE) / count(*) FROM sums)""",
    "q12": """SELECT l_returnflag, CAST(sum(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 1 ELSE 0 END) AS BIGINT) AS high_line_count,
        CAST(sum(CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 0 ELSE 1 END) AS BIGINT) AS low_line_count FROM orders, lineitem
        WHERE o_orderkey = l_orderkey AND l_returnflag IN ('R', 'A') AND l_shipdate > o_orderdate
        AND l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01' GROUP BY 1""",
    "q13": """SELECT c_count, count(*) AS custdist FROM (SELECT c_custkey, count(o_orderkey) AS c_count FROM customer
        LEFT JOIN orders ON c_custkey = o_custkey AND o_orderpriority <> '1-URGENT' GROUP BY 1) GROUP BY 1""",
    "q14": f"""SELECT 100.0::DOUBLE * CAST(sum(CASE WHEN p_type = 'PROMO' THEN {REV} ELSE 0 END) AS DOUBLE) / CAST(sum({REV}) AS DOUBLE) AS promo_revenue
        FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_shipdate >= TIMESTAMP '1997-09-01' AND l_shipdate < TIMESTAMP '1997-10-01'""",
    "q15": f"""WITH sums AS MATERIALIZED (SELECT l_suppkey, sum({REV}) AS v FROM lineitem
            WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1997-04-01' GROUP BY 1)
        SELECT s_suppkey, s_name, CAST(v AS DOUBLE) AS total_revenue FROM supplier JOIN sums ON s_suppkey = l_suppkey WHERE v = (SELECT max(v) FROM sums)""",
    "q16": f"""WITH {OFFERS} SELECT p_brand, p_type, p_size, count(DISTINCT ps_suppkey) AS supplier_cnt FROM offers JOIN part ON p_partkey = ps_partkey
        WHERE p_brand <> 'Brand#15' AND p_type <> 'MEDIUM' AND p_size IN (3, 9, 14, 19, 23, 36, 45, 49)
        AND ps_suppkey NOT IN (SELECT s_suppkey FROM supplier WHERE s_acctbal < 0) GROUP BY 1, 2, 3""",
    "q17": """WITH own AS MATERIALIZED (SELECT l_partkey, l_quantity, l_extendedprice FROM lineitem JOIN part ON p_partkey = l_partkey WHERE p_brand = 'Brand#23' AND p_size <= 25),
        mean AS (SELECT l_partkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS m FROM own GROUP BY 1)
        SELECT CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) / 7.0::DOUBLE AS avg_yearly FROM own JOIN mean USING (l_partkey) WHERE l_quantity < 0.2::DOUBLE * m""",
    "q18": """SELECT c_name, c_custkey, o_orderkey, o_orderdate, o_totalprice, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS sum_qty
        FROM customer, orders, lineitem WHERE c_custkey = o_custkey AND o_orderkey = l_orderkey GROUP BY ALL
        HAVING sum(CAST(l_quantity AS DECIMAL(18,2))) > 250 ORDER BY o_totalprice DESC, o_orderdate, o_orderkey LIMIT 100""",
    "q19": f"""SELECT CAST(sum({REV}) AS DOUBLE) AS revenue FROM lineitem JOIN part ON p_partkey = l_partkey
        WHERE (p_brand = 'Brand#12' AND l_quantity BETWEEN 1 AND 11 AND p_size <= 15) OR (p_brand = 'Brand#23' AND l_quantity BETWEEN 10 AND 20 AND p_size <= 25)
        OR (p_brand = 'Brand#3' AND l_quantity BETWEEN 20 AND 30 AND p_size <= 40)""",
    "q20": f"""WITH {OFFERS}, shipped AS MATERIALIZED (SELECT l_partkey, l_suppkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS q FROM lineitem
            WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1999-01-01' GROUP BY 1, 2)
        SELECT DISTINCT s_name FROM offers JOIN part ON p_partkey = ps_partkey JOIN shipped ON l_partkey = ps_partkey AND l_suppkey = ps_suppkey
        JOIN supplier ON s_suppkey = ps_suppkey JOIN nation ON n_nationkey = s_nationkey
        WHERE p_name LIKE 'red%' AND n_name IN ('NATION_3', 'NATION_9', 'NATION_14') AND ps_availqty > 0.5::DOUBLE * q""",
}
