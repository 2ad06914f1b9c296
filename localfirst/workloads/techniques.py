"""One query per join and layout technique, over the layouts themselves, with its SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from localfirst.operators import aggs, joins, layout
from localfirst.operators.aggs import money
from localfirst.schemas import EDGES
from localfirst.session import FULL, policy_session
from localfirst.sources.io import read_months
from localfirst.workloads.tpch import Run

QUERIES, SQL = {}, {}


def query(sql: str):
    def put(fn):
        QUERIES[fn.__name__], SQL[fn.__name__] = fn, sql
        return fn

    return put


_CHAIN = "SELECT c_nationkey, count(*) AS n, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1"


def _sums(df):
    return df.groupBy("c_nationkey").agg(F.count("*").alias("n"), F.sum(money("l_quantity")).cast("double").alias("qty"))


@query(_CHAIN)
def join_local_chain(spark, sf_dir):
    """Customer, orders and lines in buckets of the customer key; the order-key join names the carried key too."""
    r = Run(spark, sf_dir)
    rows = joins.local_join(r.t("lineitem", "l_orderkey", "l_custkey", "l_quantity"), r.t("orders", "o_orderkey", "o_custkey"), [("l_orderkey", "o_orderkey")], ("l_custkey", "o_custkey"))
    return _sums(joins.local_join(rows, r.t("customer", "c_custkey", "c_nationkey"), [("o_custkey", "c_custkey")]))


@query(_CHAIN)
def join_local_chain_merge(spark, sf_dir):
    r = Run(spark, sf_dir)
    rows = joins.local_join(r.t("lineitem", "l_orderkey", "l_custkey", "l_quantity"), r.t("orders", "o_orderkey", "o_custkey"), [("l_orderkey", "o_orderkey")], ("l_custkey", "o_custkey"), algo="merge")
    return _sums(joins.local_join(rows, r.t("customer", "c_custkey", "c_nationkey"), [("o_custkey", "c_custkey")], algo="merge"))


@query(_CHAIN)
def join_referential_chain(spark, sf_dir):
    """The same chain over layouts made by the general cascade."""
    r = Run(spark, sf_dir)
    names = ("customer", "orders", "lineitem")
    edges = [e for e in EDGES if (e.child, e.parent) in (("orders", "customer"), ("lineitem", "orders"))]
    made = layout.referential_chain({t: r.house.flat(t) for t in names}, edges, "c_custkey", r.house.buckets)
    c, o, l = (made[t].read(r.s) for t in names)
    rows = joins.local_join(l.select("l_orderkey", "lineitem_c_custkey", "l_quantity"), o.select("o_orderkey", "o_custkey"), [("l_orderkey", "o_orderkey")], ("lineitem_c_custkey", "o_custkey"))
    return _sums(joins.local_join(rows, c.select("c_custkey", "c_nationkey"), [("o_custkey", "c_custkey")]))


_SUPPLIERS = "SELECT s_nationkey, count(*) AS n FROM supplier JOIN lineitem ON s_suppkey = l_suppkey WHERE l_quantity > 40 GROUP BY 1"


@query(_SUPPLIERS)
def join_directed(spark, sf_dir):
    r = Run(spark, sf_dir)
    l = r.t("lineitem", "l_suppkey", "l_quantity").where("l_quantity > 40")
    return joins.directed_join(r.t("supplier", "s_suppkey", "s_nationkey"), l, [("s_suppkey", "l_suppkey")]).groupBy("s_nationkey").agg(F.count("*").alias("n"))


@query(_SUPPLIERS)
def join_directed_materialized(spark, sf_dir):
    r = Run(spark, sf_dir)
    anchor = r.house.entry("ref", "supplier")
    moved = joins.materialize_directed(anchor, r.t("lineitem", "l_suppkey", "l_quantity"), "l_suppkey", F.col("l_quantity") > 40, "lineitem_by_supplier")
    return joins.local_join(anchor.read(r.s), moved.read(r.s), [("s_suppkey", "l_suppkey")]).groupBy("s_nationkey").agg(F.count("*").alias("n"))


@query(_SUPPLIERS)
def join_repartitioned(spark, sf_dir):
    r = Run(spark, sf_dir, FULL.but(layout="flat"))
    return joins.repartition_join(r.t("lineitem", "l_suppkey", "l_quantity").where("l_quantity > 40"), r.t("supplier", "s_suppkey", "s_nationkey"), [("l_suppkey", "s_suppkey")], n=8).groupBy("s_nationkey").agg(F.count("*").alias("n"))


@query(_SUPPLIERS)
def join_hinted_broadcast(spark, sf_dir):
    r = Run(spark, sf_dir, FULL.but(layout="flat"))
    s = joins.hinted(r.t("supplier", "s_suppkey", "s_nationkey"), "broadcast")
    l = r.t("lineitem", "l_suppkey", "l_quantity").where("l_quantity > 40")
    return l.join(s, l.l_suppkey == s.s_suppkey).groupBy("s_nationkey").agg(F.count("*").alias("n"))


@query("WITH o AS (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) SELECT p_brand, count(*) AS n FROM part JOIN o ON p_partkey = l_partkey GROUP BY 1")
def join_sorted_merge(spark, sf_dir):
    """Both sides sorted by the key in their buckets: merged without a sort."""
    r = Run(spark, sf_dir)
    return joins.sorted_merge_join(r.t("partsupp", "ps_partkey"), r.t("part", "p_partkey", "p_brand"), [("ps_partkey", "p_partkey")]).groupBy("p_brand").agg(F.count("*").alias("n"))


@query("SELECT l_orderkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty FROM lineitem GROUP BY 1")
def agg_local_by_carried_key(spark, sf_dir):
    r = Run(spark, sf_dir)
    out = aggs.local_aggregate(r.t("lineitem", "l_orderkey", "l_custkey", "l_quantity"), ["l_orderkey"], [F.sum(money("l_quantity")).alias("q")], "l_custkey")
    return out.select("l_orderkey", F.col("q").cast("double").alias("qty"))


@query("SELECT l_returnflag, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def layout_overflow(spark, sf_dir):
    """Heavy customers leave the buckets: a local join for the rest, a broadcast join for them, one union."""
    r = Run(spark, sf_dir)
    l, o = r.t("lineitem", "l_orderkey", "l_custkey", "l_returnflag"), r.t("orders", "o_orderkey", "o_custkey")
    share, on = 0.0012, [("l_orderkey", "o_orderkey")]
    rest, hot = layout.split_overflow(l, "l_custkey", share)
    orders = layout.of_heavy_keys(o, "o_custkey", layout.find_heavy_keys(l, "l_custkey", share), "l_custkey")
    rows = joins.local_join(rest, o, on, ("l_custkey", "o_custkey")).select("l_returnflag").unionByName(joins.local_broadcast_join(hot, orders, on).select("l_returnflag"))
    return rows.groupBy("l_returnflag").agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderdate >= TIMESTAMP '1997-03-01' AND o_orderdate < TIMESTAMP '1997-06-01' GROUP BY 1")
def layout_months(spark, sf_dir):
    r = Run(spark, sf_dir)
    entry = layout.month_partition(r.house.flat("orders"), "o_orderdate", "orders")
    return read_months(r.s, entry.relation, "1997-03", "1997-05").groupBy("o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1")
def layout_append(spark, sf_dir):
    """A layout loaded in two batches answers as one loaded at once."""
    r = Run(spark, sf_dir)
    o = r.house.flat("orders")
    entry = layout.hash_partition(o.where("o_orderstatus = 'F'"), "o_custkey", r.house.buckets, ("o_orderdate",), "orders_appended")
    layout.append_batch(entry, o.where("o_orderstatus <> 'F'"))
    return aggs.local_aggregate(entry.read(policy_session(spark, FULL, r.house.buckets)), ["o_custkey"], [F.count("*").alias("n")])
