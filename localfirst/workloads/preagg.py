"""Aggregation before a join: where the distinct-count rule says yes, where it says no, and a side that isn't unique."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from localfirst.operators import aggs
from localfirst.operators.aggs import Agg, money, revenue
from localfirst.session import FULL
from localfirst.workloads.tpch import Run, dbl


def _known(r: Run, table: str, how: str) -> dict:
    """What the rule needs, from the catalog; relations without statistics are sketched by the rule itself."""
    found = r.statistics(table) if how == "auto" else None
    return {"rows": found.rows, "sketches": found.distinct} if found else {}


def nation_quantity(spark: SparkSession, sf_dir: str, decide: str = "auto") -> DataFrame:
    """Quantity by supplier nation: as many groups as suppliers leave the scan."""
    r = Run(spark, sf_dir, FULL)
    out = aggs.pre_join_aggregate(r.t("lineitem", "l_suppkey", "l_quantity"), r.t("supplier", "s_suppkey", "s_nationkey"), ("l_suppkey", "s_suppkey"), [], ["s_nationkey"], [Agg("sum", money("l_quantity"), "q")], decide, **_known(r, "lineitem", decide))
    return out.select("s_nationkey", dbl(F.col("q")).alias("qty"))


def flag_brand_revenue(spark: SparkSession, sf_dir: str, decide: str = "auto") -> DataFrame:
    r = Run(spark, sf_dir, FULL)
    l = r.t("lineitem", "l_partkey", "l_returnflag", "l_extendedprice", "l_discount")
    out = aggs.pre_join_aggregate(l, r.t("part", "p_partkey", "p_brand"), ("l_partkey", "p_partkey"), ["l_returnflag"], ["p_brand"], [Agg("sum", revenue(), "v")], decide, **_known(r, "lineitem", decide))
    return out.select("l_returnflag", "p_brand", dbl(F.col("v")).alias("revenue"))


def day_nation_quantity(spark: SparkSession, sf_dir: str, decide: str = "auto") -> DataFrame:
    """Days times suppliers outnumber the lines: the rule refuses."""
    r = Run(spark, sf_dir, FULL)
    out = aggs.pre_join_aggregate(r.t("lineitem", "l_suppkey", "l_shipdate", "l_quantity"), r.t("supplier", "s_suppkey", "s_nationkey"), ("l_suppkey", "s_suppkey"), ["l_shipdate"], ["s_nationkey"], [Agg("sum", money("l_quantity"), "q")], decide, **_known(r, "lineitem", decide))
    return out.select("l_shipdate", "s_nationkey", dbl(F.col("q")).alias("qty"))


def offer_counts(spark: SparkSession, sf_dir: str, decide: str = "eager") -> DataFrame:
    """Each line counts once per offer of its part."""
    r = Run(spark, sf_dir, FULL)
    return aggs.pre_join_aggregate(r.t("lineitem", "l_partkey", "l_quantity"), r.t("partsupp", "ps_partkey"), ("l_partkey", "ps_partkey"), [], ["__pk"], [Agg("count", None, "cnt"), Agg("avg", money("l_quantity"), "avg_qty")], decide, **_known(r, "lineitem", decide)).withColumnRenamed("__pk", "ps_partkey")


SQL = {
    "nation_quantity": "SELECT s_nationkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1",
    "flag_brand_revenue": "SELECT l_returnflag, p_brand, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2)))) AS DOUBLE) AS revenue FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2",
    "day_nation_quantity": "SELECT l_shipdate, s_nationkey, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2",
    "offer_counts": "WITH o AS MATERIALIZED (SELECT DISTINCT l_partkey AS ps_partkey, l_suppkey FROM lineitem) SELECT ps_partkey, count(*) AS cnt, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) / count(*) AS avg_qty FROM lineitem JOIN o ON l_partkey = ps_partkey GROUP BY 1",
}
