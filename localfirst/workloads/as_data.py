"""The twenty warehouse queries as data for the planner: what is joined, grouped and kept, not how."""

from __future__ import annotations

from pyspark.sql import functions as F

from localfirst.operators.aggs import Agg, money, revenue
from localfirst.plans.ir import Decorate, Eq, Query, Rel


def _from(column: str, first: str, before: str) -> str:
    return f"{column} >= TIMESTAMP_NTZ'{first}' AND {column} < TIMESTAMP_NTZ'{before}'"


def _dbl(name: str, of: str | None = None) -> tuple[str, str]:
    return name, f"CAST({of or name} AS DOUBLE)"


def _same(*names: str) -> tuple[tuple[str, str], ...]:
    return tuple((n, n) for n in names)


LINE = ("l_orderkey", "l_extendedprice", "l_discount")
REGION = lambda name: Rel("region", ("r_regionkey", "r_name"), f"r_name = '{name}'")
NATION = Rel("nation", ("n_nationkey", "n_regionkey"))
NATION_IN_REGION = Eq("r_regionkey", "n_regionkey")
CHAIN = (Eq("c_custkey", "o_custkey"), Eq("o_orderkey", "l_orderkey"))
NAMES = Decorate("s_nationkey", "nation", "n_nationkey", "n_name")


def _customer_orders(orders: str | None = None, line_columns: tuple[str, ...] = (), lines: str | None = None) -> tuple[Rel, ...]:
    date = ("o_orderdate",) if orders and "o_orderdate" in orders else ()
    return Rel("orders", ("o_orderkey", "o_custkey", *date), orders), Rel("lineitem", tuple(dict.fromkeys((*LINE, *line_columns))), lines)


def _nations(alias: str, prefix: str, where: str | None = None, more: tuple[str, ...] = ()) -> Rel:
    """Another reading of the nations under names of its own."""
    names = ("n_nationkey", *more)
    return Rel(alias, tuple(prefix + n for n in names), where, base="nation", renamed=tuple((prefix + n, n) for n in names))


def queries() -> dict[str, Query]:
    rev_sum = Agg("sum", revenue(), "rev")  # made here: columns need a session
    year97, line_sums = _from("o_orderdate", "1997-01-01", "1998-01-01"), [Agg("sum", money(c), n) for c, n in (("l_quantity", "q"), ("l_extendedprice", "p"), ("l_discount", "d"))]
    flags = ("l_returnflag", "l_linestatus")
    sums_by_part = Query(
        (Rel("partsupp", ("ps_partkey", "ps_suppkey", "ps_supplycost", "ps_availqty")), Rel("supplier", ("s_suppkey", "s_nationkey"), "s_nationkey IN (7, 15)")),
        (Eq("ps_suppkey", "s_suppkey"),), ("ps_partkey",), (Agg("sum", money("ps_supplycost") * F.col("ps_availqty").cast("decimal(12,0)"), "v"),))
    mean_of_sums = Query((Rel("all_sums", ("ps_partkey", "v"), source=sums_by_part),), aggs=(Agg("sum", F.col("v"), "total"), Agg("count", None, "n")), select=(("mean", "CAST(total AS DOUBLE) / n"),))
    by_supplier = Query((Rel("lineitem", ("l_suppkey", "l_extendedprice", "l_discount", "l_shipdate"), _from("l_shipdate", "1997-01-01", "1997-04-01")),), (), ("l_suppkey",), (rev_sum,))
    of_part = Query((Rel("lineitem", ("l_partkey", "l_quantity", "l_extendedprice")), Rel("part", ("p_partkey", "p_brand", "p_size"), "p_brand = 'Brand#23' AND p_size <= 25")), (Eq("l_partkey", "p_partkey"),))
    by_order = Query((Rel("lineitem", ("l_orderkey", "l_quantity")),), (), ("l_orderkey",), (Agg("sum", money("l_quantity"), "q"),), having="q > 250")
    per_customer = Query((Rel("customer", ("c_custkey",)), Rel("orders", ("o_orderkey", "o_custkey", "o_orderpriority"), "o_orderpriority <> '1-URGENT'", how="left")), (Eq("c_custkey", "o_custkey"),), ("c_custkey",), (Agg("count", F.col("o_orderkey"), "c_count"),))
    brackets = (("Brand#12", 1, 11, 15), ("Brand#23", 10, 20, 25), ("Brand#3", 20, 30, 40))
    supply = (Rel("part", ("p_partkey", "p_name"), "p_name LIKE 'red%'"), Rel("partsupp", ("ps_partkey", "ps_suppkey", "ps_availqty")), Rel("supplier", ("s_suppkey", "s_name", "s_nationkey")), Rel("nation", ("n_nationkey", "n_name"), "n_name IN ('NATION_3', 'NATION_9', 'NATION_14')"))
    return {
        "q01": Query((Rel("lineitem", (*flags, "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate"), "l_shipdate <= TIMESTAMP_NTZ'2001-06-01'"),), (), flags,
                     (*line_sums, rev_sum, Agg("sum", revenue() * (F.lit(1) + money("l_tax")), "charge"), Agg("count", None, "cnt")),
                     select=(*_same(*flags), _dbl("sum_qty", "q"), _dbl("sum_base", "p"), _dbl("sum_disc", "rev"), _dbl("sum_charge", "charge"), ("avg_qty", "CAST(q AS DOUBLE) / cnt"), ("avg_price", "CAST(p AS DOUBLE) / cnt"), ("avg_disc", "CAST(d AS DOUBLE) / cnt"), ("cnt", "cnt"))),
        "q02": Query((Rel("part", ("p_partkey", "p_size", "p_type"), "p_size <= 15 AND p_type = 'ECONOMY'"), Rel("partsupp", ("ps_partkey", "ps_suppkey", "ps_supplycost")), Rel("supplier", ("s_suppkey", "s_acctbal", "s_name", "s_nationkey")), Rel("nation", ("n_nationkey", "n_regionkey", "n_name")), REGION("EUROPE")),
                     (Eq("p_partkey", "ps_partkey"), Eq("ps_suppkey", "s_suppkey"), Eq("s_nationkey", "n_nationkey"), NATION_IN_REGION), least=(("ps_partkey",), "ps_supplycost"),
                     order=("-s_acctbal", "n_name", "s_name", "p_partkey"), limit=100, select=_same("s_acctbal", "s_name", "n_name", "p_partkey", "ps_supplycost")),
        "q03": Query((Rel("customer", ("c_custkey", "c_mktsegment"), "c_mktsegment = 'BUILDING'"), *_customer_orders("o_orderdate < TIMESTAMP_NTZ'1998-03-15'", ("l_shipdate",), "l_shipdate > TIMESTAMP_NTZ'1998-03-15'")),
                     CHAIN, ("l_orderkey", "o_orderdate"), (rev_sum,), order=("-rev", "o_orderdate", "l_orderkey"), limit=10, select=(("l_orderkey", "l_orderkey"), _dbl("revenue", "rev"), ("o_orderdate", "o_orderdate"))),
        "q04": Query((Rel("orders", ("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"), _from("o_orderdate", "1997-07-01", "1997-10-01")), Rel("lineitem", ("l_orderkey", "l_shipdate"), how="semi", residual="l_shipdate < o_orderdate")),
                     (Eq("o_orderkey", "l_orderkey"),), ("o_orderpriority",), (Agg("count", None, "order_count"),)),
        "q05": Query((REGION("ASIA"), NATION, Rel("customer", ("c_custkey", "c_nationkey")), Rel("supplier", ("s_suppkey", "s_nationkey")), *_customer_orders(year97, ("l_suppkey",))),
                     (NATION_IN_REGION, Eq("n_nationkey", "c_nationkey"), Eq("n_nationkey", "s_nationkey"), *CHAIN, Eq("s_suppkey", "l_suppkey")), ("s_nationkey",), (rev_sum,), decorate=(NAMES,), select=(("n_name", "n_name"), _dbl("revenue", "rev"))),
        "q06": Query((Rel("lineitem", ("l_extendedprice", "l_discount", "l_quantity", "l_shipdate"), f"{_from('l_shipdate', '1997-01-01', '1998-01-01')} AND CAST(l_discount AS DECIMAL(18,2)) BETWEEN 0.05 AND 0.07 AND l_quantity < 24"),),
                     aggs=(Agg("sum", money("l_extendedprice") * money("l_discount"), "rev"),), select=(_dbl("revenue", "rev"),)),
        "q07": Query((_nations("supplier_nation", "sn_", "sn_n_name IN ('NATION_6', 'NATION_7')", ("n_name",)), _nations("customer_nation", "cn_", "cn_n_name IN ('NATION_6', 'NATION_7')", ("n_name",)), Rel("customer", ("c_custkey", "c_nationkey")), Rel("supplier", ("s_suppkey", "s_nationkey")),
                      *_customer_orders(None, ("l_suppkey", "l_shipdate"), _from("l_shipdate", "1997-01-01", "1999-01-01"))),
                     (Eq("sn_n_nationkey", "s_nationkey"), Eq("cn_n_nationkey", "c_nationkey"), *CHAIN, Eq("s_suppkey", "l_suppkey")), ("s_nationkey", "c_nationkey", "l_year"), (rev_sum,), where="s_nationkey <> c_nationkey", derive=(("l_year", "year(l_shipdate)"),),
                     decorate=(Decorate("s_nationkey", "nation", "n_nationkey", "n_name", "supp_nation"), Decorate("c_nationkey", "nation", "n_nationkey", "n_name", "cust_nation")), select=(*_same("supp_nation", "cust_nation", "l_year"), _dbl("revenue", "rev"))),
        "q08": Query((REGION("AMERICA"), NATION, _nations("supplier_nation", "sn_", None, ("n_name",)), Rel("customer", ("c_custkey", "c_nationkey")), Rel("supplier", ("s_suppkey", "s_nationkey")), Rel("part", ("p_partkey", "p_type"), "p_type = 'ECONOMY'"),
                      *_customer_orders(_from("o_orderdate", "1997-01-01", "1999-01-01"), ("l_suppkey", "l_partkey"))),
                     (NATION_IN_REGION, Eq("n_nationkey", "c_nationkey"), Eq("s_nationkey", "sn_n_nationkey"), *CHAIN, Eq("s_suppkey", "l_suppkey"), Eq("p_partkey", "l_partkey")), ("o_year",),
                     (Agg("sum", F.when(F.col("sn_n_name") == "NATION_6", revenue()).otherwise(F.lit(0)), "own"), rev_sum), derive=(("o_year", "year(o_orderdate)"),), select=(("o_year", "o_year"), ("mkt_share", "CAST(own AS DOUBLE) / CAST(rev AS DOUBLE)"))),
        "q09": Query((Rel("part", ("p_partkey", "p_name"), "p_name LIKE '%red%'"), Rel("partsupp", ("ps_partkey", "ps_suppkey", "ps_supplycost")), Rel("supplier", ("s_suppkey", "s_nationkey")), Rel("orders", ("o_orderkey", "o_custkey", "o_orderdate")), Rel("lineitem", (*LINE, "l_suppkey", "l_partkey", "l_quantity"))),
                     (Eq("p_partkey", "ps_partkey"), Eq("l_partkey", "ps_partkey"), Eq("l_suppkey", "ps_suppkey"), Eq("o_orderkey", "l_orderkey"), Eq("s_suppkey", "l_suppkey")), ("s_nationkey", "o_year"),
                     (Agg("sum", revenue() - money("ps_supplycost") * money("l_quantity"), "gain"),), derive=(("o_year", "year(o_orderdate)"),), decorate=(NAMES,), select=(("nation", "n_name"), ("o_year", "o_year"), _dbl("profit", "gain"))),
        "q10": Query((Rel("customer", ("c_custkey", "c_name", "c_acctbal", "c_nationkey")), *_customer_orders(_from("o_orderdate", "1997-10-01", "1998-01-01"), ("l_returnflag",), "l_returnflag = 'R'")),
                     CHAIN, ("c_custkey", "c_name", "c_acctbal", "c_nationkey"), (rev_sum,), order=("-rev", "c_custkey"), limit=20, decorate=(Decorate("c_nationkey", "nation", "n_nationkey", "n_name"),), select=(*_same("c_custkey", "c_name"), _dbl("revenue", "rev"), *_same("c_acctbal", "n_name"))),
        "q11": Query((Rel("sums", ("ps_partkey", "v"), source=sums_by_part), Rel("average", ("mean",), how="scalar", source=mean_of_sums)), where="CAST(v AS DOUBLE) > 1.5D * mean", select=(("ps_partkey", "ps_partkey"), _dbl("value", "v"))),
        "q12": Query((Rel("orders", ("o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")), Rel("lineitem", ("l_orderkey", "l_returnflag", "l_shipdate"), f"l_returnflag IN ('R', 'A') AND {_from('l_shipdate', '1997-01-01', '1998-01-01')}")),
                     (Eq("o_orderkey", "l_orderkey"),), ("l_returnflag",), tuple(Agg("sum", F.when(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH"), a).otherwise(b), n) for a, b, n in ((1, 0, "high_line_count"), (0, 1, "low_line_count"))), where="l_shipdate > o_orderdate"),
        "q13": Query((Rel("counted", ("c_custkey", "c_count"), source=per_customer),), (), ("c_count",), (Agg("count", None, "custdist"),), order=("-custdist", "-c_count")),
        "q14": Query((Rel("lineitem", ("l_partkey", "l_extendedprice", "l_discount", "l_shipdate"), _from("l_shipdate", "1997-09-01", "1997-10-01")), Rel("part", ("p_partkey", "p_type"))), (Eq("l_partkey", "p_partkey"),),
                     aggs=(Agg("sum", F.when(F.col("p_type") == "PROMO", revenue()).otherwise(F.lit(0)), "promo"), rev_sum), select=(("promo_revenue", "100.0D * CAST(promo AS DOUBLE) / CAST(rev AS DOUBLE)"),)),
        "q15": Query((Rel("supplier", ("s_suppkey", "s_name")), Rel("sums", ("l_suppkey", "rev"), source=by_supplier), Rel("best", ("most",), how="scalar", source=Query((Rel("all_sums", ("l_suppkey", "rev"), source=by_supplier),), aggs=(Agg("max", F.col("rev"), "most"),)))),
                     (Eq("s_suppkey", "l_suppkey"),), where="rev = most", select=(*_same("s_suppkey", "s_name"), _dbl("total_revenue", "rev"))),
        "q16": Query((Rel("offers", ("p_brand", "p_type", "p_size", "ps_suppkey"), source=Query(
                         (Rel("part", ("p_partkey", "p_brand", "p_type", "p_size"), "p_brand <> 'Brand#15' AND p_type <> 'MEDIUM' AND p_size IN (3, 9, 14, 19, 23, 36, 45, 49)"), Rel("partsupp", ("ps_partkey", "ps_suppkey")), Rel("supplier", ("s_suppkey", "s_acctbal"), "s_acctbal < 0", how="anti")),
                         (Eq("p_partkey", "ps_partkey"), Eq("ps_suppkey", "s_suppkey")), ("p_brand", "p_type", "p_size", "ps_suppkey"))),),
                     (), ("p_brand", "p_type", "p_size"), (Agg("count", None, "supplier_cnt"),)),
        "q17": Query((Rel("own", ("l_partkey", "l_quantity", "l_extendedprice"), source=of_part), Rel("averages", ("k", "mean"), source=Query((Rel("again", ("l_partkey", "l_quantity"), source=of_part),), (), ("l_partkey",), (Agg("avg", money("l_quantity"), "m"),), select=(("k", "l_partkey"), ("mean", "m"))))),
                     (Eq("l_partkey", "k"),), aggs=(Agg("sum", money("l_extendedprice"), "s"),), where="l_quantity < 0.2D * mean", select=(("avg_yearly", "CAST(s AS DOUBLE) / 7.0D"),)),
        "q18": Query((Rel("big", ("l_orderkey", "q"), source=by_order), Rel("orders", ("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")), Rel("customer", ("c_custkey", "c_name"))), (Eq("l_orderkey", "o_orderkey"), Eq("o_custkey", "c_custkey")),
                     order=("-o_totalprice", "o_orderdate", "o_orderkey"), limit=100, select=(*_same("c_name", "c_custkey", "o_orderkey", "o_orderdate", "o_totalprice"), _dbl("sum_qty", "q"))),
        "q19": Query((Rel("lineitem", ("l_partkey", "l_quantity", "l_extendedprice", "l_discount"), " OR ".join(f"l_quantity BETWEEN {a} AND {z}" for _, a, z, _ in brackets)), Rel("part", ("p_partkey", "p_brand", "p_size"), " OR ".join(f"p_brand = '{b}' AND p_size <= {s}" for b, _, _, s in brackets))),
                     (Eq("l_partkey", "p_partkey"),), aggs=(rev_sum,), where=" OR ".join(f"p_brand = '{b}' AND l_quantity BETWEEN {a} AND {z} AND p_size <= {s}" for b, a, z, s in brackets), select=(_dbl("revenue", "rev"),)),
        "q20": Query((Rel("enough", ("ps_partkey", "ps_suppkey", "s_name"), source=Query(
                         (*supply, Rel("lineitem", ("l_partkey", "l_suppkey", "l_quantity", "l_shipdate"), _from("l_shipdate", "1997-01-01", "1999-01-01"))),
                         (Eq("p_partkey", "ps_partkey"), Eq("ps_suppkey", "s_suppkey"), Eq("s_nationkey", "n_nationkey"), Eq("l_partkey", "ps_partkey"), Eq("l_suppkey", "ps_suppkey")),
                         ("ps_partkey", "ps_suppkey", "s_name", "ps_availqty"), (Agg("sum", money("l_quantity"), "shipped"),), having="ps_availqty > 0.5D * CAST(shipped AS DOUBLE)")),),
                     select=_same("s_name"), distinct=True, order=("s_name",)),
    }
