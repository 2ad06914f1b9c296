"""The twenty warehouse queries on the given tables, each written once and steered by a policy.

A query says what is joined; ``Run`` says how, from the layout and the technique switches. SQL for the same answers,
phrased independently, is in ``tpch_sql``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from localfirst.operators import aggs, joins, layout, side, topn
from localfirst.operators.aggs import money, revenue
from localfirst.operators.layout import Warehouse
from localfirst.session import FULL, Policy, fresh_path, policy_session


def day(text: str) -> Column:
    return F.expr(f"TIMESTAMP_NTZ'{text}'")


def dbl(c: Column) -> Column:
    return c.cast("double")


class Run:
    """Tables and join strategies of one query under one policy."""

    def __init__(self, spark: SparkSession, sf_dir: str, policy: Policy = FULL):
        self.house, self.p = Warehouse.of(spark, sf_dir), policy
        self.s = policy_session(spark, policy, self.house.buckets)

    def t(self, table: str, *columns: str) -> DataFrame:
        df = self.house.entry(self.p.layout, table, self.p.backend, self.p.months).read(self.s)
        extra = [m for _, m in (layout.MONTHS.get(table),) if self.p.months] if table in layout.MONTHS else []
        return df.select(*columns, *extra) if columns else df

    def during(self, df: DataFrame, column: str, first: str | None, before: str | None) -> DataFrame:
        """Rows dated [first, before), either end open; where the table is cut by month, other months aren't read."""
        day_of, kept = F.col(column), F.lit(True)
        month = dict(layout.MONTHS.values()).get(column)
        if first:
            kept = kept & (day_of >= day(first))
        if before:
            kept = kept & (day_of < day(before))
        if month in df.columns:
            kept = kept & (F.col(month) >= first[:7] if first else F.lit(True)) & (F.col(month) <= before[:7] if before else F.lit(True))
        return df.where(kept)

    def statistics(self, table: str) -> layout.Statistics | None:
        return layout.statistics(self.house.entry(self.p.layout, table, self.p.backend, self.p.months), self.s)

    def _step(self, df: DataFrame) -> DataFrame:
        if not self.p.step_writes:
            return df
        path = fresh_path(self.s, "step")
        df.write.parquet(path, compression="snappy")  # what passes between statements is compressed
        return self.s.read.schema(df.schema).parquet(path)

    def _plain(self, l, r, on, how):
        cond = [l[a] == r[b] for a, b in on]
        for c in cond[1:]:
            cond[0] = cond[0] & c
        return l.join(r, cond[0], how)

    def lines_orders(self, l: DataFrame, o: DataFrame, how: str = "inner", extra: Column | None = None) -> DataFrame:
        """On the order key; local wherever both are co-partitioned, by the carried customer key or the order key."""
        on = [("l_orderkey", "o_orderkey")]
        if self.p.layout == "ref":
            on.append(("l_custkey", "o_custkey"))
        return self._step(self._join(l, o, on, how, self.p.layout != "flat", extra))

    def orders_customer(self, o: DataFrame, c: DataFrame, how: str = "inner") -> DataFrame:
        return self._step(self._join(o, c, [("o_custkey", "c_custkey")], how, self.p.layout == "ref"))

    def part_offers(self, p: DataFrame, ps: DataFrame) -> DataFrame:
        return self._step(self._join(ps, p, [("ps_partkey", "p_partkey")], "inner", self.p.layout != "flat"))

    def _join(self, l, r, on, how, local, extra=None):
        if self.p.catalyst:
            hint = r
        else:
            hint = r.hint("shuffle_hash" if local else "merge")
        cond = None
        for a, b in on:
            cond = l[a] == r[b] if cond is None else cond & (l[a] == r[b])
        return l.join(hint, cond if extra is None else cond & extra, how)

    def restrict(self, df: DataFrame, fk: str, dim: DataFrame, pk: str, where=None) -> DataFrame:
        """Semijoin with a selected small table, by the policy's mode."""
        if self.p.catalyst:
            return df.join(joins.key_set(dim, pk, where), df[fk] == dim[pk], "left_semi")
        return self._step(joins.split_semijoin(df, fk, dim, pk, where, mode=self.p.semijoin))

    def nations_of(self, region: str) -> tuple[DataFrame, str | None]:
        """The nation table restricted to a region (a side lookup when key lists are on)."""
        if self.p.semijoin == "in_list" and not self.p.catalyst:
            keys = side.lookup_chain([(self.t("region"), None, "r_regionkey", F.col("r_name") == region)])
            return self.t("nation").where(F.col("n_regionkey").isin(keys)), None
        r = self.t("region").where(F.col("r_name") == region)
        n = self.t("nation")
        return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"], "left_semi"), None

    def with_small(self, large: DataFrame, small: DataFrame, on: tuple[str, str], columns: list[str], how: str = "inner") -> DataFrame:
        """Join with a selected side that isn't co-partitioned, by the policy's split join."""
        rows = small.select(on[1], *columns)
        if self.p.catalyst:
            return self._plain(large, rows, [on], how)
        if self.p.split_join == "task" and how == "inner":
            return self._step(joins.map_side_join(large, rows, on, columns))
        if self.p.split_join == "local":
            return joins.local_broadcast_join(large, rows, [on], how)
        return self._step(joins.repartition_join(large, rows, [on], how))

    def with_supplier(self, df: DataFrame, s: DataFrame, on: list[tuple[str, str]]) -> DataFrame:
        """The one join that moves lines: directed to the supplier's buckets, or both sides dealt out."""
        if self.p.catalyst:
            return self._plain(df, s, on, "inner")
        if self.p.layout == "flat":
            return self._step(joins.repartition_join(df, s, on))
        return self._step(self._join(df, s, on, "inner", True))

    def group(self, df: DataFrame, keys: list[str], *columns: Column) -> DataFrame:
        return aggs.post_join_aggregate(df, keys, list(columns), self.p.post_agg)

    def top(self, df: DataFrame, order: list[Column], n: int) -> DataFrame:
        return topn.top_n(df, order, n, fold=self.p.top_n)

    def named(self, df: DataFrame, id_col: str, as_: str) -> DataFrame:
        """Nation names, put in right before output."""
        return side.decorate(df, id_col, self.t("nation"), "n_nationkey", "n_name", as_)

    @property
    def carried(self) -> list[str]:
        return ["l_custkey"] if self.p.layout == "ref" else []


LINE = ("l_orderkey", "l_suppkey", "l_extendedprice", "l_discount")


def q01(r: Run) -> DataFrame:
    l = r.during(r.t("lineitem"), "l_shipdate", None, "2001-06-02").where(F.col("l_shipdate") <= day("2001-06-01"))
    avg = lambda c: dbl(F.sum(money(c))) / F.count("*")
    return r.group(l, ["l_returnflag", "l_linestatus"],
        dbl(F.sum(money("l_quantity"))).alias("sum_qty"), dbl(F.sum(money("l_extendedprice"))).alias("sum_base"),
        dbl(F.sum(revenue())).alias("sum_disc"), dbl(F.sum(revenue() * (F.lit(1) + money("l_tax")))).alias("sum_charge"),
        avg("l_quantity").alias("avg_qty"), avg("l_extendedprice").alias("avg_price"), avg("l_discount").alias("avg_disc"), F.count("*").alias("cnt"))


def q02(r: Run) -> DataFrame:
    nations, _ = r.nations_of("EUROPE")
    s = r.restrict(r.t("supplier"), "s_nationkey", nations, "n_nationkey")
    p = r.t("part", "p_partkey", "p_size", "p_type").where("p_size <= 15 AND p_type = 'ECONOMY'").select("p_partkey")
    offers = r.part_offers(p, r.t("partsupp", "ps_partkey", "ps_suppkey", "ps_supplycost"))
    offers = r.with_small(offers, s, ("ps_suppkey", "s_suppkey"), ["s_acctbal", "s_name", "s_nationkey"])
    best = topn.top_n_per_group(offers, ["ps_partkey"], [F.col("ps_supplycost")], 1, ties=True)
    best = r.named(best.select("s_acctbal", "s_name", "s_nationkey", F.col("ps_partkey").alias("p_partkey"), "ps_supplycost"), "s_nationkey", "n_name")
    return r.top(best, [F.desc("s_acctbal"), F.col("n_name"), F.col("s_name"), F.col("p_partkey")], 100)


def q03(r: Run) -> DataFrame:
    c = r.t("customer", "c_custkey", "c_mktsegment").where("c_mktsegment = 'BUILDING'").select("c_custkey")
    o = r.during(r.t("orders", "o_orderkey", "o_custkey", "o_orderdate"), "o_orderdate", None, "1998-03-15")
    l = r.during(r.t("lineitem"), "l_shipdate", "1998-03-15", None).where(F.col("l_shipdate") > day("1998-03-15")).select("l_orderkey", "l_extendedprice", "l_discount", *r.carried)
    rows = r.orders_customer(r.lines_orders(l, o), c)
    sums = aggs.local_aggregate(rows, ["l_orderkey", "o_orderdate"], [F.sum(revenue()).alias("rev")], *r.carried)
    best = r.top(sums, [F.desc("rev"), F.col("o_orderdate"), F.col("l_orderkey")], 10)
    return best.select("l_orderkey", dbl(F.col("rev")).alias("revenue"), "o_orderdate")


def q04(r: Run) -> DataFrame:
    o = r.during(r.t("orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority"), "o_orderdate", "1997-07-01", "1997-10-01")
    l = r.t("lineitem", "l_orderkey", "l_shipdate", *r.carried)
    on = [("o_orderkey", "l_orderkey")] + ([("o_custkey", "l_custkey")] if r.carried else [])
    late = r._step(r._join(o, l, on, "left_semi", r.p.layout != "flat", l["l_shipdate"] < o["o_orderdate"]))
    return r.group(late, ["o_orderpriority"], F.count("*").alias("order_count"))


def _chain(r: Run, customer: DataFrame, orders: DataFrame, lines: DataFrame) -> DataFrame:
    return r.orders_customer(r.lines_orders(lines, orders), customer)


def q05(r: Run) -> DataFrame:
    nations, _ = r.nations_of("ASIA")
    c = r.restrict(r.t("customer", "c_custkey", "c_nationkey"), "c_nationkey", nations, "n_nationkey")
    s = r.restrict(r.t("supplier", "s_suppkey", "s_nationkey"), "s_nationkey", nations, "n_nationkey")
    o = r.during(r.t("orders", "o_orderkey", "o_custkey", "o_orderdate"), "o_orderdate", "1997-01-01", "1998-01-01").drop("o_orderdate")
    rows = _chain(r, c, o, r.t("lineitem", *LINE, *r.carried))
    # customer and supplier share a nation: part of the join's key, so foreign rows die in the join
    rows = r.with_supplier(rows, s, [("l_suppkey", "s_suppkey"), ("c_nationkey", "s_nationkey")])
    sums = r.group(rows, ["s_nationkey"], F.sum(revenue()).alias("rev"))
    return r.named(sums.select("s_nationkey", dbl(F.col("rev")).alias("revenue")), "s_nationkey", "n_name")


def q06(r: Run) -> DataFrame:
    l = r.during(r.t("lineitem"), "l_shipdate", "1997-01-01", "1998-01-01").where(money("l_discount").between(F.lit("0.05").cast(aggs.MONEY), F.lit("0.07").cast(aggs.MONEY)) & (F.col("l_quantity") < 24))
    return l.agg(dbl(F.sum(money("l_extendedprice") * money("l_discount"))).alias("revenue"))


def q07(r: Run) -> DataFrame:
    pair = r.t("nation").where(F.col("n_name").isin("NATION_6", "NATION_7"))
    c = r.restrict(r.t("customer", "c_custkey", "c_nationkey"), "c_nationkey", pair, "n_nationkey")
    s = r.restrict(r.t("supplier", "s_suppkey", "s_nationkey"), "s_nationkey", pair, "n_nationkey")
    l = r.during(r.t("lineitem", *LINE, "l_shipdate", *r.carried), "l_shipdate", "1997-01-01", "1999-01-01")
    rows = r.with_supplier(_chain(r, c, r.t("orders", "o_orderkey", "o_custkey"), l), s, [("l_suppkey", "s_suppkey")]).where("s_nationkey <> c_nationkey")
    rows = rows.withColumn("l_year", F.year("l_shipdate"))
    sums = r.group(rows, ["s_nationkey", "c_nationkey", "l_year"], F.sum(revenue()).alias("rev"))
    out = r.named(r.named(sums, "s_nationkey", "supp_nation"), "c_nationkey", "cust_nation")
    return out.select("supp_nation", "cust_nation", "l_year", dbl(F.col("rev")).alias("revenue"))


def q08(r: Run) -> DataFrame:
    nations, _ = r.nations_of("AMERICA")
    c = r.restrict(r.t("customer", "c_custkey", "c_nationkey"), "c_nationkey", nations, "n_nationkey").select("c_custkey")
    o = r.during(r.t("orders", "o_orderkey", "o_custkey", "o_orderdate"), "o_orderdate", "1997-01-01", "1999-01-01")
    p = r.t("part", "p_partkey", "p_type").where("p_type = 'ECONOMY'")
    rows = _chain(r, c, o, r.t("lineitem", *LINE, "l_partkey", *r.carried))
    rows = r.with_small(rows, p, ("l_partkey", "p_partkey"), [])
    rows = r.with_small(rows, r.t("supplier"), ("l_suppkey", "s_suppkey"), ["s_nationkey"])
    own = side.lookup_keys(r.t("nation"), "n_nationkey", F.col("n_name") == "NATION_6")
    rows = rows.withColumn("o_year", F.year("o_orderdate")).withColumn("rev", revenue())
    sums = r.group(rows, ["o_year"], F.sum(F.when(F.col("s_nationkey").isin(own), F.col("rev")).otherwise(F.lit(0))).alias("a"), F.sum("rev").alias("b"))
    return sums.select("o_year", (dbl(F.col("a")) / dbl(F.col("b"))).alias("mkt_share"))


def q09(r: Run) -> DataFrame:
    p = r.t("part", "p_partkey", "p_name").where(F.col("p_name").contains("red")).select("p_partkey")
    offers = r.part_offers(p, r.t("partsupp", "ps_partkey", "ps_suppkey", "ps_supplycost")).select("ps_partkey", "ps_suppkey", "ps_supplycost")
    l = r.t("lineitem", *LINE, "l_partkey", "l_quantity", *r.carried)
    rows = r.lines_orders(l, r.t("orders", "o_orderkey", "o_orderdate", "o_custkey"))
    rows = r._step(r._join(rows, offers, [("l_partkey", "ps_partkey"), ("l_suppkey", "ps_suppkey")], "inner", r.p.layout != "flat"))
    rows = r.with_small(rows, r.t("supplier"), ("l_suppkey", "s_suppkey"), ["s_nationkey"])
    rows = rows.withColumn("o_year", F.year("o_orderdate")).withColumn("gain", revenue() - money("ps_supplycost") * money("l_quantity"))
    sums = r.group(rows, ["s_nationkey", "o_year"], F.sum("gain").alias("gain"))
    return r.named(sums, "s_nationkey", "nation").select("nation", "o_year", dbl(F.col("gain")).alias("profit"))


def q10(r: Run) -> DataFrame:
    o = r.during(r.t("orders", "o_orderkey", "o_custkey", "o_orderdate"), "o_orderdate", "1997-10-01", "1998-01-01").drop("o_orderdate")
    l = r.t("lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_extendedprice", "l_discount", *r.carried)
    rows = _chain(r, r.t("customer", "c_custkey", "c_name", "c_acctbal", "c_nationkey"), o, l)
    keys = ["c_custkey", "c_name", "c_acctbal", "c_nationkey"]
    sums = aggs.local_aggregate(rows, keys, [F.sum(revenue()).alias("rev")]) if r.p.layout == "ref" else r.group(rows, keys, F.sum(revenue()).alias("rev"))
    best = r.top(sums, [F.desc("rev"), F.col("c_custkey")], 20)
    return r.named(best, "c_nationkey", "n_name").select("c_custkey", "c_name", dbl(F.col("rev")).alias("revenue"), "c_acctbal", "n_name")


def q11(r: Run) -> DataFrame:
    s = r.t("supplier", "s_suppkey", "s_nationkey").where(F.col("s_nationkey").isin(7, 15))
    held = r.with_small(r.t("partsupp"), s, ("ps_suppkey", "s_suppkey"), [])
    sums = held.groupBy("ps_partkey").agg(F.sum(money("ps_supplycost") * F.col("ps_availqty").cast("decimal(12,0)")).alias("v"))
    mean = sums.agg((dbl(F.sum("v")) / F.count("*")).alias("mean"))  # one row
    return sums.join(F.broadcast(mean), dbl(F.col("v")) > F.lit(1.5) * F.col("mean")).select("ps_partkey", dbl(F.col("v")).alias("value"))


def q12(r: Run) -> DataFrame:
    l = r.during(r.t("lineitem", "l_orderkey", "l_returnflag", "l_shipdate", *r.carried), "l_shipdate", "1997-01-01", "1998-01-01").where(F.col("l_returnflag").isin("R", "A"))
    o = r.t("orders", "o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority")
    rows = r.lines_orders(l, o, extra=l["l_shipdate"] > o["o_orderdate"])
    high = F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")
    return r.group(rows, ["l_returnflag"], F.sum(F.when(high, 1).otherwise(0)).alias("high_line_count"), F.sum(F.when(high, 0).otherwise(1)).alias("low_line_count"))


def q13(r: Run) -> DataFrame:
    c = r.t("customer", "c_custkey")
    o = r.t("orders", "o_orderkey", "o_custkey", "o_orderpriority").where("o_orderpriority <> '1-URGENT'").select("o_orderkey", "o_custkey")
    rows = r._step(r._join(c, o, [("c_custkey", "o_custkey")], "left", r.p.layout == "ref"))
    per = rows.groupBy("c_custkey").agg(F.count("o_orderkey").alias("c_count"))
    known = r.statistics("orders")
    # distinct counts d, d - 1, ... 0 of orders need d (d + 1) / 2 orders
    most = int((2 * known.rows) ** 0.5) + 2 if known else None
    return topn.fused_order_by(r.group(per, ["c_count"], F.count("*").alias("custdist")), [F.desc("custdist"), F.desc("c_count")], most)


def q14(r: Run) -> DataFrame:
    l = r.during(r.t("lineitem", "l_partkey", "l_extendedprice", "l_discount", "l_shipdate"), "l_shipdate", "1997-09-01", "1997-10-01")
    known = r.statistics("lineitem")
    if r.p.pre_agg and known and aggs.eager_pays(l, "l_partkey", [], known.rows, known.distinct):
        l = l.groupBy("l_partkey").agg(F.sum(revenue()).alias("rev"))
    else:
        l = l.withColumn("rev", revenue())
    p = r.t("part", "p_partkey", "p_type")
    rows = r._step(r._join(l, p, [("l_partkey", "p_partkey")], "inner", r.p.layout != "flat"))
    return rows.agg((F.lit(100.0) * dbl(F.sum(F.when(F.col("p_type") == "PROMO", F.col("rev")).otherwise(F.lit(0)))) / dbl(F.sum("rev"))).alias("promo_revenue"))


def q15(r: Run) -> DataFrame:
    l = r.during(r.t("lineitem", "l_suppkey", "l_extendedprice", "l_discount", "l_shipdate"), "l_shipdate", "1997-01-01", "1997-04-01")
    sums = l.groupBy("l_suppkey").agg(F.sum(revenue()).alias("rev"))
    most = sums.agg(F.max("rev").alias("most"))
    best = sums.join(F.broadcast(most), F.col("rev") == F.col("most"))
    s = r.t("supplier", "s_suppkey", "s_name")
    return r._join(best, s, [("l_suppkey", "s_suppkey")], "inner", r.p.layout != "flat").select("s_suppkey", "s_name", dbl(F.col("rev")).alias("total_revenue"))


def q16(r: Run) -> DataFrame:
    p = r.t("part", "p_partkey", "p_brand", "p_type", "p_size").where((F.col("p_brand") != "Brand#15") & (F.col("p_type") != "MEDIUM") & F.col("p_size").isin(3, 9, 14, 19, 23, 36, 45, 49))
    offers = r.part_offers(p, r.t("partsupp", "ps_partkey", "ps_suppkey"))
    offers = r._step(joins.split_antijoin(offers, "ps_suppkey", r.t("supplier"), "s_suppkey", "s_acctbal < 0", most_bytes=joins.BROADCAST_BYTES if r.p.split_join != "reduce" else 0))
    return aggs.count_distinct(offers, ["p_brand", "p_type", "p_size"], "ps_suppkey", "supplier_cnt")


def q17(r: Run) -> DataFrame:
    p = r.t("part", "p_partkey", "p_brand", "p_size").where("p_brand = 'Brand#23' AND p_size <= 25")
    l = r.with_small(r.t("lineitem", "l_partkey", "l_quantity", "l_extendedprice"), p, ("l_partkey", "p_partkey"), [])
    l = l.select("l_partkey", "l_quantity", "l_extendedprice")
    mean = l.groupBy(F.col("l_partkey").alias("k")).agg((dbl(F.sum(money("l_quantity"))) / F.count("*")).alias("mean_qty"))
    low = l.join(mean.hint("shuffle_hash"), (F.col("l_partkey") == F.col("k")) & (F.col("l_quantity") < F.lit(0.2) * F.col("mean_qty")))
    return low.agg((dbl(F.sum(money("l_extendedprice"))) / F.lit(7.0)).alias("avg_yearly"))


def q18(r: Run, sort_agg: bool = False) -> DataFrame:
    l = r.t("lineitem", "l_orderkey", "l_quantity", *r.carried)
    # order determines customer, so grouping by both finds each order whole in its bucket
    big = l.groupBy("l_orderkey", *r.carried).agg(F.sum(money("l_quantity")).alias("q")).where("q > 250")
    o = r.t("orders", "o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    rows = r.orders_customer(r.lines_orders(big, o), r.t("customer", "c_custkey", "c_name"))
    out = rows.select("c_name", "c_custkey", "o_orderkey", "o_orderdate", "o_totalprice", dbl(F.col("q")).alias("sum_qty"))
    return r.top(out, [F.desc("o_totalprice"), F.col("o_orderdate"), F.col("o_orderkey")], 100)


def q19(r: Run) -> DataFrame:
    brackets = [("Brand#12", 1, 11, 15), ("Brand#23", 10, 20, 25), ("Brand#3", 20, 30, 40)]
    either = lambda f: f(brackets[0]) | f(brackets[1]) | f(brackets[2])
    p = r.t("part", "p_partkey", "p_brand", "p_size").where(either(lambda b: (F.col("p_brand") == b[0]) & (F.col("p_size") <= b[3])))
    l = r.t("lineitem", "l_partkey", "l_quantity", "l_extendedprice", "l_discount").where(either(lambda b: F.col("l_quantity").between(b[1], b[2])))
    rows = r.with_small(l, p, ("l_partkey", "p_partkey"), ["p_brand", "p_size"])
    rows = rows.where(either(lambda b: (F.col("p_brand") == b[0]) & F.col("l_quantity").between(b[1], b[2]) & (F.col("p_size") <= b[3])))
    return rows.agg(dbl(F.sum(revenue())).alias("revenue"))


def q20(r: Run) -> DataFrame:
    s = r.restrict(r.t("supplier", "s_suppkey", "s_name", "s_nationkey"), "s_nationkey", r.t("nation").where(F.col("n_name").isin("NATION_3", "NATION_9", "NATION_14")), "n_nationkey")
    p = r.t("part", "p_partkey", "p_name").where(F.col("p_name").startswith("red")).select("p_partkey")
    offers = r.part_offers(p, r.t("partsupp", "ps_partkey", "ps_suppkey", "ps_availqty"))
    offers = r.with_small(offers, s, ("ps_suppkey", "s_suppkey"), ["s_name"])
    l = r.during(r.t("lineitem", "l_partkey", "l_suppkey", "l_quantity", "l_shipdate"), "l_shipdate", "1997-01-01", "1999-01-01")
    # join, sum and threshold behind one exchange of the lines: the offers' key is the group
    rows = joins.join_then_aggregate(l, offers, [("l_partkey", "ps_partkey"), ("l_suppkey", "ps_suppkey")], ["ps_partkey", "ps_suppkey", "s_name", "ps_availqty"], [dbl(F.sum(money("l_quantity"))).alias("shipped")], F.col("ps_availqty") > F.lit(0.5) * F.col("shipped"))
    known = r.statistics("supplier")
    return topn.fused_order_by(rows.select("s_name").distinct(), [F.col("s_name")], known.rows if known else None)


QUERIES = {f.__name__: f for f in (q01, q02, q03, q04, q05, q06, q07, q08, q09, q10, q11, q12, q13, q14, q15, q16, q17, q18, q19, q20)}


def run(name: str, spark: SparkSession, sf_dir: str, policy: Policy = FULL) -> DataFrame:
    return QUERIES[name](Run(spark, sf_dir, policy))
