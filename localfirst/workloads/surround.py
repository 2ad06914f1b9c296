"""One query per surrounding operator, with its SQL."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from localfirst.functions import scalars
from localfirst.operators import joins, relational, side, topn
from localfirst.operators.aggs import money
from localfirst.session import fresh_path
from localfirst.sources.io import read_flat
from localfirst.streaming import events as ev

QUERIES, SQL = {}, {}


def query(sql: str | None = None):
    def put(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            SQL[fn.__name__] = sql
        return fn

    return put


t = read_flat


def _dec(c: str) -> str:
    return f"CAST({c} AS DECIMAL(18,2))"


# ---- join strategies over one semijoin


def _semi(mode: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    out = joins.split_semijoin(t(spark, sf_dir, "customer"), "c_nationkey", t(spark, sf_dir, "nation"), "n_nationkey", "n_regionkey = 2", mode=mode)
    return out.select("c_custkey", "c_nationkey")


for _mode in ("in_list", "local", "task", "reduce"):
    QUERIES[f"semijoin_{_mode}"] = partial(_semi, _mode)
    SQL[f"semijoin_{_mode}"] = "SELECT c_custkey, c_nationkey FROM customer WHERE c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)"


@query("SELECT s_suppkey FROM supplier WHERE s_nationkey NOT IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)")
def semijoin_anti(spark, sf_dir):
    return joins.split_antijoin(t(spark, sf_dir, "supplier"), "s_nationkey", t(spark, sf_dir, "nation"), "n_nationkey", "n_regionkey = 2").select("s_suppkey")


@query("SELECT c_custkey FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_name = 'EUROPE'")
def side_lookup_chain(spark, sf_dir):
    keys = side.lookup_chain([(t(spark, sf_dir, "region"), None, "r_regionkey", "r_name = 'EUROPE'"), (t(spark, sf_dir, "nation"), "n_regionkey", "n_nationkey", None)])
    return t(spark, sf_dir, "customer").where(F.col("c_nationkey").isin(keys)).select("c_custkey")


@query("SELECT o_custkey, count(*) AS n, max(o_totalprice) AS most FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_acctbal > 0 GROUP BY 1")
def join_cogroup(spark, sf_dir):
    """The tagged two-input reduce join: both inputs of a key reach one function."""
    import pandas as pd

    def both(o, c):
        if not len(c) or not len(o):
            return pd.DataFrame({"o_custkey": pd.Series(dtype="int64"), "n": pd.Series(dtype="int64"), "most": pd.Series(dtype="float64")})
        return pd.DataFrame({"o_custkey": [int(o["o_custkey"].iloc[0])], "n": [len(o) * len(c)], "most": [o["o_totalprice"].max()]})

    o, c = t(spark, sf_dir, "orders").select("o_custkey", "o_totalprice"), t(spark, sf_dir, "customer").where("c_acctbal > 0").select("c_custkey")
    return joins.cogroup_join(o, c, "o_custkey", "c_custkey", both, "o_custkey BIGINT, n BIGINT, most DOUBLE")


@query("SELECT l_orderkey, l_linenumber, p_brand FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_size <= 5")
def join_map_side(spark, sf_dir):
    p = t(spark, sf_dir, "part").where("p_size <= 5")
    return joins.map_side_join(t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey"), p, ("l_partkey", "p_partkey"), ["p_brand"]).drop("l_partkey")


@query(f"SELECT l_partkey, l_suppkey, CAST(sum({_dec('l_quantity')}) AS DOUBLE) AS qty FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY 1, 2 HAVING sum({_dec('l_quantity')}) > 60")
def join_then_aggregate(spark, sf_dir):
    l, p = t(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_quantity"), t(spark, sf_dir, "part").select("p_partkey")
    return joins.join_then_aggregate(l, p, [("l_partkey", "p_partkey")], ["l_partkey", "l_suppkey"], [F.sum(money("l_quantity")).alias("q")], F.col("q") > 60).select("l_partkey", "l_suppkey", F.col("q").cast("double").alias("qty"))


def _whole_join(how: str, spark, sf_dir):
    """Whole tables: both sides have unmatched rows by status, date and balance."""
    c = t(spark, sf_dir, "customer").where("c_acctbal > 0").select("c_custkey")
    o = t(spark, sf_dir, "orders").where("o_orderstatus = 'F' AND o_orderdate < TIMESTAMP_NTZ '1997-01-01'").groupBy("o_custkey").agg(F.count("*").alias("n"))
    return relational.join(c, o, [("c_custkey", "o_custkey")], how).fillna(-1)


for _how in ("left", "right", "full", "left_semi", "left_anti"):
    QUERIES[f"join_{_how}"] = QUERIES[f"join_whole_{_how}"] = partial(_whole_join, _how)
    _cte = "WITH c AS (SELECT c_custkey FROM customer WHERE c_acctbal > 0), o AS (SELECT o_custkey, count(*) AS n FROM orders WHERE o_orderstatus = 'F' AND o_orderdate < TIMESTAMP '1997-01-01' GROUP BY 1) "
    SQL[f"join_{_how}"] = SQL[f"join_whole_{_how}"] = _cte + ("SELECT * FROM c " + ("SEMI" if _how == "left_semi" else "ANTI") + " JOIN o ON c_custkey = o_custkey" if _how in ("left_semi", "left_anti") else f"SELECT coalesce(c_custkey, -1) AS c_custkey, coalesce(o_custkey, -1) AS o_custkey, coalesce(n, -1) AS n FROM c {_how.upper()} JOIN o ON c_custkey = o_custkey")


@query("SELECT n_name, r_name FROM nation CROSS JOIN region")
def join_cross(spark, sf_dir):
    return relational.join(t(spark, sf_dir, "nation").select("n_name"), t(spark, sf_dir, "region").select("r_name"), [])


@query("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate < o_orderdate")
def join_theta(spark, sf_dir):
    return relational.theta_join(t(spark, sf_dir, "lineitem"), t(spark, sf_dir, "orders"), [("l_orderkey", "o_orderkey")], F.col("l_shipdate") < F.col("o_orderdate")).agg(F.count("*").alias("n"))


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey + 1")
def join_nested_loop(spark, sf_dir):
    n = t(spark, sf_dir, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return relational.nested_loop_join(a, b, (F.col("a") < F.col("b")) & (F.col("ra") == F.col("rb") + 1)).select("a", "b")


@query("SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON c_acctbal >= s_acctbal AND c_acctbal < s_acctbal + 50 GROUP BY 1")
def join_range(spark, sf_dir):
    s = t(spark, sf_dir, "supplier").select("s_suppkey", F.col("s_acctbal").alias("lo"), (F.col("s_acctbal") + 50).alias("hi"))
    return relational.range_join(t(spark, sf_dir, "customer").select("c_acctbal"), s, "c_acctbal", "lo", "hi", 25.0).groupBy("s_suppkey").agg(F.count("*").alias("n"))


@query("SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_acctbal < b.s_acctbal + 40 AND b.s_acctbal < a.s_acctbal + 70")
def join_overlap(spark, sf_dir):
    s = t(spark, sf_dir, "supplier")
    a = s.select(F.col("s_suppkey").alias("a"), F.col("s_acctbal").alias("a0"), (F.col("s_acctbal") + 70).alias("a1"))
    b = s.select(F.col("s_suppkey").alias("b"), F.col("s_acctbal").alias("b0"), (F.col("s_acctbal") + 40).alias("b1"))
    return relational.overlap_join(a, b, ("a0", "a1"), ("b0", "b1"), 30.0).select("a", "b")


@query("""WITH c AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), v AS (SELECT user_id, ts, max(value) AS last_view FROM events WHERE event_type = 'view' GROUP BY 1, 2)
    SELECT c.event_id, v.last_view FROM c ASOF LEFT JOIN v ON c.user_id = v.user_id AND c.ts >= v.ts""")
def join_asof(spark, sf_dir):
    e = t(spark, sf_dir, "events")
    c = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("at"), F.col("value").alias("last_view"))
    return relational.asof_join(c, v, "ts", "at", [("user_id", "u")], ["last_view"]).select("event_id", "last_view")


@query("SELECT o_orderkey FROM orders WHERE o_custkey NOT IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)")
def filter_not_in(spark, sf_dir):
    return relational.in_subquery(t(spark, sf_dir, "orders"), "o_custkey", t(spark, sf_dir, "customer").where("c_acctbal > 0").select("c_custkey"), negate=True).select("o_orderkey")


@query("SELECT p_partkey FROM part WHERE p_name LIKE 'red%' OR (p_name NOT LIKE '%e%' AND p_size > 40)")
def filter_like(spark, sf_dir):
    name = F.col("p_name")
    return relational.where(t(spark, sf_dir, "part"), relational.any_of(relational.like(name, "red%"), relational.like(name, "%e%", negate=True) & (F.col("p_size") > 40))).select("p_partkey")


# ---- windows, top-N, sorts


def _rank(fn: str, spark, sf_dir):
    return relational.rank(t(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_acctbal"), fn, ["c_nationkey"], [F.desc("c_acctbal"), F.col("c_custkey")], "r", 4)


for _fn in ("row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile"):
    QUERIES[f"win_{_fn}"] = partial(_rank, _fn)
    SQL[f"win_{_fn}"] = f"SELECT c_custkey, c_nationkey, c_acctbal, {_fn}({'4' if _fn == 'ntile' else ''}) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer"


def _analytic(fn: str, spark, sf_dir):
    return relational.analytic(t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice"), fn, "o_totalprice", ["o_custkey"], [F.col("o_orderkey")], "v", 2)


for _fn in ("lag", "lead", "first_value", "last_value", "nth_value"):
    QUERIES[f"win_{_fn}"] = partial(_analytic, _fn)
    _arg = "o_totalprice, 2" if _fn in ("lag", "lead", "nth_value") else "o_totalprice"
    _frame = "" if _fn in ("lag", "lead") else " ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"
    SQL[f"win_{_fn}"] = f"SELECT o_orderkey, o_custkey, o_totalprice, {_fn}({_arg}) OVER (PARTITION BY o_custkey ORDER BY o_orderkey{_frame}) AS v FROM orders"


@query("SELECT o_orderkey, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS m FROM orders")
def win_frame_rows(spark, sf_dir):
    return relational.framed(t(spark, sf_dir, "orders"), F.max("o_totalprice"), ["o_custkey"], [F.col("o_orderkey")], "rows", -2, 0, "m").select("o_orderkey", "m")


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS m FROM orders")
def win_frame_range(spark, sf_dir):
    return relational.framed(t(spark, sf_dir, "orders"), F.count("*"), ["o_custkey"], [F.col("o_orderkey")], "range", -1000, 0, "m").select("o_orderkey", "m")


@query("SELECT c_nationkey, c_custkey, c_acctbal FROM (SELECT *, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer) WHERE r <= 3")
def topn_per_group(spark, sf_dir):
    return topn.top_n_per_group(t(spark, sf_dir, "customer").select("c_nationkey", "c_custkey", "c_acctbal"), ["c_nationkey"], [F.desc("c_acctbal"), F.col("c_custkey")], 3)


for _fold in (True, False):
    QUERIES[f"topn_{'folded' if _fold else 'separate'}"] = partial(lambda fold, spark, sf_dir: topn.top_n(t(spark, sf_dir, "orders").select("o_orderkey", "o_totalprice"), [F.desc("o_totalprice"), F.col("o_orderkey")], 25, 5, fold), _fold)
    SQL[f"topn_{'folded' if _fold else 'separate'}"] = "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25 OFFSET 5"


@query("SELECT n_name FROM nation")
def sort_final(spark, sf_dir):
    return topn.final_sort(t(spark, sf_dir, "nation").select("n_name"), [F.col("n_name")])


# ---- grouping


def _grouping(kind: str, spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_orderstatus", "o_orderpriority")
    n = [F.count("*").alias("n")]
    if kind == "sets":
        return relational.grouping_sets(o, [["o_orderstatus"], ["o_orderpriority"], []], n)
    return getattr(relational, kind)(o, ["o_orderstatus", "o_orderpriority"], n)


for _kind, _by in (("rollup", "ROLLUP (o_orderstatus, o_orderpriority)"), ("cube", "CUBE (o_orderstatus, o_orderpriority)"), ("sets", "GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")):
    QUERIES[f"agg_{_kind}"] = partial(_grouping, _kind)
    SQL[f"agg_{_kind}"] = f"SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY {_by}"


@query("SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS F, count(*) FILTER (o_orderstatus = 'O') AS O, count(*) FILTER (o_orderstatus = 'P') AS P FROM orders GROUP BY 1")
def agg_pivot(spark, sf_dir):
    out = relational.pivot(t(spark, sf_dir, "orders"), ["o_custkey"], "o_orderstatus", ["F", "O", "P"], F.count(F.lit(1)))
    return out.fillna(0)


@query("SELECT o_custkey, count(DISTINCT o_orderpriority) AS n FROM orders GROUP BY 1")
def agg_distinct(spark, sf_dir):
    from localfirst.operators.aggs import count_distinct

    return count_distinct(t(spark, sf_dir, "orders"), ["o_custkey"], "o_orderpriority", "n")


@query("SELECT l_returnflag, quantile_cont(l_quantity, 0.5) AS median_qty, min(l_tax) AS least_tax, array_to_string(list_sort(list(DISTINCT l_linestatus)), ',') AS states FROM lineitem GROUP BY 1")
def agg_percentile_collect(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("median_qty"), F.min("l_tax").alias("least_tax"), F.concat_ws(",", F.sort_array(F.collect_set("l_linestatus"))).alias("states"))


@query("SELECT o_orderkey FROM orders o WHERE o_totalprice > 1.5::DOUBLE * (SELECT CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) / count(*) FROM orders i WHERE i.o_custkey = o.o_custkey)")
def agg_correlated(spark, sf_dir):
    o = t(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    return relational.correlated_agg(o, o.select(F.col("o_custkey").alias("k"), F.col("o_totalprice").alias("p")), ("o_custkey", "k"), F.sum(money("p")).cast("double") / F.count("*"), F.col("o_totalprice") > F.lit(1.5) * F.col("scalar")).select("o_orderkey")


# ---- sets


def _set(op: str, spark, sf_dir):
    a = t(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).where("k < 15")
    b = t(spark, sf_dir, "supplier").select(F.col("s_nationkey").alias("k")).where("k > 5")
    return {"union": lambda: relational.union([a, b], True), "union_all": lambda: relational.union([a, b]), "intersect": lambda: relational.intersect(a, b), "intersect_all": lambda: relational.intersect(a, b, True), "except": lambda: relational.except_(a, b), "except_all": lambda: relational.except_(a, b, True)}[op]()


for _op in ("union", "union_all", "intersect", "intersect_all", "except", "except_all"):
    QUERIES[f"set_{_op}"] = partial(_set, _op)
    SQL[f"set_{_op}"] = f"SELECT c_nationkey AS k FROM customer WHERE c_nationkey < 15 {_op.replace('_', ' ').upper()} SELECT s_nationkey AS k FROM supplier WHERE s_nationkey > 5"


@query("SELECT user_id, min(event_id) AS event_id FROM events GROUP BY 1")
def set_dedup(spark, sf_dir):
    return relational.dedup(t(spark, sf_dir, "events").select("user_id", "event_id"), ["user_id"], [F.col("event_id")])


# ---- scalars


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_id", scalars.json_number("props", "k").alias("k"))


@query("SELECT strftime(o_orderdate, '%Y-%m') AS m, count(*) AS n FROM orders WHERE o_orderdate >= TIMESTAMP '1996-02-29' AND o_orderdate < TIMESTAMP '1999-01-31' GROUP BY 1")
def fn_dates(spark, sf_dir):
    return t(spark, sf_dir, "orders").where(scalars.in_window("o_orderdate", "1996-02-29", "1999-01-31")).groupBy(scalars.month_of("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@query("SELECT p_partkey, upper(substr(split_part(p_name, ' ', 1), 1, 1)) || upper(substr(split_part(p_name, ' ', 2), 1, 1)) AS i, length(p_name) AS n, replace(p_brand, 'Brand#', '') AS b FROM part")
def fn_strings(spark, sf_dir):
    return t(spark, sf_dir, "part").select("p_partkey", scalars.initials("p_name").alias("i"), F.length("p_name").cast("bigint").alias("n"), F.regexp_replace("p_brand", "Brand#", "").alias("b"))


@query("SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
def fn_decode(spark, sf_dir):
    names = side.dictionary(t(spark, sf_dir, "nation"), "n_nationkey", "n_name")
    return t(spark, sf_dir, "customer").select("c_custkey", scalars.decode_id("c_nationkey", names).alias("n_name"))


@query("SELECT vec_id, len(embedding) AS n, CAST(embedding[1] AS DOUBLE) AS first, list_max(embedding) = list_aggregate(embedding, 'max') AS same FROM embeddings")
def fn_arrays(spark, sf_dir):
    return t(spark, sf_dir, "embeddings").select("vec_id", F.size("embedding").cast("bigint").alias("n"), F.element_at("embedding", 1).cast("double").alias("first"), (F.array_max("embedding") == F.sort_array("embedding", False)[0]).alias("same"))


@query("SELECT vec_id, CAST(list_aggregate(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE), 'sum') AS DOUBLE) > 0 AS positive, abs(sqrt(list_aggregate(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE), 'sum')) - 1) < 1e-3 AS unit, len(embedding) AS n FROM embeddings")
def fn_vectors(spark, sf_dir):
    """Dot product with itself and norm."""
    v = F.col("embedding")
    return t(spark, sf_dir, "embeddings").select("vec_id", (scalars.dot(v, v) > 0).alias("positive"), (F.abs(scalars.norm(v) - 1) < 1e-3).alias("unit"), F.size(v).cast("bigint").alias("n"))


# ---- streams: each query drains the files that are there


def _drained(df: DataFrame, mode: str = "append") -> DataFrame:
    return ev.run(df, f"mem_{uuid.uuid4().hex}", mode, fresh_path(df.sparkSession, "stream"))


def _batch_dir(spark, sf_dir) -> str:
    """The events as a folder of files in time order, as a stream source wants them."""
    path = fresh_path(spark, "events-in")
    read_flat(spark, sf_dir, "events").repartitionByRange(4, "event_id").sortWithinPartitions("event_id").write.parquet(path)
    return path


@query("SELECT date_trunc('hour', ts) AS window_start, event_type, count(*) AS cnt FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    e = ev.read_events(spark, _batch_dir(spark, sf_dir))
    out = ev.windowed(e, "ts", "1 hour", ["event_type"], [F.count("*").alias("cnt")], "2 hours")
    return _drained(out, "complete").select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "event_type", "cnt")


@query("SELECT event_type, count(*) AS cnt FROM events WHERE user_id IN (SELECT c_custkey FROM customer WHERE c_nationkey IN (3, 9)) GROUP BY 1")
def stream_semijoin(spark, sf_dir):
    e = ev.split_semijoin(ev.read_events(spark, _batch_dir(spark, sf_dir)), "user_id", t(spark, sf_dir, "customer"), "c_custkey", F.col("c_nationkey").isin(3, 9))
    return _drained(e.groupBy("event_type").agg(F.count("*").alias("cnt")), "complete")


@query("SELECT a.user_id, a.ts AS click_ts, b.ts AS purchase_ts FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def stream_interval_join(spark, sf_dir):
    e = ev.read_events(spark, _batch_dir(spark, sf_dir))
    l = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("click_ts"))
    r = e.where("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("ts").alias("purchase_ts"))
    out = ev.interval_join(l, r, [("user_id", "u")], "click_ts", "purchase_ts", "0 HOURS", "1 HOUR", "2 hours")
    return _drained(out.select("user_id", "click_ts", "purchase_ts")).select("user_id", F.col("click_ts").cast("timestamp_ntz").alias("click_ts"), F.col("purchase_ts").cast("timestamp_ntz").alias("purchase_ts"))


@query("SELECT DISTINCT user_id FROM events WHERE event_type = 'purchase'")
def stream_dedup(spark, sf_dir):
    e = ev.read_events(spark, _batch_dir(spark, sf_dir)).where("event_type = 'purchase'")
    return _drained(ev.dedup(e, ["user_id"], "ts", "60 days").select("user_id"))


@query("SELECT user_id, max(value) AS top1 FROM events GROUP BY 1")
def stream_stateful_topn(spark, sf_dir):
    e = ev.read_events(spark, _batch_dir(spark, sf_dir))
    out = _drained(ev.stateful_topn(e, "user_id", "value", 3), "update")
    return out.groupBy("user_id").agg(F.max(F.col("top")[0]).alias("top1"))


@query("SELECT user_id, len(list_sort(list(value), 'DESC')[1:3]) AS n, list_sort(list(value), 'DESC')[1] AS a, coalesce(list_sort(list(value), 'DESC')[2], -1) AS b, coalesce(list_sort(list(value), 'DESC')[3], -1) AS c FROM events WHERE value IS NOT NULL GROUP BY 1")
def stream_stateful_top3(spark, sf_dir):
    """All three values that the state holds, behind the last file."""
    e = ev.read_events(spark, _batch_dir(spark, sf_dir))
    out = _drained(ev.stateful_topn(e, "user_id", "value", 3), "update")
    # values only grow, so the largest list of a user is its last
    last = out.groupBy("user_id").agg(F.max("top").alias("top"))
    at = lambda k: F.coalesce(F.get("top", F.lit(k)), F.lit(-1.0))
    return last.select("user_id", F.size("top").cast("bigint").alias("n"), at(0).alias("a"), at(1).alias("b"), at(2).alias("c"))
