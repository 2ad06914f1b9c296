"""Joins, semijoins, aggregation and top-N: equal answers, costs that move as they should."""

import pytest
from folders import MIDDLE
from pyspark.sql import functions as F

from localfirst.operators import aggs, joins, relational, side, topn
from localfirst.operators.aggs import Agg, money
from localfirst.plans import metrics
from localfirst.session import FULL
from localfirst.workloads import ablation, preagg, tpch


@pytest.fixture(scope="module")
def ladders(spark):
    return {q: {r.step: r for r in ablation.measures(q, spark, MIDDLE).collect()} for q in ("q05", "q08", "q17", "q18")}


def test_q05_aggregating_at_the_join_sends_less_to_the_last_job(ladders):
    q = ladders["q05"]
    assert q["full"].hash_exchanges == 2  # one repartitioned join, one sum
    assert q["full"].last_records < q["no_post_agg"].last_records


def test_q05_each_step_lets_more_rows_out(ladders):
    q = ladders["q05"]
    assert q["full"].exchange_bytes <= q["no_post_agg"].exchange_bytes <= q["reduce"].exchange_bytes
    assert q["full"].exchange_bytes < q["pk_layout"].exchange_bytes


def test_q08_semijoin_lets_fewest_rows_out(ladders):
    q = ladders["q08"]
    assert q["semijoin"].exchange_bytes < q["reduce"].exchange_bytes
    assert q["semijoin"].local_rows <= q["map_side"].local_rows <= q["reduce"].local_rows


def test_q17_split_join_shuffles_selected_lines_only(ladders):
    q = ladders["q17"]
    assert q["split_join"].exchange_bytes * 5 < q["repartition"].exchange_bytes


def test_q18_jobs(ladders):
    q = ladders["q18"]
    assert q["ref"].hash_exchanges == 0 < q["pk"].hash_exchanges < q["flat"].hash_exchanges


@pytest.mark.parametrize("mode", ["in_list", "local", "task", "reduce"])
def test_semijoin_edges(spark, mode):
    fact = spark.createDataFrame([(1, 1), (2, 2), (3, None), (4, 2)], "id long, fk int")
    twice = spark.createDataFrame([(2, "x"), (2, "y"), (None, "z")], "pk int, v string")
    ids = lambda d, w=None: sorted(r.id for r in joins.split_semijoin(fact, "fk", d, "pk", w, mode=mode).collect())
    assert ids(twice) == [2, 4]  # duplicate keys don't multiply, nulls don't match
    assert ids(twice, "v = 'none'") == []


@pytest.mark.parametrize("extra", [0, 1])
def test_key_list_limit(spark, extra):
    fact = spark.range(40).selectExpr("id", "id AS fk")
    dim = spark.range(10 + extra).selectExpr("id AS pk")
    out = joins.split_semijoin(fact, "fk", dim, "pk", mode="in_list", max_keys=10)
    assert out.count() == 10 + extra
    assert ("Join" in out._jdf.queryExecution().optimizedPlan().toString()) == bool(extra)


def test_key_list_reaches_the_scan(spark):
    house = tpch.Run(spark, MIDDLE)
    out = joins.split_semijoin(house.t("customer"), "c_nationkey", house.t("nation"), "n_nationkey", "n_regionkey = 2")
    assert "PushedFilters: [In(c_nationkey" in out._jdf.queryExecution().toString()


def test_lookup_refuses_to_overflow(spark):
    with pytest.raises(side.TooManyKeys):
        side.lookup_keys(spark.range(2000), "id")


def test_decoding_a_large_dictionary_falls_to_a_join(spark):
    names = spark.range(10_001).selectExpr("id AS k", "concat('n', id) AS name")
    out = side.decorate(spark.createDataFrame([(5,), (10_000,), (-1,)], "id long"), "id", names, "k", "name", "label", drop_id=False)
    assert {r.id: r.label for r in out.collect()} == {5: "n5", 10_000: "n10000", -1: None}


def test_dictionary_texts_stay_out_of_exchanges(spark):
    node = metrics.executed(tpch.run("q05", spark, MIDDLE))
    assert not any("n_name" in x.text for x in node.walk() if x.name == "Exchange")


def test_directed_join_moves_one_side(spark):
    r = tpch.Run(spark, MIDDLE)
    df = joins.directed_join(r.t("supplier"), r.t("lineitem", "l_suppkey", "l_quantity"), [("s_suppkey", "l_suppkey")])
    assert metrics.exchange_count(metrics.executed(df))["hash"] == 1


def test_materialised_directed_join_is_local_afterwards(spark):
    r = tpch.Run(spark, MIDDLE)
    anchor = r.house.entry("ref", "supplier")
    e = joins.materialize_directed(anchor, r.t("lineitem", "l_suppkey", "l_quantity"), "l_suppkey", F.col("l_quantity") > 40, "lines_by_supplier")
    df = joins.local_join(anchor.read(r.s), e.read(r.s), [("s_suppkey", "l_suppkey")])
    assert e.buckets == anchor.buckets and metrics.exchange_count(metrics.executed(df))["hash"] == 0
    assert df.count() == r.t("lineitem").where("l_quantity > 40").count()


def test_merge_of_sorted_buckets_needs_no_sort(spark):
    r = tpch.Run(spark, MIDDLE)
    p, ps = r.t("part", "p_partkey"), r.t("partsupp", "ps_partkey", "ps_suppkey")
    node = metrics.executed(joins.sorted_merge_join(ps, p, [("ps_partkey", "p_partkey")]))
    assert metrics.exchange_count(node)["hash"] == 0 and metrics.spill_and_sort(node)["sorts"] == 0


def test_join_and_aggregation_share_an_exchange(spark):
    l, p = spark.range(100).selectExpr("id % 7 AS a", "id AS v"), spark.range(7).selectExpr("id AS b")
    s = tpch.Run(spark, MIDDLE).s
    node = metrics.executed(joins.join_then_aggregate(s.createDataFrame(l.toPandas()), s.createDataFrame(p.toPandas()), [("a", "b")], ["a"], [F.sum("v").alias("s")]))
    assert metrics.exchange_count(node)["hash"] == 2


def test_broadcast_beyond_its_bound_is_dealt_out(spark):
    big, small = spark.range(1000), spark.range(500).withColumnRenamed("id", "k")
    s = joins.local_broadcast_join(big, small, [("id", "k")], most_bytes=64)
    assert metrics.exchange_count(metrics.planned(s))["broadcast"] == 0 and s.count() == 500
    with pytest.raises(side.TooManyKeys):
        joins.map_side_join(big, small, ("id", "k"), [], most_rows=10)


@pytest.mark.parametrize(("sides", "want"), [
    (joins.Sides(co_partitioned=True), "local"),
    (joins.Sides(only_restricts=True, s_dictionary=True, s_keys=5), "side_lookup"),
    (joins.Sides(only_restricts=True, s_keys=1000), "in_list"),
    (joins.Sides(only_restricts=True, s_keys=600_000, s_bytes=6e6, r_bytes=1e12), "broadcast"),
    (joins.Sides(s_bytes=1e12, r_bytes=1e13, bucketed_on_key=True), "directed"),
    (joins.Sides(s_bytes=1e12, r_bytes=1e13, eager_groups=10, r_rows=100), "pre_aggregate"),
    (joins.Sides(s_bytes=1e12, r_bytes=1e13, eager_groups=100, r_rows=10), "repartition"),
    (joins.Sides(s_bytes=4e8, r_bytes=1e9), "repartition"),
])
def test_decision_ladder(sides, want):
    assert joins.choose_join(sides, executors=45) == want


def test_distinct_count_rule(spark):
    r = tpch.Run(spark, MIDDLE)
    l = r.t("lineitem")
    assert aggs.eager_pays(l, "l_suppkey", []) and aggs.eager_pays(l, "l_partkey", ["l_returnflag"])
    assert not aggs.eager_pays(l, "l_suppkey", ["l_shipdate"])


def test_eager_aggregation_sends_less(spark):
    run = lambda how: metrics.exchange_bytes(metrics.executed(preagg.nation_quantity(spark, MIDDLE, how)))["records"]
    assert run("eager") * 50 < run("late")


@pytest.mark.parametrize("seed", range(5))
def test_eager_equals_late_on_a_side_with_repeats_and_nulls(spark, seed):
    fact = spark.range(300).selectExpr(f"CASE WHEN rand({seed}) < 0.1 THEN NULL ELSE CAST(rand({seed + 9}) * 12 AS INT) END AS fk", f"CAST(rand({seed + 1}) * 3 AS INT) AS g", f"CASE WHEN rand({seed + 2}) < 0.2 THEN NULL ELSE CAST(rand({seed + 3}) * 100 AS DECIMAL(18,2)) END AS v").cache()
    other = spark.createDataFrame([(k % 9, k % 2) for k in range(20)], "pk int, h int")
    a = [Agg("sum", F.col("v"), "s"), Agg("count", F.col("v"), "n"), Agg("count", None, "rows"), Agg("avg", F.col("v"), "m"), Agg("min", F.col("v"), "lo"), Agg("max", F.col("v"), "hi")]
    run = lambda how: sorted(map(str, aggs.pre_join_aggregate(fact, other, ("fk", "pk"), ["g"], ["h"], a, how).collect()))
    assert run("eager") == run("late")


def test_aggregates_without_partials_are_refused():
    with pytest.raises(ValueError, match="partials"):
        Agg("median", None, "m")


def test_switch_for_aggregation_at_the_join(spark):
    s = tpch.Run(spark, MIDDLE)
    l = s.t("lineitem", "l_suppkey", "l_quantity")
    on, off = (metrics.executed(aggs.post_join_aggregate(l, ["l_suppkey"], [F.sum(money("l_quantity")).alias("q")], e)) for e in (True, False))
    assert metrics.exchange_bytes(on)["records"] <= 8 * 100 < metrics.exchange_bytes(off)["records"] == 60_000


def test_top_n_with_ties_equals_sort_and_limit(spark):
    df = spark.range(200).selectExpr("id", "id % 5 AS k")
    want = [(r.k, r.id) for r in df.collect()]
    want = sorted(want)[:17]
    for fold in (True, False):
        assert [(r.k, r.id) for r in topn.top_n(df, [F.col("k"), F.col("id")], 17, fold=fold).collect()] == want
    ties = topn.top_n_per_group(spark.createDataFrame([(1, 5), (1, 5), (1, 6)], "g int, v int"), ["g"], [F.col("v")], 1, ties=True)
    assert ties.count() == 2


def test_policies_dont_leak(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    tpch.run("q06", spark, MIDDLE, FULL.but(backend="row")).collect()
    tpch.run("q06", spark, MIDDLE, FULL).collect()
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == before
    assert spark.conf.get("spark.sql.codegen.wholeStage", "true") == "true"


def test_columns_read_are_few(spark):
    assert metrics.columns_read(metrics.executed(tpch.run("q09", spark, MIDDLE))) <= 20
    j = metrics.join_locality(metrics.executed(tpch.run("q09", spark, MIDDLE)))
    assert j["local"] >= 2


def test_mean_ratio():
    assert metrics.mean_ratio({"a": 4.0, "b": 9.0, "c": None}, {"a": 2.0, "b": 3.0, "c": 1.0}) == 2.5


def test_published_ratios_come_out():
    from localfirst.workloads.published import SECONDS

    r = lambda a, b: round(metrics.mean_ratio(SECONDS[a], SECONDS[b]), 2)
    assert (r("dbms", "split_column"), r("flat_files", "split_column"), r("split_row", "split_column")) == (7.83, 42.12, 7.0)


@pytest.mark.parametrize(("sub", "want"), [([1], [2]), ([1, None], []), ([], [1, 2, None])])
def test_not_in_with_nulls(spark, sub, want):
    l = spark.createDataFrame([(1,), (2,), (None,)], "v int")
    s = spark.createDataFrame([(x,) for x in sub], "k int")
    got = [r.v for r in relational.in_subquery(l, "v", s, negate=True).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_nested_loop_is_bounded(spark):
    with pytest.raises(ValueError, match="pairs"):
        relational.nested_loop_join(spark.range(100), spark.range(100).withColumnRenamed("id", "b"), F.col("id") < F.col("b"), max_pairs=50)


def test_asof_tolerance(spark):
    l = spark.createDataFrame([(1, 100), (1, 5), (2, 7)], "k int, t int").selectExpr("k", "timestamp_seconds(t) AS t")
    r = spark.createDataFrame([(1, 3, "a"), (1, 90, "b")], "rk int, s int, v string").selectExpr("rk", "timestamp_seconds(s) AS s", "v")
    got = {(x.k, x.t.second + 60 * x.t.minute): x.v for x in relational.asof_join(l, r, "t", "s", [("k", "rk")], ["v"], "5 SECONDS").collect()}
    assert got == {(1, 100): None, (1, 5): "a", (2, 7): None}


#: hash exchanges, broadcasts and moved joins of each query in the referential layout under the full policy
SHAPES = {
    "q01": (1, 0, 0), "q02": (0, 1, 0), "q03": (0, 0, 0), "q04": (1, 0, 0), "q05": (2, 0, 1), "q06": (0, 0, 0), "q07": (2, 0, 1), "q08": (1, 2, 0),
    "q09": (2, 1, 1), "q10": (0, 0, 0), "q12": (1, 0, 0), "q13": (1, 0, 0), "q14": (1, 0, 0), "q16": (2, 1, 0), "q17": (2, 1, 1), "q18": (0, 0, 0), "q19": (0, 1, 0), "q20": (2, 1, 1),
}


@pytest.mark.parametrize("name", sorted(SHAPES))
def test_stage_shape(spark, name):
    node = metrics.executed(tpch.run(name, spark, MIDDLE))
    found = metrics.exchange_count(node)
    assert (found["hash"], found["broadcast"], metrics.join_locality(node)["moved"]) == SHAPES[name]
    assert metrics.columns_read(node) < 20


def test_a_dictionary_of_any_size_is_whole(spark, monkeypatch):
    """Beyond a literal map the whole dictionary is joined, broadcast or dealt out."""
    from localfirst.operators import side, sizes

    names = spark.range(1_000_001).selectExpr("id", "concat('n', id) AS name")
    ids = spark.createDataFrame([(0,), (5,), (1_000_000,), (None,)], "k long")
    want = {0: "n0", 5: "n5", 1_000_000: "n1000000", None: None}
    assert {r.k: r.name for r in side.decorate(ids, "k", names, "id", "name", "name", drop_id=False).collect()} == want
    monkeypatch.setattr(side, "fits", lambda df: False)
    dealt = side.decorate(ids, "k", names, "id", "name", "name", drop_id=False)
    assert {r.k: r.name for r in dealt.collect()} == want and "SortMergeJoin" in dealt._jdf.queryExecution().toString()
    assert sizes.fits(spark.range(10))


def test_wide_rows_dont_fit(spark):
    from localfirst.operators import sizes

    wide = spark.range(100).selectExpr("id", "repeat('x', 100000) AS t")
    assert sizes.measured(wide.repartition(2)) == (100, 100 * (100_000 + 36))
    estimate = sizes.estimated_bytes(wide)
    assert estimate < 10_000_000  # the optimizer takes 20 bytes for a text
    assert not sizes.fits(wide.select("t"), most_bytes=1_000)


def test_large_tables_are_not_read_for_a_key_list(spark, monkeypatch):
    from localfirst.operators import side

    monkeypatch.setattr(side, "LOOKUP_BYTES", 100)
    with pytest.raises(side.TooManyKeys, match="too large"):
        side.lookup_keys(spark.range(1000), "id", "id < 3")


def test_orders_are_fused_only_with_a_bound(spark):
    df = spark.range(50).selectExpr("id % 7 AS k").groupBy("k").count()
    moved = lambda at_most: metrics.exchange_count(metrics.planned(topn.fused_order_by(df, [F.col("k")], at_most)))["range"]
    assert (moved(7), moved(None), moved(topn.SINGLE_ROWS + 1)) == (0, 1, 1)
    assert [r.k for r in topn.fused_order_by(df, [F.col("k")], 7).collect()] == list(range(7))


def test_a_separate_sort_is_a_step_of_its_own(spark):
    out = topn.top_n(spark.range(100), [F.desc("id")], 3, fold=False)
    assert [r.id for r in out.collect()] == [99, 98, 97] and "Window" not in out._jdf.queryExecution().toString()


def test_no_aggregation_rule_scans_at_plan_time(spark, monkeypatch):
    """The distinct-count rule answers from the catalog."""
    from localfirst.operators import layout
    from localfirst.workloads import preagg

    def refuse(*_, **__):
        raise AssertionError("scanned")

    tpch.Run(spark, MIDDLE).t("lineitem")
    monkeypatch.setattr(aggs, "ndv", refuse)
    monkeypatch.setattr(layout, "ndv", refuse)
    assert preagg.flag_brand_revenue(spark, MIDDLE).count() == 75 and preagg.day_nation_quantity(spark, MIDDLE).count()
    tpch.run("q14", spark, MIDDLE).collect()
