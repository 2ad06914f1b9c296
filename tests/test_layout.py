"""Layouts: co-location, carried keys, refusals, appends, overflow."""

import pytest
from folders import MIDDLE, SMALL
from pyspark.sql import functions as F

from localfirst.operators import layout
from localfirst.operators.layout import Warehouse
from localfirst.plans import metrics
from localfirst.schemas import Edge, check_schema
from localfirst.session import FULL, policy_session
from localfirst.workloads import tpch


def test_bucket_count_is_a_power_of_two_that_bounds_a_bucket():
    assert layout.plan_buckets(1) == 8
    n = layout.plan_buckets(100 * 2**40)
    assert n & (n - 1) == 0 and 100 * 2**40 / n <= 3.5 * 2**30


def test_rows_lie_in_the_bucket_of_their_key(spark):
    house = Warehouse.of(spark, SMALL)
    for t in ("customer", "orders", "lineitem"):
        assert layout.verify_buckets(house.entry("ref", t), spark)


def test_customers_share_a_bucket_across_tables(spark):
    house = Warehouse.of(spark, SMALL)
    seen = {}
    for t, key in (("customer", "c_custkey"), ("orders", "o_custkey"), ("lineitem", "l_custkey")):
        e = house.entry("ref", t)
        for r in e.read(spark).select(F.col(key).alias("k"), F.regexp_extract(F.input_file_name(), r"_(\d{5})\.", 1).alias("f")).distinct().collect():
            assert seen.setdefault(r.k, r.f) == r.f


def test_carried_key_is_the_parents(spark):
    house = Warehouse.of(spark, SMALL)
    l, o = house.entry("ref", "lineitem").read(spark), house.flat("orders")
    assert l.count() == house.flat("lineitem").count()
    assert l.join(o, (l.l_orderkey == o.o_orderkey) & (l.l_custkey == o.o_custkey), "left_anti").count() == 0


@pytest.mark.parametrize("adaptive", [True, False])
def test_the_chain_needs_no_exchange_and_other_layouts_do(spark, adaptive):
    policy = FULL.but(adaptive=adaptive)
    node = metrics.executed(tpch.run("q18", spark, MIDDLE, policy))
    assert sum(metrics.exchange_count(node).values()) == 0
    assert metrics.join_locality(node)["local"] == 2
    pk = metrics.executed(tpch.run("q18", spark, MIDDLE, policy.but(layout="pk")))
    assert metrics.exchange_count(pk)["hash"] >= 1


def test_without_the_carried_equality_the_chain_moves(spark):
    r = tpch.Run(spark, MIDDLE)
    l, o = r.t("lineitem", "l_orderkey", "l_quantity"), r.t("orders", "o_orderkey", "o_custkey")
    blind = l.join(o.hint("shuffle_hash"), l.l_orderkey == o.o_orderkey)
    assert metrics.exchange_count(metrics.planned(blind))["hash"] == 0 or metrics.exchange_count(metrics.executed(blind))["hash"] >= 1


def test_sorted_aggregation_over_clustered_buckets(spark):
    from localfirst.workloads import ablation

    node = metrics.executed(ablation.q18_sorted(spark, MIDDLE))
    assert sum(metrics.exchange_count(node).values()) == 0


def test_a_broken_dependency_is_refused(spark):
    parent = spark.createDataFrame([(1, 10), (1, 11)], "pk long, up long")
    child = spark.createDataFrame([(1,)], "fk long")
    with pytest.raises(ValueError, match="determine"):
        layout.referential_partition(child, parent, "fk", "pk", "up", "c", 4, (), "t")


def test_a_child_without_parent_is_refused(spark):
    parent = spark.createDataFrame([(1, 10)], "pk long, up long")
    child = spark.createDataFrame([(1,), (2,)], "fk long")
    with pytest.raises(ValueError, match="parent"):
        layout.referential_partition(child, parent, "fk", "pk", "up", "c", 4, (), "t")


def test_chain_of_any_depth(spark):
    mk = spark.createDataFrame
    tables = {"a": mk([(i,) for i in range(5)], "a_id long"), "b": mk([(i, i % 5) for i in range(20)], "b_id long, b_a long"), "c": mk([(i, i % 20) for i in range(60)], "c_id long, c_b long"), "d": mk([(i, i % 60) for i in range(200)], "d_id long, d_c long")}
    edges = [Edge("b", "b_a", "a", "a_id"), Edge("c", "c_b", "b", "b_id"), Edge("d", "d_c", "c", "c_id")]
    out = layout.referential_chain(tables, edges, "a_id", 4)
    s = policy_session(spark, FULL, 4)
    b, c, d = (out[t].read(s) for t in "bcd")
    df = d.join(c.hint("shuffle_hash"), (d.d_c == c.c_id) & (d.d_a_id == c.c_a_id)).join(b.hint("shuffle_hash"), (F.col("c_b") == b.b_id) & (F.col("c_a_id") == b.b_a))
    assert df.count() == 200
    assert metrics.exchange_count(metrics.executed(df))["hash"] == 0


def test_append_keeps_the_layout(spark):
    parent = spark.createDataFrame([(i, i % 3) for i in range(9)], "pk long, up long")
    entry = layout.referential_partition(spark.createDataFrame([(i,) for i in range(6)], "fk long"), parent, "fk", "pk", "up", "c", 4, ("fk",), "t")
    layout.append_batch(entry, spark.createDataFrame([(7,), (8,)], "fk long"), parent, "pk", "up")
    assert entry.read(spark).count() == 8
    assert layout.verify_buckets(entry, spark)


def test_hot_keys_go_to_overflow_and_nothing_is_lost(spark):
    df = spark.range(1000).selectExpr("CASE WHEN id < 900 THEN 1 ELSE id END AS k", "id")
    assert [r.k for r in layout.find_heavy_keys(df, "k", 0.1).collect()] == [1]
    rest, hot = layout.split_overflow(df, "k", 0.1)
    assert (rest.count(), hot.count()) == (100, 900)
    assert layout.union_all([rest, hot]).select("id").distinct().count() == 1000


def test_month_folders_are_pruned(spark):
    from localfirst.sources.io import read_months

    house = Warehouse.of(spark, SMALL)
    e = layout.month_partition(house.flat("orders"), "o_orderdate", "orders")
    got = read_months(spark, e.relation, "1997-03", "1997-05")
    assert got.count() == house.flat("orders").where("o_orderdate >= '1997-03-01' AND o_orderdate < '1997-06-01'").count()
    assert "PartitionFilters: [isnotnull(month" in got._jdf.queryExecution().toString()


def test_integer_and_bigint_keys_hash_apart_so_keys_are_cast(spark):
    a, b = spark.sql("SELECT hash(CAST(7 AS INT)), hash(CAST(7 AS BIGINT))").first()
    assert a != b
    entry = layout.hash_partition(spark.createDataFrame([(7,)], "k int"), "k", 4)
    assert dict(entry.read(spark).dtypes)["k"] == "bigint"


def test_schema_is_checked(spark):
    with pytest.raises(ValueError, match="region"):
        check_schema(spark.createDataFrame([("x", "y")], "r_regionkey string, r_name string"), "region")


def test_chunk_report_and_statistics(spark):
    from localfirst.functions.udf import chunk_report

    house = Warehouse.of(spark, SMALL)
    e = house.entry("ref", "orders")
    assert chunk_report(spark, e).agg(F.sum("rows")).first()[0] == 1500
    layout.analyze(e, spark, ["o_custkey"])
    assert abs(layout.ndv(house.flat("orders"), "o_orderkey")["o_orderkey"] - 1500) < 100


def test_rows_layouts_can_be_appended_to(spark):
    df = spark.range(20).selectExpr("id AS k", "id * 2 AS v")
    entry = layout.write_bucketed(df.where("k < 10"), "k", 4, (), "rows", "pk", fmt="csv")
    layout.append_batch(entry, df.where("k >= 10"))
    assert sorted(r.v for r in entry.read(spark).collect()) == [2 * k for k in range(20)]


def test_a_replayed_batch_replaces_its_first_try(spark):
    entry = layout.hash_partition(spark.range(5).withColumnRenamed("id", "k"), "k", 4)
    for rows in (range(5, 9), range(5, 8)):
        layout.append_batch(entry, spark.createDataFrame([(i,) for i in rows], "k long"), batch_id=3)
    layout.append_batch(entry, spark.createDataFrame([(i,) for i in (8, 9)], "k long"), batch_id=4)
    assert sorted(r.k for r in entry.read(spark).collect()) == list(range(10))
    assert layout.verify_buckets(entry, spark)


def test_statistics_come_from_the_catalog(spark):
    house = Warehouse.of(spark, SMALL)
    found = layout.statistics(house.entry("ref", "lineitem"), spark)
    assert found.rows == 6000 and abs(found.distinct["l_partkey"] - 200) < 20
    assert 0.1 < found.share("l_shipdate", "1997-01-01", "1998-01-01") < 0.2
    assert layout.statistics(house.entry("flat", "lineitem"), spark) is None


def test_months_cut_the_rows_that_a_date_range_reads(spark):
    from localfirst.workloads.baselines import PK_LAYOUT

    r = tpch.Run(spark, SMALL, PK_LAYOUT)
    year = r.during(r.t("orders", "o_orderdate"), "o_orderdate", "1997-01-01", "1998-01-01")
    assert "PartitionFilters: [isnotnull(o_month" in year._jdf.queryExecution().toString()
    assert year.count() == r.house.flat("orders").where("o_orderdate >= '1997-01-01' AND o_orderdate < '1998-01-01'").count()


def test_bucket_counts_follow_the_family(spark, monkeypatch):
    house = Warehouse(spark, SMALL)
    monkeypatch.setattr(house, "_bytes", lambda t: {"part": 1, "partsupp": 40, "supplier": 9}[t] * layout.GIB)
    assert (house.buckets_of("part"), house.buckets_of("partsupp"), house.buckets_of("supplier"), house.buckets_of("orders")) == (16, 16, 8, house.buckets)


def test_only_heavy_orders_are_broadcast(spark):
    from localfirst.workloads import techniques

    r = tpch.Run(spark, MIDDLE)
    heavy = layout.find_heavy_keys(r.t("lineitem", "l_custkey"), "l_custkey", 0.0012)
    some = layout.of_heavy_keys(r.t("orders", "o_orderkey", "o_custkey"), "o_custkey", heavy, "l_custkey").count()
    assert 0 < some < 0.2 * r.t("orders").count()
    assert techniques.layout_overflow(spark, MIDDLE).agg(F.sum("n")).first()[0] == 60_000
