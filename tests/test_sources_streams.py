"""Sources, sinks, extension surface and streams."""

import pandas as pd
import pytest
from folders import SMALL
from pyspark.sql import functions as F

from localfirst.functions import udf
from localfirst.operators import layout
from localfirst.sources import io
from localfirst.streaming import events as ev


@pytest.mark.parametrize("fmt", ["csv", "json", "orc", "parquet"])
def test_round_trip(spark, tmp_path, fmt):
    o = io.read_flat(spark, SMALL, "orders")
    io.write(o, fmt, str(tmp_path / fmt))
    back = io.bulk_load(spark, str(tmp_path / fmt), "orders", fmt)
    assert back.count() == 1500 and back.exceptAll(o).count() == 0


def test_malformed_record_fails_the_load(spark, tmp_path):
    (tmp_path / "x.csv").write_text("1,a\nno,b\n")
    with pytest.raises(Exception, match="(?i)malformed"):
        io.bulk_load(spark, str(tmp_path / "x.csv"), "region").collect()


def test_noop_sink_and_generic_read(spark, tmp_path):
    io.write(spark.range(3), "noop", None, mode="overwrite")
    (tmp_path / "t.txt").write_text("a\nb\n")
    assert io.read(spark, "text", str(tmp_path / "t.txt")).count() == 2


def test_functions(spark):
    udf.register_scalar(spark, "plus_one", lambda x: x + 1, "long")
    udf.register_sql(spark, "twice(x BIGINT) RETURNS BIGINT RETURN x * 2")

    def total(v: pd.Series) -> float:
        return float(v.sum())

    udf.register_agg(spark, "total", total, "double")
    assert tuple(spark.sql("SELECT plus_one(1L), twice(4L)").first()) == (2, 8)
    assert spark.sql("SELECT total(CAST(id AS DOUBLE)) FROM range(5)").first()[0] == 10.0
    udf.register_chunks(spark)
    assert spark.sql("SELECT * FROM chunk_sizes(100, 30)").count() == 4


def test_data_source(spark):
    spark.dataSource.register(udf.LocalFragmentSource)
    df = spark.read.format("localfragment").option("rows", 10).option("partitions", 3).load()
    assert df.agg(F.sum("v")).first()[0] == sum(k * k for k in range(10))


def stream(spark, tmp_path, name, parts):
    folder = tmp_path / name
    folder.mkdir()
    for k, rows in enumerate(parts):
        spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.parquet(str(folder / f"p{k}"))
    import shutil

    for k in range(len(parts)):
        for f in (folder / f"p{k}").glob("*.parquet"):
            f.rename(folder / f"{k}-{f.name}")
        shutil.rmtree(folder / f"p{k}")
    return str(folder)


def test_late_rows_are_dropped_behind_the_watermark(spark, tmp_path):
    row = lambda i, t: (i, f"2024-01-01 {t}", 1, "view", 1.0, "{}")
    folder = stream(spark, tmp_path, "late", [[row(1, "10:10:00"), row(2, "12:30:00")], [row(3, "14:30:00")], [row(4, "10:20:00")], [row(5, "18:00:00")]])
    e = ev.read_events(spark, folder, files_per_trigger=1)
    out = ev.run(ev.windowed(e, "ts", "1 hour", [], [F.count("*").alias("n")], "1 hour"), "late", "append", str(tmp_path / "cp"))
    got = {r.window_start.hour: r.n for r in out.collect()}
    assert got[10] == 1 and got[12] == 1


def test_sessions_and_sliding_windows(spark, tmp_path):
    row = lambda i, t: (i, f"2024-01-01 {t}", 1, "view", 1.0, "{}")
    folder = stream(spark, tmp_path, "win", [[row(1, "10:00:00"), row(2, "10:05:00"), row(3, "11:00:00")]])
    s = ev.run(ev.windowed(ev.read_events(spark, folder), "ts", "", ["user_id"], [F.count("*").alias("n")], "1 hour", gap="10 minutes"), "sess", "complete")
    assert sorted(r.n for r in s.collect()) == [1, 2]
    w = ev.run(ev.windowed(ev.read_events(spark, folder), "ts", "1 hour", [], [F.count("*").alias("n")], "1 hour", slide="30 minutes"), "slide", "complete")
    assert w.agg(F.sum("n")).first()[0] == 6


def test_incremental_referential_load(spark, tmp_path):
    parent = spark.createDataFrame([(i, i % 3) for i in range(10)], "pk long, up long")
    entry = layout.referential_partition(spark.createDataFrame([(0,)], "fk long"), parent, "fk", "pk", "up", "c", 4, ("fk",), "s")
    spark.createDataFrame([(i,) for i in range(1, 10)], "fk long").write.parquet(str(tmp_path / "in"))
    q = ev.append_layout(spark.readStream.schema("fk long").parquet(str(tmp_path / "in")), entry, parent, "pk", "up", str(tmp_path / "cp"))
    q.awaitTermination()
    assert entry.read(spark).count() == 10 and layout.verify_buckets(entry, spark)


def test_file_sink(spark, tmp_path):
    spark.range(5).write.parquet(str(tmp_path / "in"))
    ev.sink(spark.readStream.schema("id long").parquet(str(tmp_path / "in")), str(tmp_path / "out"), str(tmp_path / "cp")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 5


def test_fragment_stream_reads_a_layout_by_bucket(spark):
    """The data source and the file function over a layout's own files."""
    from folders import SMALL

    house = layout.Warehouse.of(spark, SMALL)
    entry = house.entry("ref", "orders")
    spark.dataSource.register(udf.LocalFragmentSource)
    df = spark.read.format("localfragment").schema("o_orderkey BIGINT, o_custkey BIGINT").option("path", entry.path).load()
    assert sorted(df.collect()) == sorted(house.flat("orders").select("o_orderkey", "o_custkey").collect())
    per = df.select(F.spark_partition_id().alias("p"), F.expr(f"pmod(hash(o_custkey), {entry.buckets})").alias("b")).distinct()
    assert per.count() == entry.buckets
    udf.register_files(spark, entry)
    assert spark.sql(f"SELECT sum(rows) FROM chunk_files(0, {entry.buckets})").first()[0] == 1500


def test_replayed_micro_batch(spark, tmp_path):
    """A batch that a restarted query runs again isn't in the table twice."""
    import shutil

    entry = layout.hash_partition(spark.createDataFrame([(0,)], "k long"), "k", 4)
    spark.createDataFrame([(i,) for i in range(1, 6)], "k long").write.parquet(str(tmp_path / "in"))
    for _ in range(2):  # without its checkpoint the query numbers its batches anew
        ev.append_layout(spark.readStream.schema("k long").parquet(str(tmp_path / "in")), entry, None, None, None, str(tmp_path / "cp")).awaitTermination()
        shutil.rmtree(tmp_path / "cp")
    assert sorted(r.k for r in entry.read(spark).collect()) == list(range(6))
