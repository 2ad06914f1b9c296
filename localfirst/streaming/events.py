"""Streaming counterparts: windows under a watermark, semijoins with key lists, interval joins, state, incremental loads."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from localfirst.catalog import LayoutEntry
from localfirst.operators import joins, layout, side
from localfirst.schemas import schema


def read_events(spark: SparkSession, folder: str, files_per_trigger: int | None = None) -> DataFrame:
    """Parquet files of ``events`` as they arrive; times become zoned for watermarks."""
    r = spark.readStream.schema(schema("events"))
    r = r.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else r
    return r.parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))


def windowed(df: DataFrame, ts: str, size: str, keys: list[str], aggs: list[Column], delay: str, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Tumbling, sliding (``slide``) or session (``gap``) windows; state is dropped ``delay`` behind the latest time."""
    w = F.session_window(ts, gap) if gap else F.window(ts, size, slide) if slide else F.window(ts, size)
    return df.withWatermark(ts, delay).groupBy(w.alias("w"), *keys).agg(*aggs).select(F.col("w.start").alias("window_start"), F.col("w.end").alias("window_end"), *keys, *[c for c in _names(aggs)])


def _names(aggs: list[Column]) -> list[str]:
    return [a._jc.toString().rpartition(" AS ")[2].strip("`") for a in aggs]


def semijoin(df: DataFrame, fk: str, keys: list) -> DataFrame:
    """A stateless semijoin: the keys were looked up when the query was set up."""
    return df.where(F.col(fk).isin(keys))


def split_semijoin(df: DataFrame, fk: str, dim: DataFrame, pk: str, where: Column | str | None = None, max_keys: int = side.MAX_KEYS) -> DataFrame:
    """A semijoin with all selected keys of ``dim``: by key list, and with more than ``max_keys`` by a stream-static join."""
    keys = joins.key_set(dim, pk, where)
    try:
        return semijoin(df, fk, side.lookup_keys(keys, pk, limit=max_keys))
    except side.TooManyKeys:
        return df.join(keys, df[fk] == keys[pk], "left_semi")


def decorate(df: DataFrame, id_col: str, dict_df: DataFrame, key: str, text: str, as_: str) -> DataFrame:
    return side.decorate(df, id_col, dict_df, key, text, as_, drop_id=False)


def interval_join(l: DataFrame, r: DataFrame, keys: list[tuple[str, str]], l_ts: str, r_ts: str, lo: str, hi: str, delay: str) -> DataFrame:
    """r within [l + lo, l + hi] per key; both watermarks bound the state to the interval."""
    l, r = l.withWatermark(l_ts, delay), r.withWatermark(r_ts, delay)
    cond = (F.col(r_ts) >= F.col(l_ts) + F.expr(f"INTERVAL {lo}")) & (F.col(r_ts) <= F.col(l_ts) + F.expr(f"INTERVAL {hi}"))
    for a, b in keys:
        cond = cond & (F.col(a) == F.col(b))
    return l.join(r, cond)


def dedup(df: DataFrame, keys: list[str], ts: str, delay: str) -> DataFrame:
    return df.withWatermark(ts, delay).dropDuplicatesWithinWatermark(keys)


def stateful_topn(df: DataFrame, key: str, value: str, n: int) -> DataFrame:
    """The n largest values of each key so far, kept as state; emits a key's list whenever it gets rows."""

    def update(k, frames, state):
        held = list(state.get[0]) if state.exists else []
        for f in frames:
            held += f[value].dropna().tolist()
        held = sorted(held, reverse=True)[:n]
        state.update((held,))
        yield pd.DataFrame({key: [k[0]], "top": [held]})

    kind = df.schema[key].dataType.simpleString()
    return df.select(key, value).groupBy(key).applyInPandasWithState(update, f"{key} {kind}, top ARRAY<DOUBLE>", "top ARRAY<DOUBLE>", "update", "NoTimeout")


def append_layout(df: DataFrame, entry: LayoutEntry, parent: DataFrame | None, parent_pk: str | None, ancestor_key: str | None, checkpoint: str) -> StreamingQuery:
    """Each micro-batch is placed by the entry's function, its ancestor key looked up in ``parent``, and appended; a batch
    that is replayed after a failure takes the place of its first try."""
    def one(batch: DataFrame, number: int) -> None:
        layout.append_batch(entry, batch, parent, parent_pk, ancestor_key, number)
        df.sparkSession.catalog.refreshTable(entry.relation)  # the batch runs in a session of its own

    return df.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run(df: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Drain what is there into a memory table and return it."""
    w = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    q = (w.option("checkpointLocation", checkpoint) if checkpoint else w).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def sink(df: DataFrame, path: str, checkpoint: str, mode: str = "append", fmt: str = "parquet") -> StreamingQuery:
    return df.writeStream.format(fmt).option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
