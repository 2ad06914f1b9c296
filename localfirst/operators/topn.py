"""Top-N and final ordering folded into stages that exist anyway."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from localfirst.session import fresh_path

SINGLE_ROWS = 100_000


def top_n(df: DataFrame, order: list[Column], n: int, offset: int = 0, fold: bool = True) -> DataFrame:
    """At most n + offset rows leave each task. ``fold`` off: all rows are sorted, written and read again first, as a step of its own."""
    if not fold:
        path = fresh_path(df.sparkSession, "sorted")
        df.orderBy(*order).write.parquet(path)
        df = df.sparkSession.read.schema(df.schema).parquet(path)
    out = df.orderBy(*order)
    return (out.offset(offset) if offset else out).limit(n)


def top_n_per_group(df: DataFrame, keys: list[str], order: list[Column], n: int, ties: bool = False) -> DataFrame:
    """Rank-limited window: each task keeps n rows of a group before any exchange."""
    rank = (F.rank() if ties else F.row_number()).over(Window.partitionBy(*keys).orderBy(*order))
    return df.withColumn("__rank", rank).where(F.col("__rank") <= n).drop("__rank")


def fused_order_by(df: DataFrame, keys: list[Column], at_most: int | None = None) -> DataFrame:
    """A result of at most ``at_most`` rows, by statistics or a proof, is sorted in the task where it ends up, without an
    exchange for the order; a larger one, or one without a bound, is range-partitioned."""
    if at_most is None or at_most > SINGLE_ROWS:
        return df.orderBy(*keys)
    return df.coalesce(1).sortWithinPartitions(*keys)


def final_sort(df: DataFrame, keys: list[Column], single: bool = True, most_rows: int = SINGLE_ROWS) -> DataFrame:
    """A last single-task sort, refused for results beyond ``most_rows``."""
    if not single:
        return df.orderBy(*keys)
    if df.limit(most_rows + 1).count() > most_rows:
        return df.orderBy(*keys)
    return df.coalesce(1).sortWithinPartitions(*keys)
