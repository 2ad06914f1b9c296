"""Scans, bulk load and batch sinks. Schemas are declared; nothing is inferred at run time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from localfirst.catalog import LayoutEntry
from localfirst.schemas import DDL, check_schema, derive_partsupp, schema


def read_flat(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """One folder or file per table, no distribution. ``partsupp`` is derived from the lines."""
    if table == "partsupp":
        return derive_partsupp(read_flat(spark, sf_dir, "lineitem"))
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return check_schema(df, table) if table in DDL else df


def read_layout(spark: SparkSession, entry: LayoutEntry) -> DataFrame:
    return entry.read(spark)


def read_months(spark: SparkSession, path: str, first: str, last: str) -> DataFrame:
    """Months ``first`` to ``last`` (yyyy-MM, inclusive) of a month-partitioned table: other folders aren't listed."""
    return spark.read.parquet(path).where(f"month >= '{first}' AND month <= '{last}'").drop("month")


def bulk_load(spark: SparkSession, path: str, table: str, fmt: str = "csv", mode: str = "FAILFAST") -> DataFrame:
    """Delimited or JSON text with the declared schema; a malformed record fails the load unless ``mode`` says else."""
    return spark.read.schema(schema(table)).option("mode", mode).format(fmt).load(path)


def read(spark: SparkSession, fmt: str, path: str, ddl: str | None = None, **options) -> DataFrame:
    r = spark.read.format(fmt).options(**options)
    return (r.schema(ddl) if ddl else r).load(path)


def write(df: DataFrame, fmt: str, path: str | None, mode: str = "errorifexists", partition_by: list[str] | None = None, **options) -> None:
    """Parquet, ORC, CSV, JSON or, for timing, noop."""
    w = df.write.format(fmt).mode(mode).options(**options)
    w = w.partitionBy(*partition_by) if partition_by else w
    w.save(path) if path else w.save()
