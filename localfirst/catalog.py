"""Where each table lies and how it was distributed."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class LayoutEntry:
    """``key``: the distribution column (None: not distributed); ``carried``: the ancestor's key that the table itself lacks, with
    the column that determines it."""

    table: str
    layout: str
    relation: str  # catalog table, or path for undistributed ones
    key: str | None = None
    buckets: int = 0
    cluster_by: tuple[str, ...] = ()
    carried: tuple[str, str] | None = None  # (determining column, carried column)
    seconds: float = 0.0
    fmt: str = "parquet"
    path: str = ""  # where a distributed table's files lie
    phases: tuple[tuple[str, float], ...] = ()  # seconds of each step of the load

    def read(self, spark: SparkSession) -> DataFrame:
        return spark.table(self.relation) if self.buckets else spark.read.parquet(self.relation)


@dataclass
class LayoutCatalog:
    entries: dict[tuple[str, str], LayoutEntry] = field(default_factory=dict)

    def add(self, entry: LayoutEntry) -> LayoutEntry:
        self.entries[entry.layout, entry.table] = entry
        return entry

    def get(self, layout: str, table: str) -> LayoutEntry:
        return self.entries[layout, table]

    def co_partitioned(self, a: LayoutEntry, b: LayoutEntry) -> bool:
        """Same bucket count on each one's key: an equality of the keys joins them without an exchange."""
        return bool(a.buckets) and a.buckets == b.buckets


class Stopwatch:
    def __enter__(self):
        self.began = time.perf_counter()
        return self

    def __exit__(self, *_):
        self.seconds = time.perf_counter() - self.began
