"""Hash and referential layouts as bucketed tables, with the checks that the rewrites rely on."""

from __future__ import annotations

import uuid
from dataclasses import dataclass, replace
from datetime import datetime
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from localfirst.catalog import LayoutCatalog, LayoutEntry, Stopwatch
from localfirst.operators.sizes import estimated_bytes
from localfirst.schemas import Edge
from localfirst.session import fresh_path, refresh_everywhere

GIB = 1 << 30


def plan_buckets(total_bytes: float, target: float = 3.5 * GIB, least: int = 8, most: int = 1 << 16) -> int:
    """A power of two, so that tables of one family can be coalesced to each other's count; each bucket is a chunk of at most ``target``."""
    n = least
    while n < most and total_bytes / n > target:
        n *= 2
    return n


def write_bucketed(df: DataFrame, key: str, buckets: int, cluster_by: tuple[str, ...], table: str, layout: str, carried=None, fmt: str = "parquet", statistics: tuple[str, ...] = (), before: tuple[tuple[str, float], ...] = (), month: tuple[str, str] | None = None) -> LayoutEntry:
    """``statistics``: columns whose distinct counts and ranges are collected behind the load, for the planner's rules.

    ``month``: (date column, name): buckets are cut into one folder a month, so that date predicates skip folders."""
    spark, name = df.sparkSession, f"{layout}_{table}_{uuid.uuid4().hex[:12]}"
    path = fresh_path(spark, name)
    with Stopwatch() as watch:
        # one file a bucket: the rows of a bucket meet in one task, sorted
        rows = df.withColumn(key, F.col(key).cast("bigint")).repartition(buckets, key)
        if month:
            rows = rows.withColumn(month[1], F.date_format(month[0], "yyyy-MM"))
        out = rows.write.format(fmt).option("path", path).bucketBy(buckets, key).sortBy(*(cluster_by or (key,)))
        (out.partitionBy(month[1]) if month else out).saveAsTable(name)
    phases = (*before, ("distribute and sort", watch.seconds))
    entry = LayoutEntry(table, layout, name, key, buckets, cluster_by or (key,), carried, sum(s for _, s in phases), fmt, path, phases)
    if not statistics:
        return entry
    with Stopwatch() as watch:
        analyze(entry, spark, list(statistics))
    phases = (*phases, ("statistics", watch.seconds))
    return replace(entry, phases=phases, seconds=sum(s for _, s in phases))


def hash_partition(df: DataFrame, key: str, buckets: int, cluster_by: tuple[str, ...] = (), table: str = "t", layout: str = "pk") -> LayoutEntry:
    """Distribute by an own attribute. Keys are cast to bigint: int and bigint hash differently."""
    return write_bucketed(df, key, buckets, cluster_by, table, layout)


def carry(child: DataFrame, parent: DataFrame, child_fk: str, parent_pk: str, ancestor_key: str, as_: str) -> DataFrame:
    """The child with its parent's ``ancestor_key``. Children without a parent are refused by ``verify_carry``, not lost here."""
    lookup = parent.select(F.col(parent_pk).alias("__pk"), F.col(ancestor_key).alias(as_))
    return child.join(lookup, F.col(child_fk) == F.col("__pk"), "left").drop("__pk")


def referential_partition(child: DataFrame, parent: DataFrame, child_fk: str, parent_pk: str, ancestor_key: str, as_: str, buckets: int, cluster_by: tuple[str, ...], table: str, fmt: str = "parquet", statistics: tuple[str, ...] = ()) -> LayoutEntry:
    """Place a child by an ancestor's key that it doesn't contain."""
    with Stopwatch() as watch:
        verify_fd(parent, parent_pk, ancestor_key)
    rows = carry(child, parent, child_fk, parent_pk, ancestor_key, as_)
    entry = write_bucketed(rows, as_, buckets, cluster_by, table, "ref", (child_fk, as_), fmt, statistics, (("check the dependency", watch.seconds),))
    with Stopwatch() as watch:
        verify_carry(entry.read(child.sparkSession), as_, table)
    phases = (*entry.phases, ("check for orphans", watch.seconds))
    return replace(entry, phases=phases, seconds=sum(s for _, s in phases))


def referential_chain(tables: dict[str, DataFrame], edges: list[Edge], root_key: str, buckets: int, cluster_by: dict[str, tuple[str, ...]] | None = None) -> dict[str, LayoutEntry]:
    """A chain of any depth. ``edges`` run from the root's child downwards; every table ends up on the root's key."""
    root = edges[0].parent
    out = {root: write_bucketed(tables[root], root_key, buckets, (cluster_by or {}).get(root, ()), root, "ref")}
    placed, held = {root: root_key}, {root: tables[root]}
    for e in edges:
        up = placed[e.parent]
        if e.key == up:  # the child's own column is the root key
            placed[e.child], held[e.child] = e.column, tables[e.child]
            out[e.child] = write_bucketed(tables[e.child], e.column, buckets, (cluster_by or {}).get(e.child, ()), e.child, "ref")
            continue
        verify_fd(held[e.parent], e.key, up)
        name = f"{e.child}_{root_key}"
        rows = carry(tables[e.child], held[e.parent], e.column, e.key, up, name)
        out[e.child] = write_bucketed(rows, name, buckets, (cluster_by or {}).get(e.child, ()), e.child, "ref", carried=(e.column, name))
        held[e.child] = out[e.child].read(tables[e.child].sparkSession)
        verify_carry(held[e.child], name, e.child)
        placed[e.child] = name
    return out


def append_batch(entry: LayoutEntry, batch: DataFrame, parent: DataFrame | None = None, parent_pk: str | None = None, ancestor_key: str | None = None, batch_id: int | None = None) -> None:
    """Add a batch to a layout; a referential entry looks its ancestor key up in ``parent`` (stream-static in streaming).

    With ``batch_id`` a replay replaces what an earlier try of that batch left: its files are named after it. The batch
    is written aside and its files are moved in, so a reader may see a part of them for a moment."""
    rows = batch
    if entry.carried and entry.carried[1] not in batch.columns:
        rows = carry(batch, parent, entry.carried[0], parent_pk, ancestor_key, entry.carried[1])
        verify_carry(rows, entry.carried[1], entry.table)
    spark = batch.sparkSession
    names = spark.table(entry.relation).columns
    rows = rows.withColumn(entry.key, F.col(entry.key).cast("bigint")).repartition(entry.buckets, entry.key).select(*names)
    if batch_id is None:
        rows.write.mode("append").format(entry.fmt).bucketBy(entry.buckets, entry.key).sortBy(*entry.cluster_by).saveAsTable(entry.relation)
    else:
        aside = f"{entry.relation}_batch_{uuid.uuid4().hex[:8]}"
        staged = fresh_path(spark, aside)
        rows.write.format(entry.fmt).option("path", staged).bucketBy(entry.buckets, entry.key).sortBy(*entry.cluster_by).saveAsTable(aside)
        _replace_files(spark, staged, entry.path, f"batch-{batch_id}-")
        spark.sql(f"DROP TABLE {aside}")
    refresh_everywhere(spark, entry.relation)


def _replace_files(spark: SparkSession, staged: str, target: str, prefix: str) -> None:
    """Move the data files of ``staged`` into ``target`` under ``prefix``, in place of those that bear it already."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path
    src, dst = path(staged), path(target)
    fs = dst.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    for s in fs.listStatus(dst):
        if s.getPath().getName().startswith(prefix):
            fs.delete(s.getPath(), False)
    for s in fs.listStatus(src):
        name = s.getPath().getName()
        if name.startswith("part-") and not fs.rename(s.getPath(), path(dst, prefix + name)):
            raise OSError(f"{name} couldn't be moved into {target}")


def month_partition(df: DataFrame, date: str, table: str) -> LayoutEntry:
    """The baseline's partial order: one folder a month."""
    path = fresh_path(df.sparkSession, f"month-{table}")
    with Stopwatch() as watch:
        df.withColumn("month", F.date_format(date, "yyyy-MM")).repartition("month").write.partitionBy("month").parquet(path)
    return LayoutEntry(table, "month", path, seconds=watch.seconds)


def verify_fd(df: DataFrame, left: str, right: str) -> None:
    """Refuse unless ``left`` determines ``right``; rewrites that lean on a broken dependency would lose rows."""
    bad = df.groupBy(left).agg(F.min(right).alias("a"), F.max(right).alias("b")).where("a <> b").limit(1).count()
    if bad:
        raise ValueError(f"{left} doesn't determine {right}")


def verify_carry(df: DataFrame, carried: str, table: str) -> None:
    if df.where(F.col(carried).isNull()).limit(1).count():
        raise ValueError(f"{table}: rows without a parent have no {carried}")


def verify_buckets(entry: LayoutEntry, spark: SparkSession) -> bool:
    """Every row lies in the file of the bucket that its key hashes to."""
    rows = entry.read(spark).select(F.expr(f"pmod(hash({entry.key}), {entry.buckets})").alias("want"), F.regexp_extract(F.input_file_name(), r"_(\d{5})\.c", 1).cast("int").alias("file"))
    return rows.where("want <> file").limit(1).count() == 0


def find_heavy_keys(df: DataFrame, key: str, share: float) -> DataFrame:
    """Keys with at least ``share`` of the rows: at most 1 / share of them. Such keys belong into an overflow table."""
    total = df.count()
    return df.groupBy(key).agg(F.count("*").alias("rows")).where(F.col("rows") >= F.lit(max(2.0, share * total)))


def split_overflow(df: DataFrame, key: str, share: float) -> tuple[DataFrame, DataFrame]:
    """(regular, overflow): joins run locally on the first and by broadcast or shuffle on the second; their union is the answer."""
    heavy = find_heavy_keys(df, key, share).select(key)
    small = F.broadcast(heavy)  # at most 1 / share keys
    return df.join(small, key, "left_anti"), df.join(small, key, "left_semi")


def of_heavy_keys(df: DataFrame, key: str, heavy: DataFrame, heavy_key: str) -> DataFrame:
    """The other side of an overflow join: its rows of the heavy keys alone."""
    keys = heavy.select(F.col(heavy_key).alias("__heavy"))
    return df.join(F.broadcast(keys), F.col(key) == F.col("__heavy"), "left_semi")


def analyze(entry: LayoutEntry, spark: SparkSession, columns: list[str]) -> None:
    """Row count, distinct counts and ranges into Spark's catalog; an append drops them there."""
    spark.sql(f"ANALYZE TABLE {entry.relation} COMPUTE STATISTICS FOR COLUMNS {', '.join(columns)}")


@dataclass(frozen=True)
class Statistics:
    """What the catalog knows of a table: nothing is read to answer."""

    rows: int
    distinct: dict[str, int]
    least: dict[str, str]
    most: dict[str, str]

    def share(self, column: str, first: str, before: str) -> float:
        """The share of rows with a date in [first, before), if dates are spread evenly."""
        day = lambda text: datetime.fromisoformat(text[:10]).toordinal()
        lo, hi = day(self.least[column]), day(self.most[column]) + 1
        return max(0.0, min(day(before), hi) - max(day(first), lo)) / (hi - lo)


def statistics(entry: LayoutEntry, spark: SparkSession) -> Statistics | None:
    if not entry.buckets:
        return None
    state = spark._jsparkSession.sessionState()
    found = state.catalog().getTableMetadata(state.sqlParser().parseTableIdentifier(entry.relation)).stats()
    if found.isEmpty() or found.get().rowCount().isEmpty():
        return None
    distinct, least, most, it = {}, {}, {}, found.get().colStats().iterator()
    while it.hasNext():
        pair = it.next()
        name, c = pair._1(), pair._2()
        for held, value in ((distinct, c.distinctCount()), (least, c.min()), (most, c.max())):
            if value.isDefined():
                held[name] = int(str(value.get())) if held is distinct else str(value.get())
    return Statistics(int(str(found.get().rowCount().get())), distinct, least, most)


def ndv(df: DataFrame, *columns: str, rsd: float = 0.02) -> dict[str, int]:
    """Distinct counts by sketch, one scan for all columns: for relations without statistics."""
    row = df.agg(*[F.approx_count_distinct(c, rsd).alias(c) for c in columns]).first()
    return {c: row[c] for c in columns}


# ---- the layouts of the warehouse

CLUSTER = {"customer": ("c_nationkey",), "orders": ("o_orderdate",), "lineitem": ("l_orderkey",), "part": ("p_partkey",), "partsupp": ("ps_partkey",), "supplier": ("s_nationkey",)}
ROW_CLUSTER = CLUSTER | {"lineitem": ("l_shipdate",)}
PK = {"customer": "c_custkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "part": "p_partkey", "partsupp": "ps_partkey", "supplier": "s_suppkey"}
#: columns whose statistics are collected at load: keys and what the workloads group or filter by
STATISTICS = {
    "customer": ("c_custkey", "c_nationkey"),
    "orders": ("o_orderkey", "o_custkey", "o_orderdate"),
    "lineitem": ("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag", "l_shipdate"),
    "part": ("p_partkey", "p_brand"),
    "partsupp": ("ps_partkey", "ps_suppkey"),
    "supplier": ("s_suppkey", "s_nationkey"),
}


#: date columns whose months cut the tables of the month-ordered baseline, and the columns that name the months
MONTHS = {"orders": ("o_orderdate", "o_month"), "lineitem": ("l_shipdate", "l_month")}


class Warehouse:
    """The layouts of one input folder, built on first use and kept for the application."""

    _all: dict[tuple[str, str], Warehouse] = {}

    def __init__(self, spark: SparkSession, sf_dir: str):
        from localfirst.sources.io import read_flat

        self.spark, self.sf_dir, self.catalog = spark, sf_dir, LayoutCatalog()
        self.flat = lambda t: read_flat(spark, sf_dir, t)
        self.buckets = plan_buckets(self._bytes("lineitem"))

    @classmethod
    def of(cls, spark: SparkSession, sf_dir: str) -> Warehouse:
        key = (spark.sparkContext.applicationId, sf_dir)
        if key not in cls._all:
            cls._all[key] = cls(spark, sf_dir)
        return cls._all[key]

    def _bytes(self, table: str) -> int:
        return estimated_bytes(self.flat(table))

    def buckets_of(self, table: str) -> int:
        """Tables that join locally share a count, set by the largest of them; supplier has its own."""
        family = {"part": ("part", "partsupp"), "partsupp": ("part", "partsupp"), "supplier": ("supplier",)}.get(table)
        return plan_buckets(max(self._bytes(t) for t in family)) if family else self.buckets

    def entry(self, layout: str, table: str, backend: str = "column", months: bool = False) -> LayoutEntry:
        """``layout``: ref, pk or flat; the row backend has its own copies, clustered for it; ``months`` cuts dated tables by month."""
        name = (layout if backend == "column" else f"{layout}-row") + "-months" * (months and table in MONTHS)
        if (name, table) in self.catalog.entries:
            return self.catalog.get(name, table)
        if layout == "flat" and table != "partsupp" or table in ("region", "nation"):
            return self.catalog.add(LayoutEntry(table, name, f"{self.sf_dir}/{table}.parquet"))
        df = self.flat(table)
        if layout == "flat":
            path = fresh_path(self.spark, "flat-partsupp")
            df.write.parquet(path)
            return self.catalog.add(LayoutEntry(table, name, path))
        cluster, fmt = (CLUSTER[table], "parquet") if backend == "column" else (ROW_CLUSTER[table], "csv")
        key = "o_custkey" if layout == "ref" and table == "orders" else PK[table]
        if layout == "ref" and table == "lineitem":
            made = referential_partition(df, self.flat("orders"), "l_orderkey", "o_orderkey", "o_custkey", "l_custkey", self.buckets, cluster, table, fmt, STATISTICS[table])
        else:
            made = write_bucketed(df, key, self.buckets_of(table), cluster, table, layout, None, fmt, STATISTICS[table], month=MONTHS.get(table) if months else None)
        return self.catalog.add(replace(made, layout=name))

    def build(self, layout: str) -> list[LayoutEntry]:
        return [self.entry(layout, t) for t in ("region", "nation", *PK)]


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
