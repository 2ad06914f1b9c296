"""Shared plumbing of the text operators: working folder, materialisation, package shipping."""

from __future__ import annotations

import atexit
import gc
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WHITE = " \t\n\x0b\x0c\r"
WORD_PATTERN = r"[^\x20\x09-\x0D]+"

_LOCAL: dict[str, str] = {}
_SHIPPED: set[str] = set()
_PATHS: dict[str, list[str]] = {}
_TABLES: dict[str, list[str]] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a temporary one only where that is unset, and
    never on a cluster, whose machines don't share it."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        _LOCAL[app] = tempfile.mkdtemp(prefix="localfirst-")
        atexit.register(shutil.rmtree, _LOCAL[app], ignore_errors=True)
    return "file://" + _LOCAL[app]


def fresh_path(spark: SparkSession, tag: str) -> str:
    path = f"{shared_folder(spark)}/localfirst/{tag}-{uuid.uuid4().hex}"
    _PATHS.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def keep_table(spark: SparkSession, name: str) -> None:
    """Note a catalog table of this application for ``clear_workspace``."""
    _TABLES.setdefault(spark.sparkContext.applicationId, []).append(name)


def clear_workspace(spark: SparkSession) -> int:
    """Delete the working files of this application, once no result that reads them is needed. Returns their number."""
    for table in _TABLES.pop(spark.sparkContext.applicationId, []):
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    paths = _PATHS.pop(spark.sparkContext.applicationId, [])
    for p in paths:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    return len(paths)


def materialize(df: DataFrame, tag: str, codec: str | None = None) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back: lineage ends there, lost executors don't matter."""
    path = fresh_path(df.sparkSession, tag)
    df.write.parquet(path, compression=codec)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def ship_package(spark: SparkSession) -> None:
    """Send this package to the Python workers once per application, wherever they run."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = Path(__file__).resolve().parents[1]
    folder = tempfile.mkdtemp(prefix="localfirst-zip-")
    target = os.path.join(folder, f"localfirst_{uuid.uuid4().hex[:8]}.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in root.rglob("*.py"):
            z.write(p, f"{root.name}/{p.relative_to(root)}")
    spark.sparkContext.addPyFile(target)
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    _SHIPPED.add(app)


def text_of(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(WORD_PATTERN)).cast("long")


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def free_prefix(df: DataFrame) -> str:
    """A prefix for working columns that no column of ``df`` begins with."""
    prefix = "__"
    while any(c.lower().startswith(prefix) for c in df.columns):
        prefix += "_"
    return prefix


_CACHES: dict[str, Callable[[], None]] = {}


def worker_cache(owner: str, clear: Callable[[], None]) -> None:
    """Register how to drop a module's cache in a Python worker."""
    _CACHES[owner] = clear


def own_worker(owner: str) -> None:
    """Workers outlive stages: a task begins by dropping what other operators have cached."""
    for name, clear in _CACHES.items():
        if name != owner:
            clear()


def give_back() -> None:
    """Return freed memory to the system, so that idle workers stay small."""
    import ctypes

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except OSError:  # another libc: nothing to trim
        pass


def sliced(batches, rows: int = 2_000):
    """Views of at most ``rows`` rows, so that what a function builds from a batch stays small."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def tidy(owner: str, run: Callable) -> Callable:
    """A batch function that starts and ends as above, over slices of its batches."""

    def wrapped(batches):
        own_worker(owner)
        try:
            yield from run(sliced(batches))
        finally:
            give_back()

    return wrapped


def by_key(batches, keys: int):
    """(key, rows as tuples of the other columns) of batches that are sorted by their first ``keys`` columns."""
    key, held = None, []
    for b in batches:
        rows = zip(*(c.to_pylist() for c in b.columns), strict=True)
        for r in rows:
            if r[:keys] != key:
                if held:
                    yield key, held
                key, held = r[:keys], []
            held.append(r[keys:])
    if held:
        yield key, held


def record_batches(rows, kinds: dict, size: int = 2_000):
    """Record batches of at most ``size`` rows from an iterator of tuples."""
    import pyarrow as pa

    held = []

    def batch():
        columns = list(zip(*held, strict=True)) or [[]] * len(kinds)
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds.values(), strict=True)], list(kinds))

    for r in rows:
        held.append(r)
        if len(held) == size:
            yield batch()
            held = []
    yield batch()


FILTER_BITS = 1 << 26


def by_id_filter(rows: DataFrame, column: str, ids: DataFrame, expected: int) -> DataFrame:
    """``rows`` whose ``column`` may be among the first column of ``ids``: by a bitmap over hashes, broadcast as words of 64 bits.

    At most FILTER_BITS / 64 words whatever the number of ids; with many more ids than bits it only lets more rows pass."""
    bits = 1 << 10
    while bits < min(FILTER_BITS, 16 * expected):
        bits *= 2
    at = lambda c: F.pmod(F.xxhash64(F.lit(5), F.col(c).cast("long")), F.lit(bits))
    words = ids.select(at(ids.columns[0]).alias("h")).groupBy(F.expr("h div 64").alias("__word")).agg(F.bit_or(F.expr("shiftleft(1L, cast(h % 64 AS INT))")).alias("__mask"))
    here = rows.withColumn("__h", at(column)).withColumn("__word", F.expr("__h div 64"))
    return here.join(F.broadcast(words), "__word").where(F.expr("(shiftright(__mask, cast(__h % 64 AS INT)) & 1L) = 1L")).drop("__word", "__h", "__mask")
