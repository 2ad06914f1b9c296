"""The extension surface: scalar, aggregate and table functions, and a Python data source for one local fragment."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from localfirst.catalog import LayoutEntry


def register_scalar(spark: SparkSession, name: str, fn, returns: str) -> None:
    """A row-wise Python function for SQL: an extension point, not for hot paths."""
    spark.udf.register(name, fn, returns)


def register_vectorised(spark: SparkSession, name: str, fn, returns: str) -> None:
    """``fn`` maps Arrow-backed series to a series."""
    spark.udf.register(name, F.pandas_udf(fn, returns))


def register_agg(spark: SparkSession, name: str, fn, returns: str):
    """A grouped aggregate over series. It has no partials, so pre-join aggregation can't take it."""
    from pyspark.sql.pandas.functions import PandasUDFType

    made = F.pandas_udf(fn, returns, PandasUDFType.GROUPED_AGG)
    spark.udf.register(name, made)
    return made


def register_sql(spark: SparkSession, definition: str) -> None:
    """``name(args) RETURNS type RETURN expression``: inlined by the optimizer."""
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {definition}")


def chunk_report(spark: SparkSession, entry: LayoutEntry) -> DataFrame:
    """Bucket, files, rows and bytes (of file) of a layout table, one row a bucket that has rows."""
    rows = spark.table(entry.relation).select(F.col("_metadata.file_path").alias("f"), F.col("_metadata.file_size").alias("b"))
    files = rows.groupBy("f", "b").agg(F.count("*").alias("rows"))
    bucket = F.regexp_extract("f", r"_(\d{5})\.", 1).cast("int")
    return files.groupBy(bucket.alias("bucket")).agg(F.count("*").alias("files"), F.sum("rows").alias("rows"), F.sum("b").alias("bytes"))


def register_chunks(spark: SparkSession, name: str = "chunk_sizes") -> None:
    """A table function: how many buckets of ``target`` bytes a table of ``total`` bytes is cut into, one row each."""

    class Chunks:
        def eval(self, total: int, target: int):
            n = 1
            while total / n > target:
                n *= 2
            for k in range(n):
                yield k, total // n

    spark.udtf.register(name, F.udtf(Chunks, returnType="bucket INT, bytes BIGINT"))


def register_files(spark: SparkSession, entry: LayoutEntry, name: str = "chunk_files") -> None:
    """A table function over a layout's files: name(first, last) gives bucket, file, rows, bytes of the buckets between."""
    listed = [(b, f, n) for b, files in sorted(bucket_files(entry.path).items()) for f, n in files]

    class Files:
        def eval(self, first: int, last: int):
            import pyarrow.parquet as pq

            for bucket, file, size in listed:
                if first <= bucket <= last:
                    fs, path = _filesystem(file)
                    yield bucket, file, pq.ParquetFile(fs.open_input_file(path)).metadata.num_rows, size

    spark.udtf.register(name, F.udtf(Files, returnType="bucket INT, file STRING, rows BIGINT, bytes BIGINT"))


def _filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else "file://" + uri.removeprefix("file:"))


def bucket_files(folder: str) -> dict[int, list[tuple[str, int]]]:
    """Files of a bucketed table and their bytes by bucket, from their names."""
    from pyarrow import fs

    files, path = _filesystem(folder)
    scheme = folder.partition("://")[0] + "://" if "://" in folder else ""
    out: dict[int, list[tuple[str, int]]] = {}
    for f in files.get_file_info(fs.FileSelector(path)):
        if (m := re.search(r"_(\d{5})\.", f.base_name)) and not f.base_name.startswith((".", "_")):
            out.setdefault(int(m[1]), []).append((scheme + f.path, f.size))
    return out


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Bucket(InputPartition):
    def __init__(self, files: list[str]):
        self.files = files


class LocalFragmentSource(DataSource):
    """The result of one local fragment as one record stream: what a task gets that reads a node's own store.

    Option ``path``: the folder of a bucketed Parquet layout, read with a schema given by the user, one partition a
    bucket, only the columns of the schema. Without a path: ``rows`` and ``partitions`` of keys and squares, to try it."""

    @classmethod
    def name(cls) -> str:
        return "localfragment"

    def schema(self) -> str:
        return "k BIGINT, v BIGINT"

    def reader(self, schema):
        if "path" in self.options:
            return _BucketReader(self.options["path"], schema)
        return _FragmentReader(int(self.options.get("rows", 100)), int(self.options.get("partitions", 4)))


class _BucketReader(DataSourceReader):
    def __init__(self, path: str, schema):
        self.path, self.columns = path, schema.names

    def partitions(self):
        return [_Bucket([f for f, _ in files]) for _, files in sorted(bucket_files(self.path).items())]

    def read(self, partition):
        import pyarrow.parquet as pq

        for file in partition.files:
            fs, path = _filesystem(file)
            for batch in pq.ParquetFile(fs.open_input_file(path)).iter_batches(columns=self.columns):
                yield batch.select(self.columns)


class _FragmentReader(DataSourceReader):
    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        step = -(-self.rows // self.parts)
        return [_Range(a, min(a + step, self.rows)) for a in range(0, self.rows, step)]

    def read(self, partition):
        for k in range(partition.lo, partition.hi):
            yield k, k * k
