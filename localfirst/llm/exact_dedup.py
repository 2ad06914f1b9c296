"""Exact dedup against a persistent digest index.

The index is a table of SHA-256 digests, bucketed and sorted by digest. A batch is reduced to one row per digest,
sort-merge anti-joined with the index and appended, so the index grows by new digests only. The index side of that join is
never shuffled: batches are dealt out by its buckets. While each bucket has one file (one batch so far, or after ``compact``) it isn't sorted again either;
with several files a bucket's rows are sorted by the task that reads them.

The index knows its bucket count (``open`` with another is refused) and the batches that it holds: a batch that is added
again, after a lost executor or driver, replaces its first try and gets the same decisions.

Defined cases: null text counts as empty; a null doc_id is lowest (a group of nulls only keeps null); rows that repeat
doc_id and text are one document listed more than once, so they carry the same decision (``drop_copies`` keeps one of
them); other columns, whatever their names, are not read; an empty batch leaves the index as it is.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from localfirst.llm.common import free_prefix, fresh_path, keep_table, materialize, text_of

INDEX_SCHEMA = "digest BINARY, keep_id BIGINT, group_size BIGINT, batch BIGINT, part BIGINT"
COMPACTED = -1  # the part of rows that were rewritten together; other parts are named after their batch
HOT_SHARE = 1024  # a digest with more than 1/1024 of a batch (or one partition's share) is hot


def digests(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.unhex(F.sha2(text_of().cast("binary"), 256)).alias("digest"))


def _files(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def _generations(spark: SparkSession, path: str) -> list[int]:
    fs, at = _files(spark, path)
    if not fs.exists(at):
        return []
    names = [s.getPath().getName() for s in fs.listStatus(at)]
    return sorted(int(n[11:-5]) for n in names if n.startswith("generation-") and n.endswith(".json"))


@dataclass
class DigestIndex:
    """``path`` outlives the session. A generation is a folder of files and a note, written last, with its bucket count."""

    spark: SparkSession
    table: str
    path: str
    buckets: int
    generation: int

    @classmethod
    def create(cls, spark: SparkSession, path: str | None = None, buckets: int = 16) -> DigestIndex:
        path = path or fresh_path(spark, "digest-index")
        if _generations(spark, path):
            raise ValueError(f"{path} holds an index already")
        fs, at = _files(spark, f"{path}/0")
        fs.mkdirs(at)
        cls._note(spark, path, 0, buckets)
        return cls.open(spark, path)

    @classmethod
    def open(cls, spark: SparkSession, path: str, buckets: int | None = None) -> DigestIndex:
        known = _generations(spark, path)
        if not known:
            raise ValueError(f"{path} holds no index")
        held = spark.read.text(f"{path}/generation-{known[-1]:06d}.json").first()[0]
        has = json.loads(held)["buckets"]
        if buckets is not None and buckets != has:
            raise ValueError(f"the index has {has} buckets, not {buckets}: digests would be looked for in other ones")
        own = spark.newSession()
        # a batch is dealt out by the index's buckets: into more partitions, the index would be dealt out as well
        own.conf.set("spark.sql.shuffle.partitions", str(has))
        own.conf.set("spark.sql.sources.partitionOverwriteMode", "dynamic")
        own.conf.set("spark.sql.legacy.bucketedTableScan.outputOrdering", "true")
        table = f"digest_index_{uuid.uuid4().hex}"
        own.sql(f"CREATE TABLE {table} ({INDEX_SCHEMA}) USING parquet PARTITIONED BY (part) CLUSTERED BY (digest) SORTED BY (digest) INTO {has} BUCKETS LOCATION '{path}/{known[-1]}'")
        own.sql(f"MSCK REPAIR TABLE {table}")
        keep_table(spark, table)
        return cls(own, table, path, has, known[-1])

    @staticmethod
    def _note(spark: SparkSession, path: str, generation: int, buckets: int) -> None:
        fs, at = _files(spark, f"{path}/generation-{generation:06d}.json")
        out = fs.create(at, False)
        out.write(json.dumps({"buckets": buckets}).encode())
        out.close()

    def read(self) -> DataFrame:
        return self.spark.table(self.table)

    def append(self, rows: DataFrame) -> None:
        """``rows`` with a part: a part that is there already is replaced."""
        rows = rows.select("digest", "keep_id", "group_size", "batch", "part")
        rows.repartition(self.buckets, "digest").write.mode("overwrite").insertInto(self.table)
        self.spark.catalog.refreshTable(self.table)

    def news(self, seen: DataFrame, batch: int) -> DataFrame:
        """One row per digest of ``seen`` (doc_id, digest) that no other batch has; the largest doc_id of each stays."""
        groups = seen.groupBy("digest").agg(F.max("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
        others = self.read().where(F.col("part") != batch).select("digest")
        return groups.hint("merge").join(others, "digest", "left_anti").withColumns({"batch": F.lit(batch).cast("long"), "part": F.lit(batch).cast("long")})

    def add_batch(self, path: str, batch: int) -> None:
        """``path``: Parquet of doc_id, digest."""
        if batch < 0:
            raise ValueError("batches are numbered from 0")
        self.append(self.news(self.spark.read.schema(_SEEN).parquet(path), batch))

    def compact(self) -> DigestIndex:
        """The index in a new generation, one sorted file a bucket; the old one's files stay until they are no longer read."""
        fresh = self.generation + 1
        name = f"digest_index_{uuid.uuid4().hex}"
        # by its files, not as a table: Spark drops a repartition of what it takes to lie in these buckets already
        rows = self.spark.read.schema(INDEX_SCHEMA).parquet(f"{self.path}/{self.generation}")
        rows = rows.withColumn("part", F.lit(COMPACTED).cast("long")).repartition(self.buckets, "digest")
        rows.write.option("path", f"{self.path}/{fresh}").partitionBy("part").bucketBy(self.buckets, "digest").sortBy("digest").saveAsTable(name)
        self.spark.sql(f"DROP TABLE {name}")
        self._note(self.spark, self.path, fresh, self.buckets)
        return self.open(self.spark, self.path)


def bucket_count(rows: int, rows_per_bucket: int = 8_000_000) -> int:
    """A power of two, so that a later index can halve or double its buckets."""
    n = 8
    while n * rows_per_bucket < rows:
        n *= 2
    return n


_SEEN = "doc_id BIGINT, digest BINARY"


def _write_digests(docs: DataFrame) -> str:
    path = fresh_path(docs.sparkSession, "digests")
    digests(docs).write.parquet(path)
    return path


def dedup_batch(docs: DataFrame, index: DigestIndex, batch: int = 0) -> DataFrame:
    """Add ``docs`` to the index; one row per document: doc_id, keep_id, group_size, kept, text_sha256.

    ``group_size`` counts the batch that brought the digest in. A document whose digest an earlier batch holds is
    not kept. Hot digests (no more than shares of a batch) meet their group by broadcast, all others by sort-merge join.
    """
    return _decide(_write_digests(docs), index, batch)


def _decide(path: str, index: DigestIndex, batch: int) -> DataFrame:
    index.add_batch(path, batch)
    seen = index.spark.read.schema(_SEEN).parquet(path)
    groups = index.read().select("digest", "keep_id", "group_size", "batch")
    shares = max(HOT_SHARE, index.buckets)
    limit = max(10_000, seen.count() // shares)
    hot = groups.where((F.col("batch") == batch) & (F.col("group_size") > limit))  # fewer than ``shares``: together they are no more than the batch
    hot_keys = F.broadcast(hot.select("digest"))
    few = seen.join(F.broadcast(hot), "digest", "inner")
    many = seen.join(hot_keys, "digest", "left_anti").hint("merge").join(groups, "digest", "inner")
    kept = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("batch") == batch)
    return few.unionByName(many).select("doc_id", "keep_id", "group_size", kept.alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def dedup(docs: DataFrame) -> DataFrame:
    """One batch against a new index."""
    path = _write_digests(docs)
    rows = docs.sparkSession.read.schema(_SEEN).parquet(path).count()
    return _decide(path, DigestIndex.create(docs.sparkSession, buckets=bucket_count(rows)), 0)


def drop_copies(docs: DataFrame, index: DigestIndex | None = None, batch: int = 0) -> DataFrame:
    """``docs`` with one row of each text: of the largest doc_id, and one of the rows that repeat that doc_id (which one isn't
    defined where their other columns differ). With an index also without texts of earlier batches."""
    found = dedup(docs) if index is None else dedup_batch(docs, index, batch)
    p = free_prefix(docs)
    stay = materialize(found.where("kept").select(F.col("doc_id").alias(f"{p}d"), F.unhex("text_sha256").alias(f"{p}k")).distinct(), "stay")
    rows = docs.withColumn(f"{p}digest", F.unhex(F.sha2(text_of().cast("binary"), 256)))
    rows = rows.join(stay, F.col("doc_id").cast("long").eqNullSafe(F.col(f"{p}d")) & (F.col(f"{p}digest") == F.col(f"{p}k")))
    return rows.dropDuplicates([f"{p}d", f"{p}k"]).select(*docs.columns)
