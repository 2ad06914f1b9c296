"""Line dedup on DataFrame functions only.

Long line keys are hashed to 128 bits, range-partitioned by hash and sorted by document (largest first) and position
within it; a window streams over each hash, the first document keeps its lines and, where enough documents hold the
key, the later ones drop theirs. The result is a compressed bitmap per document, never text: the keep bitmap's
complement, in 64-bit words, of which those without a dropped line are left out, so a document that keeps all has none.
A key with more than 1/1000 of all long lines, or more than a partition's share, would fill one range; there are no more of those than
shares, found by a sample that only steers the routing, and they are counted by partial aggregation instead.

Defined cases: null or empty text is one empty line; a null doc_id ranks below all and counts as one document; rows
that share a doc_id are one document when counting, while each row (doc_id and text) has its own bitmap; repeated
rows get equal results; other columns are not read by the bitmaps and pass through ``drop_repeated_lines``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from localfirst.llm.common import WHITE, free_prefix, materialize, text_of

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
HOT_KEYS = 1000
KEY = ["h1", "h2"]


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(WHITE)), UPPER, LOWER)


def occurrences(docs: DataFrame, min_chars: int = 40) -> DataFrame:
    """One row per long line: h1, h2, doc_id, text_key, pos."""
    lines = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text_of()).alias("text_key"), F.posexplode(F.split(text_of(), "\n", -1)).alias("pos", "line"))
    keyed = lines.where(F.length("line") >= min_chars).select("doc_id", "text_key", "pos", line_key(F.col("line")).alias("k")).where(F.length("k") >= min_chars)
    return keyed.select(F.xxhash64("k").alias("h1"), F.xxhash64(F.lit(1), F.col("k")).alias("h2"), "doc_id", "text_key", "pos")


def hot_keys(occ: DataFrame, rows: int, shares: int = HOT_KEYS) -> DataFrame:
    """Keys that seem to hold over 1 / ``shares`` of the rows; at most 2 * shares. Routing only: no result depends on it."""
    share = min(1.0, 400 * shares / max(rows, 1))
    least = max(4096, rows // shares) * share
    return occ.sample(share, seed=7).groupBy(*KEY).agg(F.count("*").alias("n")).where(F.col("n") >= max(least, 8)).orderBy(F.desc("n"), *KEY).limit(2 * shares).select(*KEY)


def dropped_lines(occ: DataFrame, min_docs: int = 5) -> DataFrame:
    """doc_id, text_key, pos of every line that goes."""
    rows = occ.count()
    partitions = int(occ.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    hot = materialize(hot_keys(occ, rows, max(HOT_KEYS, partitions)).coalesce(1), "line-hot")  # a key larger than a partition is hot

    cold = occ.join(F.broadcast(hot), KEY, "left_anti").repartitionByRange(partitions, *KEY)
    cold = cold.sortWithinPartitions(*KEY, F.col("doc_id").desc_nulls_last(), "pos")  # the windows below find it sorted
    cold = cold.withColumn("rank", F.dense_rank().over(Window.partitionBy(*KEY).orderBy(F.col("doc_id").desc_nulls_last())))
    cold = cold.withColumn("n_docs", F.max("rank").over(Window.partitionBy(*KEY))).where((F.col("rank") > 1) & (F.col("n_docs") >= min_docs))

    often = occ.join(F.broadcast(hot), KEY, "left_semi")
    groups = often.select(*KEY, "doc_id").distinct().groupBy(*KEY).agg(F.count("*").alias("n_docs"), F.max("doc_id").alias("top"))
    often = often.join(F.broadcast(groups), KEY).where((F.col("n_docs") >= min_docs) & ~F.col("doc_id").eqNullSafe(F.col("top")))
    return cold.select("doc_id", "text_key", "pos").unionByName(often.select("doc_id", "text_key", "pos"))


def drop_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """doc_id, text_key, words: map of word number to 64-bit mask of dropped line positions; only documents that lose lines."""
    gone = dropped_lines(materialize(occurrences(docs, min_chars), "line-hashes"), min_docs)
    one = F.expr("shiftleft(1L, pos % 64)")
    words = gone.groupBy("doc_id", "text_key", F.expr("pos div 64").cast("int").alias("w")).agg(F.bit_or(one).alias("mask"))
    return words.groupBy("doc_id", "text_key").agg(F.map_from_entries(F.collect_list(F.struct("w", "mask"))).alias("words"))


def _with_bitmaps(docs: DataFrame, min_chars: int, min_docs: int) -> tuple[DataFrame, str]:
    """``docs`` with their bitmaps, and the name of that column."""
    p = free_prefix(docs)
    maps = drop_bitmaps(docs, min_chars, min_docs).select(F.col("doc_id").alias(f"{p}d"), F.col("text_key").alias(f"{p}k"), F.col("words").alias(f"{p}words"))
    left = docs.withColumn(f"{p}text_key", F.xxhash64(text_of()))
    return left.join(maps, left["doc_id"].cast("long").eqNullSafe(maps[f"{p}d"]) & (left[f"{p}text_key"] == maps[f"{p}k"]), "left"), f"{p}words"


def _kept(words: str) -> Column:
    return F.expr(rf"array_join(filter(split(text, '\n', -1), (x, i) -> coalesce(shiftright({words}[i div 64], i % 64) & 1L, 0L) = 0L), '\n')")


def line_report(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """Per document: doc_id, n_lines, n_dropped, kept_sha256."""
    both, words = _with_bitmaps(docs.select("doc_id", text_of().alias("text")), min_chars, min_docs)
    kept = F.when(F.col(words).isNull(), F.col("text")).otherwise(_kept(words))
    dropped = F.expr(f"aggregate(map_values({words}), 0L, (a, m) -> a + bit_count(m))")
    return both.select(
        "doc_id",
        (F.length("text") - F.length(F.translate("text", "\n", "")) + 1).cast("long").alias("n_lines"),
        F.coalesce(dropped, F.lit(0)).cast("long").alias("n_dropped"),
        F.sha2(kept.cast("binary"), 256).alias("kept_sha256"),
    )


def drop_repeated_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """``docs`` without the dropped lines; ``n_chars``, where there is one, follows the text. Rows never go."""
    both, words = _with_bitmaps(docs, min_chars, min_docs)
    text = F.when(F.col(words).isNull(), F.col("text")).otherwise(_kept(words))
    out = both.withColumn("text", text)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(words).isNull(), F.col("n_chars")).otherwise(F.length("text").cast("long")))
    return out.select(*docs.columns)
