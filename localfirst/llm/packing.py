"""Packing of documents into fixed-length training sequences: first-fit decreasing in randomised groups.

A document's ids are cut into full pieces and a remainder. A full piece fills a sequence of its own and is placed where it
is cut. Remainders, one a document at most, meet in groups of about ``docs_per_group`` random documents; each group is
packed on its own, largest piece first into the first sequence with room, found by descending a tournament tree of the
free space. A group holds remainders only, so neither memory nor the longest task grows with the input or its documents.

``pack`` tells where each piece lies, with its ids if asked for; ``sequences`` gives the packed sequences themselves.

Defined cases: null text is empty and has the closing id alone; a null doc_id stays null; repeated rows are packed
each; an empty table gives no rows; columns other than doc_id and text are not read.
"""

from __future__ import annotations

import math
import zlib

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import by_key, materialize, record_batches, ship_package, tidy
from localfirst.llm.tokens import encoder, vocabulary_path

SEQUENCE = 2048
CLOSING_ID = 1
PADDING_ID = 0
_N = pa.int64()
_CUT = {"doc_id": _N, "start": _N, "length": _N, "ids_crc32": _N, "doc_tokens": _N, "row": _N, "sequence_id": _N, "ids": pa.binary()}
_CUT_DDL = "doc_id BIGINT, start BIGINT, length BIGINT, ids_crc32 BIGINT, doc_tokens BIGINT, row BIGINT, sequence_id BIGINT, ids BINARY"
_PACKED = {"doc_id": _N, "start": _N, "length": _N, "ids_crc32": _N, "doc_tokens": _N, "sequence_id": _N, "offset": _N, "row": _N}
_PACKED_DDL = "doc_id BIGINT, start BIGINT, length BIGINT, ids_crc32 BIGINT, doc_tokens BIGINT, sequence_id BIGINT, offset BIGINT, row BIGINT"
_FULL = 1 << 62  # numbers of the sequences that one full piece fills; those of groups lie below


class FreeSpace:
    """A tournament tree over sequences: each node holds the most free space below it."""

    def __init__(self, sequences: int, capacity: int):
        self.leaves = 1 << max(0, sequences - 1).bit_length()
        self.most = [capacity] * (2 * self.leaves)

    def place(self, size: int) -> tuple[int, int]:
        """The first sequence with room for ``size``, and the free space that it had."""
        most, at = self.most, 1
        if most[1] < size:
            raise ValueError("no sequence has room")
        while at < self.leaves:
            at *= 2
            if most[at] < size:
                at += 1
        had = most[at]
        most[at] = had - size
        leaf = at - self.leaves
        at //= 2
        while at:
            now = max(most[2 * at], most[2 * at + 1])
            if most[at] == now:
                break
            most[at] = now
            at //= 2
        return leaf, had


def first_fit_decreasing(sizes: list[int], capacity: int) -> list[tuple[int, int]]:
    """Per size its sequence and its offset there."""
    tree, out = FreeSpace(len(sizes), capacity), [(0, 0)] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        leaf, had = tree.place(sizes[i])
        out[i] = (leaf, capacity - had)
    return out


def pieces(docs: DataFrame, path: str | None = None, sequence: int = SEQUENCE, with_ids: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens, row (a number that tells repeated rows apart), sequence_id (of full
    pieces, null for remainders), ids (little-endian unsigned 32-bit, null unless asked for)."""
    ship_package(docs.sparkSession)
    path = path or vocabulary_path()

    def read(batches):
        from pyspark import TaskContext

        own, closing, task = encoder(path), CLOSING_ID.to_bytes(4, "little"), TaskContext.get().partitionId()
        row, filled = task << 33, _FULL + (task << 36)
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                ids = own.id_bytes(text.as_py() or "") + closing
                n = len(ids) // 4
                for start in range(0, n, sequence):
                    part = ids[4 * start : 4 * (start + sequence)]
                    full = len(part) == 4 * sequence
                    yield doc, start, len(part) // 4, zlib.crc32(part), n, row, filled if full else None, part if with_ids else None
                    filled += full
                row += 1

    def run(batches):
        yield from record_batches(read(batches), _CUT)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("tokens", run), _CUT_DDL)


def pack(docs: DataFrame, path: str | None = None, sequence: int = SEQUENCE, docs_per_group: int = 8192, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, and ids if asked for."""
    cut = materialize(pieces(docs, path, sequence, with_ids), "pieces")
    rest = cut.where("sequence_id IS NULL")
    groups = max(1, math.ceil(rest.count() / docs_per_group))
    dealt = rest.select(F.pmod(F.xxhash64("doc_id", "doc_tokens", "row"), F.lit(groups)).alias("grp"), "doc_id", "row", "doc_tokens", "start", "length", "ids_crc32")
    dealt = dealt.repartition("grp").sortWithinPartitions("grp", "doc_id", "row")

    def fill(batches):
        def placed():
            for (grp,), rows in by_key(batches, 1):
                where = first_fit_decreasing([r[4] for r in rows], sequence)
                for (doc, row, tokens, start, length, crc), (s, offset) in zip(rows, where, strict=True):
                    yield doc, start, length, crc, tokens, (grp << 32) + s, offset, row

        yield from record_batches(placed(), _PACKED)

    full = cut.where("sequence_id IS NOT NULL").withColumn("offset", F.lit(0).cast("long"))
    placed = dealt.mapInArrow(tidy("tokens", fill), _PACKED_DDL)
    if with_ids:  # ids don't pass through the groups: a remainder finds its own by its row
        return full.select(*_PACKED, "ids").unionByName(placed.join(rest.select("row", "ids"), "row").select(*_PACKED, "ids")).drop("row")
    return full.select(*_PACKED).unionByName(placed).drop("row")


def sequences(docs: DataFrame, path: str | None = None, sequence: int = SEQUENCE, docs_per_group: int = 8192) -> DataFrame:
    """The training sequences: sequence_id, ids (``sequence`` of them, padded with PADDING_ID), n_tokens (without padding), parts
    (doc_id, start, length, offset of each piece, in order)."""
    packed = pack(docs, path, sequence, docs_per_group, with_ids=True)
    # a sequence holds ``sequence`` ids at most, so its group is bounded
    one = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "doc_id", "start", "length", "ids"))).alias("p"), F.sum("length").alias("n_tokens"))
    padding = F.expr(f"repeat('{PADDING_ID.to_bytes(4, 'little').hex()}', CAST({sequence} - n_tokens AS INT))")
    ids = F.unhex(F.concat(F.array_join(F.transform("p.ids", F.hex), ""), padding))
    parts = F.transform("p", lambda x: F.struct(x["doc_id"].alias("doc_id"), x["start"].alias("start"), x["length"].alias("length"), x["offset"].alias("offset")))
    return one.select("sequence_id", ids.alias("ids"), "n_tokens", parts.alias("parts"))
