"""MinHash near-dedup with odd sketches.

1. Each document's distinct word shingles become 64-bit hashes; a digest of that set, banded MinHash values and an odd
   sketch (the parity bitmap of one-permutation MinHash samples) are written once.
2. Documents with equal sets form a class, found by map-side combined aggregation; only its representative goes on.
3. Representatives that agree on a band share a bucket. A bucket's hub is its member with the most company, so the
   members of a large group mostly share one hub, and (hub, member) rows, not pairs, are what is shuffled.
4. First pass: every member of a hub's block meets the hub. A block beyond ``chunk_bytes`` or ``chunk_rows`` is cut into chunks,
   each with its copy of the hub, so rows and bytes dealt are linear in the members. Members that the hub links are
   settled. A block of one chunk also compares its other members on the spot.
5. Second pass, for larger blocks only: the unsettled members meet the rest of their block. Both are dealt into windows
   of size, in which and next to which alone a pair can be similar enough; a window's members are copied once per chunk
   of unsettled members near it, so settled members never meet each other.
6. Links (a spanning forest of each block) give components by star contraction.

Sizes rule out pairs exactly, XOR population counts of the sketches rule out those that are clearly too far (five
standard deviations below the limit), and all others are confirmed on full sets. What can be lost: with 40 bands of 5 rows a pair at the 0.8
limit shares no bucket once in some 7 million pairs, and a sketch may err beyond five deviations, less often
still; a lost pair is a lost link only if nothing else connects its documents.

Defined cases: null text is empty; a document without words has an empty set and is linked with nothing; with fewer
words than a shingle the whole sequence is one; a null doc_id takes no part (component_id null, kept); repeated rows
are in one class and rows that repeat the kept doc_id are all kept; other columns pass through ``drop_near_copies``.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import by_id_filter, by_key, free_prefix, materialize, record_batches, ship_package, tidy, worker_cache
from localfirst.llm.components import components

BANDS, ROWS = 40, 5
BINS, BITS = 1024, 1024
CACHE_WORDS = 100_000
SALTS = 64  # tasks among which rows of one hub are spread where they only meet a count
_C1, _C2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_R = np.random.default_rng(20240229)
_A = (_R.integers(0, 1 << 31, BANDS * ROWS, dtype=np.uint32) << np.uint32(1)) | np.uint32(1)
_B = _R.integers(0, 1 << 32, BANDS * ROWS, dtype=np.uint32)


class _WordHash(dict):
    def __missing__(self, word: bytes) -> int:
        h = xxhash.xxh3_64_intdigest(word)
        if len(self) < CACHE_WORDS:
            self[word] = h
        return h


_WORDS = _WordHash()
worker_cache("near_dedup", _WORDS.clear)


def mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, size: int) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    n = len(words)
    h = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, n)
    size = min(size, n)
    out = h[: n - size + 1].copy()
    for j in range(1, size):
        out = (out ^ (out >> np.uint64(31))) * _C1 + h[j : n - size + 1 + j]
    return np.unique(mix64(out + np.uint64(int(_C2) * size % (1 << 64))))


def min_hashes(s: np.ndarray) -> np.ndarray:
    x, best = (s >> np.uint64(32)).astype(np.uint32), None
    for at in range(0, len(x), 4096):
        m = (_A[:, None] * x[None, at : at + 4096] + _B[:, None]).min(1)
        best = m if best is None else np.minimum(best, m)
    return best


def band_keys(s: np.ndarray) -> np.ndarray:
    m = min_hashes(s).reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(1, BANDS + 1, dtype=np.uint64) * _C2
    for j in range(ROWS):
        key = mix64(key * _C1 + m[:, j])
    return key.view(np.int64)


def odd_sketch(s: np.ndarray) -> tuple[bytes, int]:
    """The parity bitmap of the one-permutation MinHash samples (the least hash of each of BINS ranges), and their number."""
    top = s >> np.uint64(64 - BINS.bit_length() + 1)
    first = np.flatnonzero(np.r_[True, top[1:] != top[:-1]])
    bits = (mix64(s[first] + _C1) % np.uint64(BITS)).astype(np.int64)
    return np.packbits((np.bincount(bits, minlength=BITS) & 1).astype(np.uint8)).tobytes(), len(first)


def likely(ones: np.ndarray, samples_a, samples_b, size_a, size_b, similarity: float, sigmas: float = 5.0) -> np.ndarray:
    """Whether XOR population counts leave it possible that the sets' similarity is as high as ``similarity``.

    The count estimates how many samples differ; at that similarity the sets' union has (size_a + size_b) / (1 + s)
    elements, of whose bins a share s agree. ``sigmas`` covers sampling and folding together."""
    differ = -0.5 * BITS * np.log(np.maximum(1 - 2 * ones / BITS, 1e-9))
    union = (size_a + size_b) / (1 + similarity)
    filled = BINS * -np.expm1(-union / BINS)
    found = (samples_a + samples_b - differ) / 2 / filled
    expect = np.maximum(samples_a + samples_b - 2 * similarity * filled, 1.0)
    fold = BITS / 4 * np.expm1(4 * expect / BITS) / (4 * filled * filled)
    return found >= similarity - sigmas * np.sqrt(similarity * (1 - similarity) / filled + fold) - 1.5 / filled


_SIG = "doc_id BIGINT, n_shingles BIGINT, set_key BINARY, bands ARRAY<BIGINT>, sketch BINARY, samples INT"


def signatures(docs: DataFrame, shingle: int) -> DataFrame:
    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            ids, n, key, bands, sketch, samples = [], [], [], [], [], []
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                s = shingle_set(text.as_py(), shingle)
                ids.append(doc)
                n.append(len(s))
                if len(s) and doc is not None:
                    odd, k = odd_sketch(s)
                    key.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                    bands.append(band_keys(s))
                    sketch.append(odd)
                    samples.append(k)
                else:
                    for column in (key, bands, sketch, samples):
                        column.append(None)
            kinds = [pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.binary(), pa.int32()]
            columns = [ids, n, key, bands, sketch, samples]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], ["doc_id", "n_shingles", "set_key", "bands", "sketch", "samples"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("near_dedup", run), _SIG)


def hub_rows(reps: DataFrame) -> DataFrame:
    """hub, rep: each representative with the hubs of its buckets of two and more; hubs with themselves."""
    rows = reps.select(F.col("rep"), F.explode("bands").alias("band"))
    full = materialize(rows.groupBy("band").agg(F.count("*").alias("members")).where("members > 1"), "buckets")
    inside = materialize(rows.join(full, "band"), "bucket-rows")
    company = inside.groupBy("rep").agg(F.sum("members").alias("company"))
    hubs = inside.select("band", "rep").join(company, "rep").groupBy("band").agg(F.max(F.struct("company", "rep")).alias("top"))
    hubs = materialize(hubs.select("band", F.col("top.rep").alias("hub")), "hubs")
    return materialize(inside.select("band", "rep").join(hubs, "band").select("hub", "rep").distinct(), "hub-rows")


class _Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = x = self.up[self.up[x]]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


class _Block:
    """Sets of one block, flat, with their sizes and sketches."""

    def __init__(self, ids: list[int], sets: list[np.ndarray], sketches: list[bytes], samples: list[int], percent: int):
        self.ids, self.sets, self.percent, self.n = ids, sets, percent, len(ids)
        self.size = np.array([len(s) for s in sets], np.int64)
        self.flat, self.starts = np.concatenate(sets), np.cumsum(self.size) - self.size
        self.sketches, self.samples, self._bits = sketches, np.array(samples), None
        self.forest, self.links = _Forest(self.n), []

    @property
    def bits(self) -> np.ndarray:
        if self._bits is None:
            self._bits = np.frombuffer(b"".join(self.sketches), np.uint64).reshape(self.n, -1)
        return self._bits

    def close(self, x: int, others: np.ndarray) -> np.ndarray:
        """Which of the others are similar to x, on full sets."""
        own = self.sets[x]
        if len(others) == self.n:
            values, at = self.flat, self.starts
        else:
            values = np.concatenate([self.sets[i] for i in others])
            at = np.cumsum(self.size[others]) - self.size[others]
        where = np.minimum(np.searchsorted(own, values), len(own) - 1)
        both = np.add.reduceat((own[where] == values).astype(np.int64), at)
        return 100 * both >= self.percent * (self.size[x] + self.size[others] - both)

    def link(self, x: int, y: int) -> None:
        if self.forest.join(x, y):
            self.links.append((self.ids[x], self.ids[y]))

    def meet_hub(self, hub: int) -> np.ndarray:
        """Links members with the hub; returns who is linked, the hub too."""
        main = self.close(hub, np.arange(self.n))
        for y in np.flatnonzero(main).tolist():
            if y != hub:
                self.link(hub, y)
        return main

    def meet(self, x: int, other: np.ndarray) -> None:
        """Links x with those of the others (a mask) that it is similar to, as far as they aren't connected yet."""
        where = np.flatnonzero(other & (100 * np.minimum(self.size, self.size[x]) >= self.percent * np.maximum(self.size, self.size[x])))
        if not len(where):
            return
        ones = np.bitwise_count(self.bits[where] ^ self.bits[x]).sum(1)
        keep = likely(ones, self.samples[where], self.samples[x], self.size[where], self.size[x], self.percent / 100)
        where = where[keep][np.argsort(ones[keep], kind="stable")]
        at, step = 0, 8
        while at < len(where):
            some = where[at : at + step]
            at, step = at + step, min(4 * step, 512)
            some = np.array([y for y in some.tolist() if self.forest.root(y) != self.forest.root(x)], np.int64)
            if len(some):
                for y in some[self.close(x, some)].tolist():
                    self.link(x, y)


def whole_block_links(block: _Block, hub: int) -> list[tuple[int, int]]:
    """Spanning links of a block; ``hub`` is a position."""
    main = block.meet_hub(hub)
    waiting = ~main
    for x in np.flatnonzero(~main).tolist():
        waiting[x] = False
        other = main | waiting  # settled members, and those of the rest that have not met x
        other[hub] = False  # the hub has met all
        block.meet(x, other)
    return block.links


def open_links(block: _Block, members: int, is_open: np.ndarray) -> list[tuple[int, int]]:
    """Links of unsettled ones (behind position ``members``) with members before it; two unsettled ones meet once."""
    ids = np.array(block.ids, np.int64)
    settled = np.flatnonzero(~is_open[:members])
    for y in settled[1:].tolist():
        block.forest.join(int(settled[0]), y)  # all of them are linked with the hub
    for x in range(members, block.n):
        other = np.zeros(block.n, bool)
        other[:members] = ~is_open[:members] | (ids[:members] < ids[x])
        block.meet(x, other)
    return block.links


_LINKS = "a BIGINT, b BIGINT"
def chunked(rows: DataFrame, reps: DataFrame, chunk_bytes: int, chunk_rows: int) -> DataFrame:
    """hub, rep, n_shingles, chunks, c: each member once, each hub once a chunk of its block (c is -1 - chunk)."""
    sized = rows.join(reps.select("rep", "n_shingles"), "rep")
    parts = F.greatest(F.ceil(F.sum("n_shingles") * 8 / chunk_bytes), F.ceil(F.count("*") / chunk_rows)).cast("int")
    # rows of a large hub meet its count by (hub, salt), so that they don't meet in one task; other hubs have one chunk
    large = sized.groupBy("hub").agg(parts.alias("chunks")).where("chunks > 1").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    sized = sized.withColumn("salt", F.pmod(F.xxhash64(F.lit(3), "rep"), F.lit(SALTS)).cast("int")).join(large.hint("merge"), ["hub", "salt"], "left")
    sized = sized.withColumn("chunks", F.coalesce("chunks", F.lit(1)))
    members = sized.where("rep <> hub").withColumn("c", F.pmod(F.xxhash64("rep"), F.col("chunks")).cast("int"))
    hubs = sized.where("rep = hub").withColumn("c", F.explode(F.expr("sequence(0, chunks - 1)")))
    return members.unionByName(hubs).select("hub", "c", "rep", "n_shingles", "chunks")


def size_window(percent: int):
    """Sets of similarity ``percent`` and more lie in one window or in two next to each other."""
    return F.floor(F.log(F.col("n_shingles").cast("double")) / float(np.log(100 / percent))).cast("int")


def opened(met: DataFrame, dealt: DataFrame, percent: int, chunk_bytes: int, chunk_rows: int) -> DataFrame:
    """Second pass: hub, w, s, v, u (the cell), side (0 a member, 1 an unsettled one), open, rep, n_shingles.

    ``met``: hub, rep of the unsettled. A member of window w lies in one of its chunks, s; an unsettled one of window v in one of
    its chunks, u; both meet in the cell (w, s, v, u) for windows next to each other."""
    hubs = met.select("hub").distinct()
    block = dealt.where("rep <> hub").join(hubs, "hub", "left_semi").join(met.withColumn("open", F.lit(True)), ["hub", "rep"], "left").select("hub", "rep", "n_shingles", F.coalesce("open", F.lit(False)).alias("open"), size_window(percent).alias("w"))
    block = materialize(block, "open-blocks")

    def cut(which):
        return F.greatest(F.ceil(F.sum(F.when(which, F.col("n_shingles") * 8)) / chunk_bytes), F.ceil(F.sum(F.when(which, 1)) / chunk_rows)).cast("int")

    windows = materialize(block.groupBy("hub", "w").agg(cut(F.lit(True)).alias("k"), F.coalesce(cut(F.col("open")), F.lit(0)).alias("ku")), "windows")
    near = lambda c: F.explode(F.expr(f"sequence({c} - 1, {c} + 1)"))
    span = lambda n: F.explode(F.expr(f"sequence(0, {n} - 1)"))
    own = lambda n, seed: F.pmod(F.xxhash64(F.lit(seed), F.col("rep")), F.col(n)).cast("int")
    # members: their own chunk of their window, once for every chunk of unsettled ones in the windows around
    there = windows.where("ku > 0").select("hub", F.col("w").alias("v"), "ku")
    members = block.join(windows.select("hub", "w", "k"), ["hub", "w"]).withColumn("s", own("k", 1)).withColumn("v", near("w")).join(there, ["hub", "v"]).withColumn("u", span("ku")).withColumn("side", F.lit(0))
    here = windows.select("hub", "w", "k")
    mine = block.where("open").withColumnRenamed("w", "v").join(there, ["hub", "v"]).withColumn("u", own("ku", 2)).withColumn("w", near("v")).join(here, ["hub", "w"]).withColumn("s", span("k")).withColumn("side", F.lit(1))
    columns = ["hub", "w", "s", "v", "u", "side", "open", "rep", "n_shingles"]
    return members.select(*columns).unionByName(mine.select(*columns))


def confirmed_links(docs: DataFrame, reps: DataFrame, rows: DataFrame, shingle: int, percent: int, chunk_bytes: int = 8_000_000, chunk_rows: int = 256) -> DataFrame:
    """a, b: links of representatives that share a hub, enough of them to connect all that are connected."""
    involved = materialize(rows.select(F.col("rep").alias("doc_id")).distinct(), "involved")
    texts = by_id_filter(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id", involved, involved.count())
    # the filter is of a fixed size; a list of ids that grows with the corpus is never broadcast. An inner join (the ids are
    # distinct): a semijoin would be pushed below the filter
    texts = texts.join(involved.hint("merge"), "doc_id")

    def to_sets(batches):
        for b in batches:
            sets = [shingle_set(t.as_py(), shingle).tobytes() for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.binary())], ["rep", "items"])

    # rows that repeat a doc_id with another text are told apart by the set's size in the join below
    sets = materialize(texts.select("doc_id", "text").mapInArrow(tidy("near_dedup", to_sets), "rep BIGINT, items BINARY"), "sets")
    sets = sets.withColumn("n_shingles", (F.length("items") / 8).cast("long")).dropDuplicates(["rep", "n_shingles"])

    def filled(dealt: DataFrame) -> DataFrame:
        return dealt.join(reps.select("rep", "n_shingles", "sketch", "samples"), ["rep", "n_shingles"]).join(sets, ["rep", "n_shingles"])

    dealt = materialize(chunked(rows, reps, chunk_bytes, chunk_rows), "chunks")

    def meet_hub(batches):
        def found():
            for (hub, _), group in by_key(batches, 2):
                ids = [r[0] for r in group]
                if hub not in ids:
                    raise ValueError("a block without its hub")
                if len(ids) < 2:
                    continue
                block = _Block(ids, [np.frombuffer(r[4], np.uint64) for r in group], [r[2] for r in group], [r[3] for r in group], percent)
                if group[0][1] == 1:
                    whole_block_links(block, ids.index(hub))
                else:
                    for x in np.flatnonzero(~block.meet_hub(ids.index(hub))).tolist():
                        yield hub, ids[x], True
                for a, b in block.links:
                    yield a, b, False

        yield from record_batches(found(), {"a": pa.int64(), "b": pa.int64(), "open": pa.bool_()})

    parts = filled(dealt).select("hub", "c", "rep", "chunks", "sketch", "samples", "items").repartition("hub", "c").sortWithinPartitions("hub", "c", "rep")
    met = materialize(parts.mapInArrow(tidy("near_dedup", meet_hub), _LINKS + ", open BOOLEAN"), "met")
    links, unsettled = met.where("NOT open").select("a", "b"), met.where("open").select(F.col("a").alias("hub"), F.col("b").alias("rep"))
    if unsettled.isEmpty():
        return links

    def meet_rest(batches):
        def found():
            for _, group in by_key(batches, 5):
                members = sum(1 for r in group if r[0] == 0)
                if not members or members == len(group):
                    continue
                block = _Block([r[2] for r in group], [np.frombuffer(r[5], np.uint64) for r in group], [r[3] for r in group], [r[4] for r in group], percent)
                yield from open_links(block, members, np.array([r[1] for r in group], bool))

        yield from record_batches(found(), {"a": pa.int64(), "b": pa.int64()})

    cells = filled(opened(unsettled, dealt, percent, chunk_bytes, chunk_rows)).select("hub", "w", "s", "v", "u", "side", "open", "rep", "sketch", "samples", "items")
    cells = cells.repartition("hub", "w", "s", "v", "u").sortWithinPartitions("hub", "w", "s", "v", "u", "side", "rep")
    return links.unionByName(cells.mapInArrow(tidy("near_dedup", meet_rest), _LINKS))


def groups(docs: DataFrame, shingle: int = 5, percent: int = 80) -> DataFrame:
    """Per document: doc_id, n_shingles, component_id (least doc_id reachable), kept."""
    sigs = materialize(signatures(docs, shingle), "signatures")
    known = sigs.where("set_key is not null")
    first = [F.first(c).alias(c) for c in ("n_shingles", "bands", "sketch", "samples")]
    reps = materialize(known.groupBy("set_key").agg(F.min("doc_id").alias("rep"), *first), "representatives")
    links = confirmed_links(docs, reps, hub_rows(reps), shingle, percent)
    roots = components(links)
    named = reps.select("set_key", "rep").join(roots, F.col("rep") == F.col("node"), "left").select(F.col("set_key").alias("k"), F.coalesce("root", "rep").alias("component"))
    out = sigs.select("doc_id", "n_shingles", "set_key").join(named, F.col("set_key") == F.col("k"), "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.col("doc_id").eqNullSafe(component).alias("kept"))


def drop_near_copies(docs: DataFrame, shingle: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each group: the one with the least doc_id."""
    gone = groups(docs, shingle, percent).where(~F.col("kept")).select(F.col("doc_id").alias(name := free_prefix(docs) + "gone")).distinct()
    return docs.join(gone, docs["doc_id"].cast("long") == F.col(name), "left_anti")
