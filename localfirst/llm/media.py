"""ISO base media containers: a writer and a prober that reads tables, not payloads.

``probe`` walks nested boxes (32-bit, 64-bit and to-the-end sizes), decodes each track's sample tables (stsd, stts,
stsz, stsc, stco/co64, stss; in fragmented files trex, tfhd and trun) and returns codec, duration and the byte range of
every keyframe. ``wrap`` stores bytes losslessly as a video track of raw 8-bit grey frames of 64 samples each, one keyframe in
``KEY_EVERY``. ``containers`` gives the stored files themselves, ``text_media`` what the tables of each say.

Defined cases: null content is empty; bytes that are no container, or break off, give a probe with an error text and
no tracks, never an exception; empty text is one frame of zeros; equal texts give equal rows; other columns are
not read.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import record_batches, ship_package, tidy

FRAME = 64
KEY_EVERY = 16
FRAMES_PER_CHUNK = 256
TIMESCALE = 25
CONTAINERS = frozenset([b"moov", b"trak", b"mdia", b"minf", b"stbl", b"edts", b"dinf", b"mvex", b"udta"])
IDENTITY = struct.pack(">9I", 0x10000, 0, 0, 0, 0x10000, 0, 0, 0, 0x40000000)


def box(kind: bytes, *parts: bytes) -> bytes:
    body = b"".join(parts)
    return struct.pack(">I4s", 8 + len(body), kind) + body


def full(kind: bytes, *parts: bytes, flags: int = 0) -> bytes:
    return box(kind, struct.pack(">I", flags), *parts)


def table(values) -> bytes:
    return struct.pack(">I", len(values)) + np.asarray(values, ">u4").tobytes()


def wrap(payload: bytes) -> bytes:
    """A container around ``payload``, whose length is a positive multiple of FRAME."""
    frames = len(payload) // FRAME
    if not frames or len(payload) % FRAME:
        raise ValueError(f"the payload has to be a positive multiple of {FRAME} bytes")
    chunks = -(-frames // FRAMES_PER_CHUNK)
    runs = [(1, FRAMES_PER_CHUNK, 1)] if frames >= FRAMES_PER_CHUNK else []
    if frames % FRAMES_PER_CHUNK:
        runs.append((chunks, frames % FRAMES_PER_CHUNK, 1))
    ftyp = box(b"ftyp", b"isom", struct.pack(">I", 512), b"isom", b"iso2")
    entry = box(b"raw ", bytes(6), struct.pack(">H", 1), bytes(16), struct.pack(">HHIIIH", 8, 8, 0x480000, 0x480000, 0, 1), bytes(32), struct.pack(">Hh", 8, -1))
    stsd = full(b"stsd", struct.pack(">I", 1), entry)
    stts = full(b"stts", struct.pack(">III", 1, frames, 1))
    stss = full(b"stss", table(np.arange(1, frames + 1, KEY_EVERY)))
    stsc = full(b"stsc", struct.pack(">I", len(runs)), *(struct.pack(">III", *r) for r in runs))
    stsz = full(b"stsz", struct.pack(">II", FRAME, frames))

    def moov(first: int) -> bytes:
        stco = full(b"stco", table(first + np.arange(chunks) * (FRAMES_PER_CHUNK * FRAME)))
        stbl = box(b"stbl", stsd, stts, stss, stsc, stsz, stco)
        dref = box(b"dinf", full(b"dref", struct.pack(">I", 1), full(b"url ", flags=1)))
        minf = box(b"minf", full(b"vmhd", bytes(8), flags=1), dref, stbl)
        mdhd = full(b"mdhd", struct.pack(">IIIIHH", 0, 0, TIMESCALE, frames, 0x55C4, 0))
        hdlr = full(b"hdlr", bytes(4), b"vide", bytes(12), b"grey\0")
        tkhd = full(b"tkhd", struct.pack(">IIIII", 0, 0, 1, 0, frames), bytes(16), IDENTITY, struct.pack(">II", 8 << 16, 8 << 16), flags=3)
        mvhd = full(b"mvhd", struct.pack(">IIIIIH", 0, 0, TIMESCALE, frames, 0x10000, 0x100), bytes(10), IDENTITY, bytes(24), struct.pack(">I", 2))
        return box(b"moov", mvhd, box(b"trak", tkhd, box(b"mdia", mdhd, hdlr, minf)))

    head = len(ftyp) + len(moov(0)) + 8
    return ftyp + moov(head) + box(b"mdat", payload)


def boxes(data: bytes, start: int, end: int):
    """(kind, start of body, end) of the boxes side by side in data[start:end]."""
    at = start
    while at + 8 <= end:
        size, kind = struct.unpack_from(">I4s", data, at)
        body = at + 8
        if size == 1:
            (size,) = struct.unpack_from(">Q", data, body)
            body += 8
        elif size == 0:
            size = end - at
        if kind == b"uuid":
            body += 16
        if size < body - at or at + size > end:
            raise ValueError(f"box {kind!r} at {at} doesn't fit")
        yield kind, body, at + size
        at += size


@dataclass
class Track:
    codec: str = ""
    handler: str = ""
    timescale: int = 0
    duration: int = 0
    offsets: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    sizes: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    keys: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    number: int = 0

    @property
    def seconds(self) -> float:
        return self.duration / self.timescale if self.timescale else 0.0

    @property
    def ranges(self) -> list[tuple[int, int]]:
        return list(zip(self.offsets[self.keys].tolist(), (self.offsets + self.sizes)[self.keys].tolist(), strict=True))


def _u4(data: bytes, at: int, end: int, n: int) -> np.ndarray:
    if n < 0 or at + 4 * n > end:
        raise ValueError("a table is longer than its box")
    return np.frombuffer(data, ">u4", n, at).astype(np.int64)


def _sample_tables(data: bytes, found: dict[bytes, tuple[int, int]], track: Track) -> None:
    if b"stsd" in found:
        a, _ = found[b"stsd"]
        track.codec = data[a + 12 : a + 16].decode("latin-1")
    if b"stts" in found:
        a, end = found[b"stts"]
        runs = _u4(data, a + 8, end, 2 * struct.unpack_from(">I", data, a + 4)[0])
        track.duration = int((runs[0::2] * runs[1::2]).sum())
    if b"stsz" in found:
        a, end = found[b"stsz"]
        one, n = struct.unpack_from(">II", data, a + 4)
        if one and n * one > len(data):
            raise ValueError("more samples than bytes")
        track.sizes = np.full(n, one, np.int64) if one else _u4(data, a + 12, end, n)
    if b"stco" in found:
        a, end = found[b"stco"]
        chunks = _u4(data, a + 8, end, struct.unpack_from(">I", data, a + 4)[0])
    elif b"co64" in found:
        a, end = found[b"co64"]
        n = struct.unpack_from(">I", data, a + 4)[0]
        if a + 8 + 8 * n > end:
            raise ValueError("a table is longer than its box")
        chunks = np.frombuffer(data, ">u8", n, a + 8).astype(np.int64)
    else:
        chunks = np.zeros(0, np.int64)
    n = len(track.sizes)
    if b"stsc" in found and len(chunks) and n:
        a, end = found[b"stsc"]
        runs = _u4(data, a + 8, end, 3 * struct.unpack_from(">I", data, a + 4)[0]).reshape(-1, 3)
        per = np.repeat(runs[:, 1], np.diff(np.append(runs[:, 0] - 1, len(chunks))))
        if per.sum() != n:
            raise ValueError("chunks and samples disagree")
        first = np.cumsum(per) - per
        upto = np.cumsum(track.sizes) - track.sizes
        track.offsets = upto - np.repeat(upto[np.minimum(first, n - 1)], per) + np.repeat(chunks, per)
        if ((track.offsets < 0) | (track.offsets + track.sizes > len(data))).any():
            raise ValueError("a sample lies outside the file")
    if b"stss" in found:
        a, end = found[b"stss"]
        track.keys = _u4(data, a + 8, end, struct.unpack_from(">I", data, a + 4)[0]) - 1
    else:  # without the table every sample is one
        track.keys = np.arange(n)
    if len(track.keys) and (track.keys.min() < 0 or track.keys.max() >= len(track.offsets)):
        raise ValueError("a keyframe is no sample")


NOT_SYNC = 0x10000  # flag of samples that are no keyframes


def _track_fragment(data: bytes, start: int, end: int, moof: int, defaults: dict[int, tuple[int, int, int]], tracks: list[Track]) -> None:
    """Samples of one track in one fragment, appended to the track."""
    head, runs = None, []
    for kind, a, b in boxes(data, start, end):
        if kind == b"tfhd":
            head = (a, b)
        elif kind == b"trun":
            runs.append((a, b))
    if head is None:
        raise ValueError("a track fragment without a header")
    a, b = head
    flags, number = struct.unpack_from(">II", data, a)
    flags &= 0xFFFFFF
    track = next((t for t in tracks if t.number == number), None)
    if track is None:
        raise ValueError("a fragment of an unknown track")
    duration, size, sample = defaults.get(number, (0, 0, 0))
    a += 8
    base = moof
    if flags & 0x1:
        (base,) = struct.unpack_from(">Q", data, a)
        a += 8
    a += 4 * bool(flags & 0x2)
    if flags & 0x8:
        (duration,) = struct.unpack_from(">I", data, a)
        a += 4
    if flags & 0x10:
        (size,) = struct.unpack_from(">I", data, a)
        a += 4
    if flags & 0x20:
        (sample,) = struct.unpack_from(">I", data, a)
    at = base
    for a, b in runs:
        flags, n = struct.unpack_from(">II", data, a)
        flags, a = flags & 0xFFFFFF, a + 8
        if flags & 0x1:
            at = base + struct.unpack_from(">i", data, a)[0]
            a += 4
        first = None
        if flags & 0x4:
            (first,) = struct.unpack_from(">I", data, a)
            a += 4
        fields = [f for f in (0x100, 0x200, 0x400, 0x800) if flags & f]
        if not fields and n and (size and n * size > len(data) or not size and n > len(data)):
            raise ValueError("more samples than bytes")
        rows = _u4(data, a, b, n * len(fields)).reshape(n, len(fields)) if fields else np.zeros((n, 0), np.int64)
        column = lambda f, other: rows[:, fields.index(f)] if f in fields else np.full(n, other, np.int64)  # noqa: B023, E731
        sizes, marks = column(0x200, size), column(0x400, sample)
        if first is not None and n:
            marks = marks.copy()
            marks[0] = first
        offsets = at + np.cumsum(sizes) - sizes
        if n and (offsets[0] < 0 or offsets[-1] + sizes[-1] > len(data)):
            raise ValueError("a sample lies outside the file")
        have = len(track.sizes)
        track.offsets, track.sizes = np.concatenate([track.offsets, offsets]), np.concatenate([track.sizes, sizes])
        track.keys = np.concatenate([track.keys, have + np.flatnonzero((marks & NOT_SYNC) == 0)])
        track.duration += int(column(0x100, duration).sum())
        at += int(sizes.sum())


def probe(data: bytes) -> list[Track]:
    """The tracks of a container; ValueError or struct.error if it is broken."""
    tracks: list[Track] = []
    defaults: dict[int, tuple[int, int, int]] = {}
    fragments: list[tuple[int, int]] = []

    def walk(start: int, end: int, track: Track | None, depth: int) -> None:
        found: dict[bytes, tuple[int, int]] = {}
        for kind, a, b in boxes(data, start, end):
            if kind in CONTAINERS and depth < 16:
                if kind == b"trak":
                    tracks.append(Track())
                walk(a, b, tracks[-1] if kind == b"trak" else track, depth + 1)
            elif kind == b"mdhd" and track is not None:
                at = a + (20 if data[a] else 12)
                (track.timescale,) = struct.unpack_from(">I", data, at)
            elif kind == b"tkhd" and track is not None:
                (track.number,) = struct.unpack_from(">I", data, a + (20 if data[a] else 12))
            elif kind == b"hdlr" and track is not None:
                track.handler = data[a + 8 : a + 12].decode("latin-1")
            elif kind == b"trex":
                number, _, *rest = struct.unpack_from(">5I", data, a + 4)
                defaults[number] = tuple(rest)
            elif kind == b"moof":
                fragments.append((a, b))
            else:
                found[kind] = (a, b)
        if track is not None and b"stsz" in found:
            _sample_tables(data, found, track)

    walk(0, len(data), None, 0)
    for a, b in fragments:
        head = a - (8 if data[a - 4 : a] == b"moof" else 16)  # offsets count from the box's first byte
        for kind, x, y in boxes(data, a, b):
            if kind == b"traf":
                _track_fragment(data, x, y, head, defaults, tracks)
    return tracks


def samples(data: bytes, track: Track) -> bytes:
    """The track's payload in sample order; adjoining samples are read in one slice."""
    if not len(track.offsets):
        return b""
    ends = track.offsets + track.sizes
    breaks = np.flatnonzero(track.offsets[1:] != ends[:-1]) + 1
    starts, stops = track.offsets[np.r_[0, breaks]], ends[np.r_[breaks - 1, len(ends) - 1]]
    return b"".join([data[a:b] for a, b in zip(starts.tolist(), stops.tolist(), strict=True)])


def feature(track: Track) -> str:
    ranges = np.stack([track.offsets[track.keys], track.sizes[track.keys]], 1) if len(track.keys) else np.zeros((0, 2))
    return f"codec={track.codec.strip()};handler={track.handler};seconds={track.seconds:.2f};samples={len(track.sizes)};keyframes={len(track.keys)};keyframe_crc32={zlib.crc32(ranges.astype('>i8').tobytes())}"


_N, _S = pa.int64(), pa.string()
_RANGES = pa.list_(pa.struct([("start", _N), ("end", _N)]))
_MEDIA = {"doc_id": _N, "n_bytes": _N, "payload_bytes": _N, "payload_sha256": _S, "tail_crc32": _N, "media_bytes": _N, "media_sha256": _S, "feature": _S, "codec": _S, "seconds": pa.float64(), "keyframes": _RANGES}
_MEDIA_DDL = "doc_id BIGINT, n_bytes BIGINT, payload_bytes BIGINT, payload_sha256 STRING, tail_crc32 BIGINT, media_bytes BIGINT, media_sha256 STRING, feature STRING, codec STRING, seconds DOUBLE, keyframes ARRAY<STRUCT<start: BIGINT, end: BIGINT>>"


def stored_text(text: str | None) -> tuple[int, bytes]:
    """Bytes of the text, and the container that holds them padded to whole frames."""
    raw = (text or "").encode()
    return len(raw), wrap(raw + bytes(max(FRAME, -(-len(raw) // FRAME) * FRAME) - len(raw)))


def _ranges(track: Track) -> list[dict]:
    return [{"start": a, "end": b} for a, b in track.ranges]


def containers(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, content: the container file of every text, to be written or probed."""
    ship_package(docs.sparkSession)

    def stored(batches):
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                yield doc, *stored_text(text.as_py())

    def run(batches):
        yield from record_batches(stored(batches), {"doc_id": _N, "n_bytes": _N, "content": pa.binary()}, 200)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("media", run), "doc_id BIGINT, n_bytes BIGINT, content BINARY")


def text_media(docs: DataFrame) -> DataFrame:
    """Store every text as a container, read it back by its tables, and report both; ``keyframes`` are byte ranges of the container."""
    ship_package(docs.sparkSession)

    def told(batches):
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                n, stored = stored_text(text.as_py())
                (track,) = probe(stored)
                back = samples(stored, track)
                yield doc, n, len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-FRAME:]), len(stored), hashlib.sha256(stored).hexdigest(), feature(track), track.codec.strip(), track.seconds, _ranges(track)

    def run(batches):
        yield from record_batches(told(batches), _MEDIA)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("media", run), _MEDIA_DDL)


_TRACK = "array<struct<codec:string,handler:string,seconds:double,samples:bigint,keyframes:array<struct<start:bigint,end:bigint>>>>"
_PROBED = pa.struct([("tracks", pa.list_(pa.struct([("codec", _S), ("handler", _S), ("seconds", pa.float64()), ("samples", _N), ("keyframes", _RANGES)]))), ("error", _S)])


def _told(data: bytes | None) -> dict:
    try:
        return {"tracks": [{"codec": t.codec, "handler": t.handler, "seconds": t.seconds, "samples": len(t.sizes), "keyframes": _ranges(t)} for t in probe(data or b"")], "error": None}
    except (ValueError, struct.error, IndexError, OverflowError) as e:
        return {"tracks": [], "error": str(e) or type(e).__name__}


def probe_column(content: str = "content"):
    """A column expression: struct<tracks, error> of a binary column, e.g. that of ``spark.read.format("binaryFile")``."""

    @F.arrow_udf(f"struct<tracks:{_TRACK},error:string>")
    def probed(data: pa.Array) -> pa.Array:
        return pa.array([_told(x.as_py()) for x in data], _PROBED)

    return probed(content)
