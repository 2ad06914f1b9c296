"""Secret scans: fixed patterns plus a sliding-window entropy scan of candidate strings.

The patterns (assignments, access keys, long hex runs) give base spans. On top, every candidate string is cut into
maximal runs of one character class (hex or base64-like) and scanned by a window whose character counts, and so its
Shannon entropy, are updated by one character in and one out; windows at or above the class's threshold, merged, are
``entropy`` spans. An allow list (placeholders, word-like and sequential strings) suppresses entropy spans only.

Defined cases: null text is empty (no spans, the digest of nothing); a null doc_id stays; repeated rows each have their
row; an empty table gives no rows; other columns are not read; texts of any length are scanned whole.
"""

from __future__ import annotations

import hashlib
import math
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import ship_package, tidy

# fixed values: the base patterns and their least lengths
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LEAST = {"assign": 6, "access": 20, "hex": 24}
KINDS = ("assign", "access", "hex", "entropy")

_HINT = re.compile(r"pass|secret|token|api", re.ASCII | re.IGNORECASE)
_LONG_HEX = re.compile(r"[0-9a-f]{24,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_-]{20,}={0,2}")
#: class: characters, window, least bits in a window
CLASSES = {
    "hex": (frozenset("0123456789abcdefABCDEF"), 24, 2.9),
    "base64": (frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-"), 24, 4.0),
}
ALLOW = re.compile(r"(?i)example|sample|placeholder|dummy|lorem|x{6,}|0{8,}|(?:0123456789|abcdefghij)")
_PARTS = [0.0] + [n * math.log2(n) for n in range(1, 4096)]


def base_spans(text: str) -> list[tuple[int, int, str]]:
    out = []
    if _HINT.search(text):
        out += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST["assign"]]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST["access"]]
    # a run is maximal either way, so runs of 24 and more are the runs that pass
    out += [(m.start(), m.end(), "hex") for m in _LONG_HEX.finditer(text)]
    return out


def window_entropies(text: str, window: int):
    """Shannon entropy in bits of each window, by one count up and one count down a step."""
    counts: dict[str, int] = {}
    total = 0.0  # sum of n log2 n over the window's characters
    for i, c in enumerate(text):
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += _PARTS[n + 1] - _PARTS[n]
        if i >= window:
            gone = text[i - window]
            n = counts[gone]
            counts[gone] = n - 1
            total += _PARTS[n - 1] - _PARTS[n]
        if i >= window - 1:
            yield max(0.0, math.log2(window) - total / window)


def _runs(text: str, allowed: frozenset):
    at = None
    for i, c in enumerate(text):
        if c in allowed:
            at = i if at is None else at
        elif at is not None:
            yield at, i
            at = None
    if at is not None:
        yield at, len(text)


def _word_like(run: str) -> bool:
    """Letters of one case, or capitalised: an ordinary long word, not a key."""
    letters = run.replace("-", "").replace("_", "")
    return letters.isalpha() and (letters.islower() or letters.isupper() or letters.istitle())


def entropy_spans(text: str, classes=CLASSES, allow=ALLOW) -> list[tuple[int, int, str]]:
    out = []
    for m in CANDIDATE.finditer(text):
        found: list[tuple[int, int]] = []
        if _word_like(m[0]):
            continue
        for allowed, window, least in classes.values():
            for a, b in _runs(m[0], allowed):
                if b - a < window or _word_like(m[0][a:b]):
                    continue
                for i, bits in enumerate(window_entropies(m[0][a:b], window)):
                    if bits >= least:
                        start = m.start() + a + i
                        if found and start <= found[-1][1]:
                            found[-1] = (found[-1][0], max(found[-1][1], start + window))
                        else:
                            found.append((start, start + window))
        merged: list[tuple[int, int]] = []
        for a, b in sorted(found):
            if merged and a <= merged[-1][1]:
                merged[-1] = (merged[-1][0], max(b, merged[-1][1]))
            else:
                merged.append((a, b))
        out += [(a, b, "entropy") for a, b in merged if not allow.search(text[a:b])]
    return out


def joined(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1])))


_SCHEMA = "doc_id BIGINT, n_assign BIGINT, n_access BIGINT, n_hex BIGINT, base_sha256 STRING, spans STRING, n_entropy BIGINT"


def scan(docs: DataFrame) -> DataFrame:
    """Per document: doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_entropy."""
    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            out = []
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                text = text.as_py() or ""
                base = base_spans(text)
                more = entropy_spans(text)
                n = [sum(k == kind for _, _, k in base) for kind in KINDS[:3]]
                out.append((doc, *n, hashlib.sha256(joined(base).encode()).hexdigest(), joined(base + more), len(more)))
            columns = list(zip(*out, strict=True)) or [[]] * 7
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.int64()]
            names = ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_entropy"]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("secret_scan", run), _SCHEMA)


def redact(docs: DataFrame, mark: str = "[secret]") -> DataFrame:
    """``docs`` with every found span replaced in ``text``; other columns pass through, null text stays null."""
    ship_package(docs.sparkSession)

    @F.udf("string")
    def clean(text):
        if text is None:
            return None
        out, at = [], 0
        for a, b, _ in sorted(base_spans(text) + entropy_spans(text)):
            if b > at:
                out += [text[at:a], mark] if a >= at else []
                at = b
        return "".join(out) + text[at:]

    out = docs.withColumn("text", clean("text"))
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out
