"""Edit-aware token counts.

A document's text is kept as segments of whole pre-tokens (cut at white space, which no pre-token of the vocabulary
spans) under a tree of sums: characters and tokens. An edit finds its segments by descending the character sums,
re-encodes only the segments it touches plus neighbours as far as the nearest white space, and updates the sums on
the paths above. The result equals a count of the whole edited text.

``keep`` makes the table of kept trees: per document its text and, per segment, characters and tokens; the sums above follow from
these without encoding. ``edit`` applies edits to such a table and returns one of the same form, so a document is encoded
once, and later rounds of edits encode what they touch. ``edited_counts`` is one round of each.

Defined cases: null text is empty; overlapping or unordered edits are refused; an edit may insert, replace or delete; null
edits are none; repeated rows each have their row; an empty table gives no rows; other columns are not read.
"""

from __future__ import annotations

import itertools
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from localfirst.llm.common import materialize, record_batches, ship_package, tidy
from localfirst.llm.tokens import encoder, vocabulary_path

SEGMENT_CHARS = 400
_SPACE = re.compile(r"[ \t\n\r]")  # white space to every reading of the pattern

#: what the query masks: e-mail addresses, IPv4 addresses, digit runs of card or account length
MASKS = re.compile(r"(?P<mail>[A-Za-z0-9._%+-]{1,64}@[A-Za-z0-9-]{1,63}(?:\.[A-Za-z0-9-]{1,63}){1,8})|(?P<ip>\b(?:[0-9]{1,3}\.){3}[0-9]{1,3}\b)|(?P<number>[0-9]{10,19})")
PLACEHOLDER = {"mail": "[mail]", "ip": "[address]", "number": "[number]"}
_N = pa.int64()
_KEPT = {"doc_id": _N, "text": pa.string(), "chars": pa.list_(pa.int32()), "tokens": pa.list_(pa.int32())}
_KEPT_DDL = "doc_id BIGINT, text STRING, chars ARRAY<INT>, tokens ARRAY<INT>"
_COUNTS = {"n_tokens": _N, "n_edits": _N, "n_tokens_after": _N, "n_reencoded": _N, "n_chars_after": _N}
_COUNTS_DDL = "n_tokens BIGINT, n_edits BIGINT, n_tokens_after BIGINT, n_reencoded BIGINT, n_chars_after BIGINT"


def segments(text: str, size: int = SEGMENT_CHARS) -> list[str]:
    """Slices of about ``size`` characters that end behind white space (or at the end)."""
    out, at, n = [], 0, len(text)
    while at < n:
        m = _SPACE.search(text, min(at + size, n))
        end = m.end() if m else n
        out.append(text[at:end])
        at = end
    return out


class CountTree:
    """A complete binary tree over segments; node k holds (characters, tokens) of its subtree."""

    def __init__(self, text: str, count, size: int = SEGMENT_CHARS):
        self.count, self.size, self.reencoded = count, size, 0
        self._build(segments(text, size), None)

    @classmethod
    def kept(cls, text: str, chars: list[int], tokens: list[int], count, size: int = SEGMENT_CHARS) -> CountTree:
        """The tree of a document whose segments are known: nothing is encoded."""
        if sum(chars) != len(text) or len(chars) != len(tokens):
            raise ValueError("the segments aren't those of the text")
        tree = cls("", count, size)
        ends = list(itertools.accumulate(chars))
        tree._build([text[e - n : e] for e, n in zip(ends, chars, strict=True)], list(tokens))
        return tree

    @property
    def segments(self) -> tuple[list[int], list[int]]:
        """Characters and tokens of each segment that isn't empty."""
        own = slice(self.leaves, self.leaves + len(self.parts))
        some = [(c, t) for c, t in zip(self.chars[own], self.tokens[own], strict=True) if c]
        return [c for c, _ in some], [t for _, t in some]

    def _build(self, parts: list[str], tokens: list[int] | None) -> None:
        self.parts = parts
        self.leaves = 1 << max(0, len(parts) - 1).bit_length()
        self.chars, self.tokens = [0] * (2 * self.leaves), [0] * (2 * self.leaves)
        tokens = [self.count(p) for p in parts] if tokens is None else tokens
        self.chars[self.leaves : self.leaves + len(parts)] = [len(p) for p in parts]
        self.tokens[self.leaves : self.leaves + len(parts)] = tokens
        for k in range(self.leaves - 1, 0, -1):
            self.chars[k], self.tokens[k] = self.chars[2 * k] + self.chars[2 * k + 1], self.tokens[2 * k] + self.tokens[2 * k + 1]

    @property
    def total(self) -> int:
        return self.tokens[1]

    @property
    def length(self) -> int:
        return self.chars[1]

    def text(self) -> str:
        return "".join(self.parts)

    def _find(self, position: int) -> tuple[int, int]:
        """The segment that holds a character position, and the position there."""
        k = 1
        while k < self.leaves:
            k *= 2
            if position >= self.chars[k] and self.chars[k + 1]:
                position -= self.chars[k]
                k += 1
        return k - self.leaves, position

    def _set(self, segment: int, part: str) -> None:
        k = segment + self.leaves
        self.parts[segment], self.chars[k], self.tokens[k] = part, len(part), self.count(part)
        self.reencoded += len(part)
        while k := k // 2:
            self.chars[k], self.tokens[k] = self.chars[2 * k] + self.chars[2 * k + 1], self.tokens[2 * k] + self.tokens[2 * k + 1]

    def edit(self, start: int, end: int, put: str) -> None:
        """Replace the characters [start, end) by ``put``."""
        if not 0 <= start <= end <= self.length:
            raise ValueError("the edit lies outside the text")
        if not self.parts:
            self._build([""], [0])
        first, a = self._find(start)
        last, b = self._find(end)
        # context: the text before the edit has to end, and the text after it has to begin, at a white space boundary
        left = self.parts[first][:a]
        while first > 0 and not (left and _SPACE.match(left[-1])) and not self._closed(first - 1):
            first -= 1
            left = self.parts[first] + left
        right = self.parts[last][b:]
        while last + 1 < len(self.parts) and not (right and _SPACE.match(right[-1])):
            last += 1
            right += self.parts[last]
        self._set(first, left + put + right)
        for k in range(first + 1, last + 1):
            self._set(k, "")
        if len(self.parts[first]) > 8 * self.size:
            self._split(first)

    def _closed(self, segment: int) -> bool:
        return not self.parts[segment] and segment == 0 or bool(self.parts[segment]) and bool(_SPACE.match(self.parts[segment][-1]))

    def _split(self, segment: int) -> None:
        new = segments(self.parts[segment], self.size)
        own = self.tokens[self.leaves : self.leaves + len(self.parts)]
        self._build(self.parts[:segment] + new + self.parts[segment + 1 :], own[:segment] + [self.count(p) for p in new] + own[segment + 1 :])


def mask_edits(text: str) -> list[tuple[int, int, str]]:
    return [(m.start(), m.end(), PLACEHOLDER[m.lastgroup]) for m in MASKS.finditer(text)]


def apply_edits(tree: CountTree, edits: list[tuple[int, int, str]]) -> None:
    """Edits refer to the text before any of them; the last is applied first."""
    before = None
    for start, end, put in sorted(edits, reverse=True):
        if before is not None and end > before:
            raise ValueError("edits overlap")
        tree.edit(start, end, put)
        before = start


def keep(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text, chars, tokens: the kept trees, as characters and tokens of each segment."""
    ship_package(docs.sparkSession)
    path = path or vocabulary_path()

    def trees(batches):
        own = encoder(path)
        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                text = text.as_py() or ""
                yield doc, text, *CountTree(text, own.count).segments

    def run(batches):
        yield from record_batches(trees(batches), _KEPT, 500)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(tidy("tokens", run), _KEPT_DDL)


def edit(kept: DataFrame, edits="edits", path: str | None = None, report: bool = False) -> DataFrame:
    """A table of kept trees after edits: a column array<struct<start, end, put>> of ``kept``, or a function of the text.

    With ``report`` doc_id and the counts instead: n_tokens, n_edits, n_tokens_after, n_reencoded (characters), n_chars_after."""
    ship_package(kept.sparkSession)
    path = path or vocabulary_path()
    told = not callable(edits)

    def apply(batches):
        own = encoder(path)
        for b in batches:
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                doc, text, chars, tokens = row[0], row[1] or "", row[2] or [], row[3] or []
                tree = CountTree.kept(text, chars, tokens, own.count)
                before, todo = tree.total, [(e["start"], e["end"], e["put"] or "") for e in row[4] or ()] if told else edits(text)
                apply_edits(tree, todo)
                yield (doc, before, len(todo), tree.total, tree.reencoded, tree.length) if report else (doc, tree.text(), *tree.segments)

    def run(batches):
        yield from record_batches(apply(batches), {"doc_id": _N} | _COUNTS if report else _KEPT, 500)

    columns = ["doc_id", "text", "chars", "tokens", *([edits] if told else [])]
    return kept.select(*columns).mapInArrow(tidy("tokens", run), f"doc_id BIGINT, {_COUNTS_DDL}" if report else _KEPT_DDL)


def edited_counts(docs: DataFrame, path: str | None = None, edits=mask_edits) -> DataFrame:
    """Per document: doc_id, n_tokens, n_edits, n_tokens_after, n_reencoded (characters encoded again), n_chars_after."""
    return edit(materialize(keep(docs, path), "kept-trees", "zstd"), edits, path, report=True)
