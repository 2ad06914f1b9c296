"""Token ids by a public word-level BPE, with a bounded cache of pre-tokens.

The tokenizer lower-cases, splits by a pattern without look-around and encodes each pre-token by itself, so a
pre-token's ids may be cached. Texts of plain Latin characters are split here; any other text, or one that holds a
special token's string, goes to the library whole.
"""

from __future__ import annotations

import functools
import re
import struct

from localfirst.llm.common import worker_cache

DEFAULT_VOCABULARY = "word_bpe_49k.json"
CACHE_ENTRIES = 200_000

# fixed values: the split pattern of the vocabulary file for the characters of PLAIN
LETTERS = "a-zß-öø-ÿ"
PIECES = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{LETTERS}]+|[0-9]|[^\s0-9{LETTERS}]+")
PLAIN = re.compile(r"[\t\n\x0b\x0c\r -~À-ÖØ-öø-ÿ–—‘’“”•…€]*")
SPECIAL = ("<|startoftext|>", "<|endoftext|>")


def vocabulary_path(name: str = DEFAULT_VOCABULARY) -> str:
    from localfirst import _tokenizer_assets

    return _tokenizer_assets.path(name)


class Encoder:
    """``id_bytes``: a text's ids as little-endian unsigned 32-bit integers."""

    def __init__(self, path: str, entries: int = CACHE_ENTRIES):
        from tokenizers import Tokenizer

        self.library, self.entries = Tokenizer.from_file(path), entries
        self.cache: dict[str, bytes] = {}

    @staticmethod
    def _pack(ids) -> bytes:
        return struct.pack(f"<{len(ids)}I", *ids)

    def whole(self, text: str) -> bytes:
        return self._pack(self.library.encode(text, add_special_tokens=False).ids)

    def _pieces(self, missing: list[str]) -> dict[str, bytes]:
        """Ids of distinct pre-tokens, in one call: white space keeps them apart."""
        made = self.library.encode(" ".join(missing), add_special_tokens=False)
        words, raw, out, start = made.word_ids, self._pack(made.ids), {}, 0
        for k in range(1, len(words) + 1):
            if k == len(words) or words[k] != words[k - 1]:
                out[missing[words[k - 1]]] = raw[4 * start : 4 * k]
                start = k
        return out if len(out) == len(missing) else {p: self.whole(p) for p in missing}

    def id_bytes(self, text: str) -> bytes:
        if not PLAIN.fullmatch(text) or "<|" in text and any(s in text for s in SPECIAL):
            return self.whole(text)
        pieces = PIECES.findall(text.lower())
        missing = list(set(pieces).difference(self.cache))
        extra = {}
        if missing:
            found = self._pieces(missing)
            if len(self.cache) + len(found) <= self.entries:
                self.cache.update(found)
            else:
                extra = found
        if extra:
            return b"".join([self.cache.get(p) or extra.get(p, b"") for p in pieces])
        return b"".join(map(self.cache.__getitem__, pieces))

    def count(self, text: str) -> int:
        return len(self.id_bytes(text)) // 4


@functools.lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One per Python worker and vocabulary."""
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    return Encoder(path)


worker_cache("tokens", encoder.cache_clear)
