"""Token ids of whole texts by the tokenizers library, with a bounded cache of chunks.

Where a tokenizer drops white space and splits at it (checked on its description), a text's ids are those of its chunks
between ASCII white space, one after another; repeated chunks come from the cache, and new ones that are printable ASCII
go straight to the library's model piece by piece. Any other tokenizer encodes whole texts.
"""

from __future__ import annotations

import json
import re
import sys
import unicodedata
from array import array
from functools import lru_cache

import numpy as np
from tokenizers import Tokenizer

CACHE_CHUNKS = 450_000
_PLAIN = re.compile(rb"[!-~]+")
#: The split pattern under which the plain path holds, and its ASCII form.
_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
_SIMPLE = re.compile(rb"([A-Za-z]+)([!-/:-@\[-`{-~]*)")
_WORD = re.compile(r"(\w+)([!-/:-@\[-`{-~]*)")
_PIECES = re.compile(rb"'s|'t|'re|'ve|'m|'ll|'d|[a-z]+|[0-9]|[^\sa-z0-9]+")


#: Byte-level vocabularies write a byte as a visible character: itself where it is one, else the next free one from 256.
_SEEN = [*range(33, 127), *range(161, 173), *range(174, 256)]
_VISIBLE = {b: 256 + i for i, b in enumerate(b for b in range(256) if b not in _SEEN)}


class _Cache(dict):
    """Two generations: the older one is dropped when the younger is full."""

    def __init__(self, encode, most: int):
        self.encode, self.most, self.old = encode, most, {}

    def __missing__(self, chunk: bytes) -> bytes:
        ids = self.old.get(chunk)
        if ids is None:
            ids = self.encode(chunk)
        if len(self) >= self.most:
            self.old = dict(self)
            self.clear()
        if len(chunk) <= 64:
            self[chunk] = ids
        return ids


class TextTokenizer:
    def __init__(self, path: str, cache: int = CACHE_CHUNKS):
        self.tok = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            d = json.load(f)
        parts = (d.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
        norms = [x.get("type") for x in (d.get("normalizer") or {}).get("normalizers") or []]
        first = parts[0]
        self.by_chunk = first.get("type") == "Split" and first.get("pattern") == {"Regex": _SPLIT} and first.get("behavior") == "Removed" and first.get("invert") is True and norms == ["NFC", "Replace", "Lowercase"] and not any(t["lstrip"] or t["rstrip"] for t in d.get("added_tokens") or [])
        self.plain = self.by_chunk and [p.get("type") for p in parts[1:]] == ["ByteLevel"] and not parts[1].get("add_prefix_space")
        self.special = [t["content"].encode() for t in d.get("added_tokens") or []]
        self.dtype = np.dtype("<u2" if self.tok.get_vocab_size() <= 1 << 16 else "<u4")
        self.code, self.model = ("H", "L" if array("L").itemsize == 4 else "I")[self.dtype.itemsize == 4], self.tok.model
        self.cache = _Cache(self._chunk, cache)
        self.pieces = _Cache(self._piece, cache)

    def _piece(self, piece: bytes) -> bytes:
        ids = array(self.code, [t.id for t in self.model.tokenize(piece.decode())])
        return ids.tobytes() if sys.byteorder == "little" else ids.byteswap() or ids.tobytes()

    def _chunk(self, chunk: bytes) -> bytes:
        if not self.plain:
            return self._whole(chunk.decode())
        if m := _SIMPLE.fullmatch(chunk):
            word, tail = m.groups()
            return self.pieces[word.lower()] + self.pieces[tail] if tail else self.pieces[word.lower()]
        if _PLAIN.fullmatch(chunk) and not any(s in chunk for s in self.special):
            return b"".join([self.pieces[p] for p in _PIECES.findall(chunk.lower())])
        text = chunk.decode()
        if (m := _WORD.fullmatch(text)) and m[1].isalpha() and "\u03a3" not in text and unicodedata.is_normalized("NFC", m[1]) and (low := m[1].lower()).isalpha():
            word = self.pieces[low.encode().decode("latin-1").translate(_VISIBLE).encode()]
            return word + self.pieces[m[2].encode()] if m[2] else word
        return self._whole(text)

    def _whole(self, text: str) -> bytes:
        return np.array(self.tok.encode(text, add_special_tokens=False).ids, self.dtype).tobytes()

    def ids(self, text: str | None) -> bytes:
        """The ids as raw little-endian integers of `dtype`."""
        if not text:
            return b""
        return b"".join(map(self.cache.__getitem__, text.encode().split())) if self.by_chunk else self._whole(text)


@lru_cache(2)
def tokenizer(path: str, cache: int = CACHE_CHUNKS) -> TextTokenizer:
    """One a worker process; the path must be there on every machine."""
    return TextTokenizer(path, cache)


def widened(raw: bytes, dtype: np.dtype) -> bytes:
    """As little-endian unsigned 32-bit integers."""
    return np.frombuffer(raw, dtype).astype("<u4").tobytes()
