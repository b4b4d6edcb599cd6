"""Vectorised word spans, 64-bit word and word-window hashes over UTF-8 buffers, and codes that are as exact as the words.

A word is hashed in blocks of eight bytes, each mixed in before the next, so words of up to eight bytes of one length never
collide and longer ones have no algebra to collide by; what is left of a word beyond `LONG` bytes goes through BLAKE2. Windows
combine the words' hashes linearly and mix. Hashes choose candidates; where an answer hangs on equality, `word_codes` and
`window_codes` compare the words themselves, and `name` is a 128-bit BLAKE2 digest of a whole word sequence.
"""

from __future__ import annotations

from hashlib import blake2b

import numpy as np

U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix64's shifts and multipliers)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _stream(seed: int, n: int) -> np.ndarray:
    return mix((np.arange(1, n + 1, dtype=U) + U(seed)) * U(0x9E3779B97F4A7C15))


_STEPS = _stream(13, 4096) | U(1)
_MASK = np.array([0, *((1 << (8 * i)) - 1 for i in range(1, 9))], U)
_LEN, _ODD = U(0xD6E8FEB86659FD93), U(0xC2B2AE3D27D4EB4F)
#: Bytes of a word that are worked in blocks.
LONG = 128

#: Separators of the two word definitions, and the byte map that lower-cases A-Z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
ASCII_SEP = np.array([b <= 0x2F or 0x3A <= b <= 0x60 or 0x7B <= b <= 0x7F for b in LOWER.tolist()])
SPACE_SEP = np.array([b == 0x20 or 0x09 <= b <= 0x0D for b in range(256)])
#: bytes.translate tables: lower-cased A-Z alone, and with a space for each separator.
TO_LOWER = LOWER.tobytes()
TO_WORDS = bytes(32 if ASCII_SEP[b] else int(LOWER[b]) for b in range(256))


def _eights(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on as one number; beyond the end they are 0."""
    pad = np.zeros(len(buf) + 8, np.uint8)
    pad[: len(buf)] = buf
    return np.ndarray(len(buf) + 1, "<u8", pad.data, strides=(1,))


def spans(buf: np.ndarray, off: np.ndarray, sep: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word starts and ends (byte positions) and the n+1 word bounds of the documents; no word crosses a document."""
    w = np.zeros(len(buf) + 2, bool)
    np.logical_not(sep[buf], out=w[1:-1])
    if not len(buf):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    first = w[1:-1] & ~w[:-2]
    last = w[1:-1] & ~w[2:]
    at = off[1:-1]
    at = at[(at > 0) & (at < len(buf))]
    first[at] = w[1:-1][at]
    last[at - 1] = w[1:-1][at - 1]
    starts = np.flatnonzero(first)
    return starts, np.flatnonzero(last) + 1, np.searchsorted(starts, off)


def hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool) -> np.ndarray:
    if not len(starts):
        return np.zeros(0, U)
    if lower:
        buf = LOWER[buf]
    eights, n = _eights(buf), ends - starts
    h = mix((eights[starts] & _MASK[np.minimum(n, 8)]) + n.astype(U) * _LEN)
    at, j = np.flatnonzero(n > 8), 8
    while len(at) and j < LONG:
        h[at] = mix(h[at] * _ODD + (eights[starts[at] + j] & _MASK[np.minimum(n[at] - j, 8)]))
        j += 8
        at = at[n[at] > j]
    for i in at.tolist():
        rest = int.from_bytes(blake2b(buf[starts[i] + LONG : ends[i]], digest_size=8).digest(), "little")
        h[i] = mix(h[i : i + 1] * _ODD + U(rest))[0]
    return h


def word_codes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Codes of which two are equal exactly if the words are: the hashes, unless different words of the buffer share one."""
    o = np.argsort(h)
    a, n = o[:-1][h[o[1:]] == h[o[:-1]]], ends - starts
    b = o[1:][h[o[1:]] == h[o[:-1]]]
    clash = bool((n[a] != n[b]).any())
    eights, j = _eights(buf), 0
    while len(a) and not clash and j < LONG:
        clash = bool((((eights[starts[a] + j] ^ eights[starts[b] + j]) & _MASK[np.minimum(n[a] - j, 8)]) != 0).any())
        j += 8
        long = n[a] > j
        a, b = a[long], b[long]
    clash = clash or any(not np.array_equal(buf[starts[x] : ends[x]], buf[starts[y] : ends[y]]) for x, y in zip(a.tolist(), b.tolist(), strict=True))
    if not clash:
        return h
    known: dict[bytes, int] = {}
    return np.array([known.setdefault(buf[x:y].tobytes(), len(known)) for x, y in zip(starts.tolist(), ends.tolist(), strict=True)], U)


def window_codes(codes: np.ndarray, at: np.ndarray, k: int) -> np.ndarray:
    """Codes of the k-word windows from `at` on, of which two are equal exactly if the windows' words are."""
    if not len(at):
        return np.zeros(0, U)
    w = windows(codes, k)[at]
    o = np.argsort(w)
    same = w[o[1:]] == w[o[:-1]]
    a, b = at[o[:-1][same]], at[o[1:][same]]
    if all(np.array_equal(codes[a + j], codes[b + j]) for j in range(k)):
        return w
    return np.unique(codes[at[:, None] + np.arange(k)], axis=0, return_inverse=True)[1].reshape(-1).astype(U)


def name(words: list[bytes]) -> tuple[int, int]:
    """A 128-bit digest of a word sequence, as two signed numbers; no words: zeros."""
    if not words:
        return 0, 0
    d = blake2b(b" ".join(words), digest_size=16).digest()
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)


def windows(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-word windows that start at each of the first len(h)-k+1 words."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    out = h[:n] * _STEPS[0]
    for j in range(1, k):
        out += h[j : j + n] * _STEPS[j]
    return mix(out + U(k))


def whole(h: np.ndarray) -> np.uint64:
    """Hash of a whole word sequence, equal to that of a window of its length."""
    return windows(h, len(h))[0] if len(h) <= len(_STEPS) else U(np.bitwise_xor.reduce(mix(h + _stream(14, len(h)))))
