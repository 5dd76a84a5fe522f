"""Vectorised word hashing over UTF-8 bytes (numpy only).

A word is a maximal run of member bytes of an :class:`Alphabet`; A-Z count as
a-z.  Because every non-ASCII character consists of bytes >= 0x80, classes that
treat all non-ASCII characters alike can be decided byte by byte.

Word hash: a polynomial in the word's bytes, each byte replaced by a fixed
64-bit value, modulo 2**64, then mixed.  Equal words always hash alike on every
machine; different words collide with a chance of about 2**-64.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective avalanche of 64-bit values (the public splitmix64 finaliser)."""
    x = x.astype(U64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_powers = np.ones(1, U64)


def powers(n: int) -> np.ndarray:
    """The first n powers of the hash base; grown as needed and kept."""
    global _powers
    while len(_powers) < n:
        step = U64(pow(_BASE, len(_powers), 1 << 64))
        _powers = np.concatenate([_powers, _powers * step])
    return _powers[:n]


class Alphabet:
    """Which bytes form words, and the value of each byte after lower-casing A-Z."""

    def __init__(self, member: np.ndarray) -> None:
        lower = np.arange(256)
        lower[65:91] += 32
        self.member = member
        self.value = mix64((np.arange(1, 257, dtype=U64) * U64(0xD6E8FEB86659FD93)))[lower]


def _members(*ranges: tuple[int, int]) -> np.ndarray:
    m = np.zeros(256, bool)
    for lo, hi in ranges:
        m[lo : hi + 1] = True
    return m


#: everything but space and U+0009..U+000D
BLANK_SEPARATED = Alphabet(~_members((0x20, 0x20), (0x09, 0x0D)))
#: digits, letters and everything beyond ASCII
ALNUM = Alphabet(_members((0x30, 0x39), (0x41, 0x5A), (0x61, 0x7A), (0x80, 0xFF)))


def word_spans(raw: bytes, kind: Alphabet) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of raw, and start and end offset of each word."""
    b = np.frombuffer(raw, np.uint8)
    m = np.zeros(len(b) + 2, np.int8)
    m[1:-1] = kind.member[b]
    edges = np.flatnonzero(m[1:] != m[:-1])
    return b, edges[0::2], edges[1::2]


#: bytes that are worked on at once; longer texts go piece by piece, so memory does not follow them
PIECE = 1 << 19


def pieces(raw: bytes, kind: Alphabet) -> Iterator[bytes]:
    """raw in pieces of about PIECE bytes, cut where no word is cut; a longer word makes a longer piece."""
    at = 0
    while len(raw) - at > PIECE:
        end = at + PIECE
        while True:
            outside = np.flatnonzero(~kind.member[np.frombuffer(raw, np.uint8, min(4096, len(raw) - end), end)])
            if len(outside):
                end += int(outside[0])
                break
            end += 4096
            if end >= len(raw):
                end = len(raw)
                break
        yield raw[at:end]
        at = end
    yield raw[at:]


def word_hashes(raw: bytes, kind: Alphabet) -> np.ndarray:
    """64-bit hash of each word of raw, in order."""
    if len(raw) <= PIECE:
        return _word_hashes(raw, kind)
    return np.concatenate([_word_hashes(x, kind) for x in pieces(raw, kind)])


def _word_hashes(raw: bytes, kind: Alphabet) -> np.ndarray:
    b, starts, ends = word_spans(raw, kind)
    if not len(starts):
        return np.empty(0, U64)
    lens = ends - starts
    first = np.cumsum(lens) - lens
    at = np.arange(first[-1] + lens[-1]) - np.repeat(first, lens)
    chars = kind.value[b[kind.member[b]]] * powers(int(lens.max()))[at]
    return mix64(np.add.reduceat(chars, first))


def window_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of every run of k consecutive words; empty if there are fewer."""
    n = len(words) - k + 1
    if n <= 0:
        return np.empty(0, U64)
    p = powers(k)
    acc = words[:n] * p[0]
    for i in range(1, k):
        acc += words[i : i + n] * p[i]
    return mix64(acc + U64(k))


def shingle_set(text: str | None, k: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the k-word shingles of a text.

    Fewer than k words: the whole sequence is the only shingle; no words or a
    null text: empty.
    """
    if not text:
        return np.empty(0, U64)
    words = word_hashes(text.encode("utf-8", "surrogatepass"), BLANK_SEPARATED)
    if not len(words):
        return words
    return np.unique(window_hashes(words, min(k, len(words))))
