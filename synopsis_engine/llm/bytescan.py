"""Vectorised scans over UTF-8 bytes: word boundaries and rolling hashes without a Python loop per word."""

from __future__ import annotations

from collections.abc import Iterable
from functools import lru_cache
from hashlib import blake2b

import numpy as np

U64 = np.uint64
#: Odd multipliers of the rolling hashes and of the finaliser.
BYTE_BASE, GRAM_BASE, CHECK_BASE = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xC2B2AE3D27D4EB4F
MIX_A, MIX_B = 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53
BLOCK = 1 << 15


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U64(33))
    x *= U64(MIX_A)
    x ^= x >> U64(33)
    x *= U64(MIX_B)
    x ^= x >> U64(33)
    return x


@lru_cache(maxsize=4)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the byte base and of its inverse modulo 2**64."""
    forward, back = np.full(n + 1, BYTE_BASE, U64), np.full(n + 1, pow(BYTE_BASE, -1, 1 << 64), U64)
    forward[0] = back[0] = 1
    return np.cumprod(forward, dtype=U64), np.cumprod(back, dtype=U64)


def word_table(separators: bytes | None = None) -> np.ndarray:
    """True for bytes inside words: all but the separators, or (None) letters, digits and non-ASCII bytes."""
    if separators is None:
        inside = np.zeros(256, bool)
        inside[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
    else:
        inside = np.ones(256, bool)
        inside[list(separators)] = False
    return inside


SPACED = word_table(b" \t\n\v\f\r")
LETTERED = word_table()


class Digests(dict):
    """Cryptographic digests of words, `size` bytes each; starts anew once it holds `most`."""

    def __init__(self, size: int, most: int = 1 << 16):
        super().__init__()
        self.size, self.most = size, most

    def __missing__(self, word: bytes) -> bytes:
        if len(self) >= self.most:
            self.clear()
        out = self[word] = blake2b(word, digest_size=self.size).digest()
        return out

    def of(self, words: Iterable[bytes]) -> np.ndarray:
        """(words, size / 8) numbers of 64 bits."""
        return np.frombuffer(b"".join(map(self.__getitem__, words)), U64).reshape(-1, self.size // 8)


class Scan:
    """Words of several texts joined by line feeds: `start`, `end` in `raw`, and `doc`, the text of each word."""

    def __init__(self, texts: list[bytes], inside: np.ndarray):
        self.raw = b"\n".join(texts)
        self.buf = np.frombuffer(self.raw, np.uint8)
        held = inside[self.buf] if len(self.buf) else np.zeros(0, bool)
        edge = np.flatnonzero(held[1:] != held[:-1]) + 1
        if len(held) and held[0]:
            edge = np.concatenate(([0], edge))
        if len(held) and held[-1]:
            edge = np.append(edge, len(held))
        self.start, self.end = edge[::2], edge[1::2]
        self.doc_end = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
        self.doc = np.searchsorted(self.doc_end, self.start, side="right")
        #: words before each text, and after the last
        self.first = np.searchsorted(self.start, np.concatenate(([0], self.doc_end)))

    def words(self, lo: int, hi: int) -> list[bytes]:
        return [self.raw[s:e] for s, e in zip(self.start[lo:hi].tolist(), self.end[lo:hi].tolist(), strict=True)]

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word, from prefix sums of a polynomial in odd base."""
        out, at, n = np.empty(len(self.start), U64), 0, len(self.start)
        while at < n:
            base = self.start[at]
            to = max(at + 1, int(np.searchsorted(self.end, base + BLOCK, side="right")))
            part = self.buf[base : self.end[to - 1]]
            forward, back = _powers(max(BLOCK, 1 << int(len(part)).bit_length()))
            prefix = np.zeros(len(part) + 1, U64)
            np.cumsum((part.astype(U64) + U64(1)) * forward[: len(part)], out=prefix[1:])
            s, e = self.start[at:to] - base, self.end[at:to] - base
            out[at:to] = mix((prefix[e] - prefix[s]) * back[s] + (e - s).astype(U64) * U64(GRAM_BASE))
            at = to
        return out


def grams(words: np.ndarray, k: int, base: int = GRAM_BASE) -> np.ndarray:
    """Hashes of all runs of k consecutive words; empty where there are fewer."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, U64)
    out = words[:n].copy()
    for j in range(1, k):
        out *= U64(base)
        out += words[j : j + n]
    return mix(out)


def whole_runs(doc: np.ndarray, k: int) -> np.ndarray:
    """True for each run of k words that lies in one text."""
    n = len(doc) - k + 1
    return doc[:n] == doc[k - 1 :] if n > 0 else np.zeros(0, bool)
