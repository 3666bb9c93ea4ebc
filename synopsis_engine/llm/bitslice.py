"""Hamming links between fingerprints by bit-sliced comparison.

Fingerprints stand as bit planes: word j of plane p holds bit p of 64 fingerprints. Comparing one fingerprint with
64 others takes one exclusive-or a plane, and the 64 distances grow together in bit-sliced counters by carry-save
steps. Counters start at 2**k - 1 - radius, so a carry out of the top bit says "beyond the radius"; a block of lanes is
abandoned once every lane has carried out.
"""

from __future__ import annotations

import numpy as np

U64 = np.uint64
FULL = U64(0xFFFFFFFFFFFFFFFF)
#: planes between looks at whether a block can be abandoned; words of a block
LOOK, BLOCK_WORDS = 8, 256
#: fingerprints that are compared with a block at once
QUERIES = 64
#: groups up to this size are compared pair by pair in lanes that run over many groups
SMALL = 8


def to_planes(rows: np.ndarray) -> np.ndarray:
    """(n, k) words of 64 bits to (64 k, ceil(n / 64)) words: bit planes."""
    n = len(rows)
    if not n:
        return np.zeros((rows.shape[1] * 64, 0), U64)
    bits = np.unpackbits(np.ascontiguousarray(rows).view(np.uint8).reshape(n, -1), axis=1, bitorder="little")
    packed = np.packbits(bits.T, axis=1, bitorder="little")
    wide = np.zeros((packed.shape[0], -(-n // 64) * 8), np.uint8)
    wide[:, : packed.shape[1]] = packed
    return wide.view(U64)


def _lanes(mask: np.ndarray, n: int) -> np.ndarray:
    return np.unpackbits(mask.view(np.uint8), count=n, bitorder="little").astype(bool)


def _within(planes: np.ndarray, flips: np.ndarray, radius: int) -> np.ndarray:
    """(queries, words): lanes whose set bits number at most radius, after flipping the planes that flips (planes,
    queries) names for each query."""
    n, q = flips.shape
    out = np.zeros((q, planes.shape[1]), U64)
    k = max(1, int(radius + 1).bit_length())
    start = (1 << k) - 1 - radius
    for a in range(0, planes.shape[1], BLOCK_WORDS):
        block = planes[:, a : a + BLOCK_WORDS]
        shape = (q, block.shape[1])
        count = [np.full(shape, FULL if start >> j & 1 else U64(0), U64) for j in range(k)]
        beyond, carry, spare = (np.zeros(shape, U64) for _ in range(3))
        for p in range(n):
            np.bitwise_xor(block[p], flips[p][:, None], out=carry)
            for j in range(k):
                np.bitwise_and(count[j], carry, out=spare)
                np.bitwise_xor(count[j], carry, out=count[j])
                carry, spare = spare, carry
            np.bitwise_or(beyond, carry, out=beyond)
            if p % LOOK == LOOK - 1 and p + 1 > radius and (beyond == FULL).all():
                break
        np.bitwise_not(beyond, out=out[:, a : a + BLOCK_WORDS])
    return out


def near(planes: np.ndarray, some: np.ndarray, n: int, radius: int) -> np.ndarray:
    """(queries, n): which of the n fingerprints in planes are within radius of each row of `some` (queries, k)."""
    bits = np.unpackbits(np.ascontiguousarray(some).view(np.uint8).reshape(len(some), -1), axis=1, bitorder="little")
    mask = _within(planes, np.where(bits.T, FULL, U64(0)), radius)
    return np.unpackbits(mask.view(np.uint8).reshape(len(some), -1), axis=1, count=n, bitorder="little").astype(bool)


def near_pairs(a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Which rows of a are within radius of the same row of b."""
    if not len(a):
        return np.zeros(0, bool)
    planes = to_planes(a ^ b)
    return _lanes(_within(planes, np.zeros((len(planes), 1), U64), radius)[0], len(a))


def forest(rows: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links (i, j) that connect what is connected within radius: a spanning forest.

    Trees grow one after the other. Up to QUERIES rows of a tree are compared at once with the rows that no tree holds
    yet; found rows leave the lanes, so a large group of near copies costs a scan a row over ever fewer lanes. Seeds are
    compared in the same number: those without any neighbour are done together, the first other one starts a tree, and
    the rest go back.
    """
    links: list[tuple[int, int]] = []
    held, planes = np.arange(len(rows)), to_planes(rows)
    free, queue = np.ones(len(rows), bool), []
    while free.any():
        if queue:
            tile, queue = np.array(queue[:QUERIES]), queue[QUERIES:]
            hits = near(planes, rows[tile], len(held), radius) & free
        else:
            seeds = np.flatnonzero(free)[:QUERIES]
            hits = near(planes, rows[held[seeds]], len(held), radius) & free
            hits[np.arange(len(seeds)), seeds] = False
            linked = np.flatnonzero(hits.any(axis=1))
            free[seeds if not len(linked) else np.setdiff1d(seeds, seeds[linked[1:]])] = False
            tile, hits = held[seeds[linked[:1]]], hits[linked[:1]] & free
        found = np.flatnonzero(hits.any(axis=0)) if len(tile) else np.zeros(0, int)
        if len(found):
            by = tile[hits[:, found].argmax(axis=0)]
            links += list(zip(by.tolist(), held[found].tolist(), strict=True))
            free[found] = False
            queue += held[found].tolist()
        if len(held) > 256 and 2 * np.count_nonzero(free) < len(held):
            held = held[free]
            planes, free = to_planes(rows[held]), np.ones(len(held), bool)
    return links


def group_links(group: np.ndarray, rows: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Links between rows of equal `group` (sorted), as two arrays of positions."""
    n = len(group)
    edge = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1], [True]))) if n else np.zeros(1, int)
    size = np.diff(edge)
    by_row = np.repeat(size, size)
    small = np.flatnonzero((by_row > 1) & (by_row <= SMALL))
    left, right = [], []
    for lag in range(1, min(SMALL, len(small))):
        i, j = small[:-lag], small[lag:]
        same = (j - i == lag) & (group[i] == group[j])
        i, j = i[same], j[same]
        hit = near_pairs(rows[i], rows[j], radius)
        left.append(i[hit])
        right.append(j[hit])
    for g in np.flatnonzero(size > SMALL):
        found = np.array(forest(rows[edge[g] : edge[g + 1]], radius), int).reshape(-1, 2) + edge[g]
        left.append(found[:, 0])
        right.append(found[:, 1])
    none = np.zeros(0, int)
    return np.concatenate([none, *left]), np.concatenate([none, *right])
