"""Benchmark decontamination: item-sized windows, SimHash, multi-index Hamming blocks, exact verification.

Words are runs of letters and digits of the lower-cased text, in any script; an ideograph or kana is a word of its own. An item of m
words, m being five or more, meets every window of m words of a document (the whole document where that is shorter); a shorter
item is found only in a document of fewer than five words that consists of it. A window's fingerprint has a bit for the sign of a sum of
signed bits over its five-word shingles, with their multiplicity, 256 in all. Items of one size have a multi-index: eight blocks of 32
bits. A fingerprint within `radius` bits of an item's is within radius // 8 bits of it on some block, so the blocks find every
item within the radius, and about a twelfth of the others; a block's keys are scanned by population count or, where they are many,
probed through the values of either half within half of that distance. What is found within the radius is verified by exact
weighted Jaccard similarity of the five-word shingles (as words, not hashes), at least 0.8.

The radius is that of the near-duplicate stage (`similar_radius`): the mean plus four deviations at 0.8 for the worst small sets.
Exact copies have distance zero and are never missed.

Windows that share no shingle with any item have similarity zero; a table of all item shingles skips them before
any fingerprint is made, without loss. Documents are read once, in a map without exchange. The items are taken in blocks
of bounded size, by text (`ITEM_BLOCK_BYTES`) and by shingles (`ITEM_BLOCK_SHINGLES`, 16 bytes each as shipped); more items than one
block holds take one further pass over the documents each.

Defined cases: null and empty texts and items match nothing; a text or item of fewer than five words is one shingle;
equal items match separately; repeated rows give repeated rows; empty tables give no rows; other columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import partial, reduce
from itertools import chain, combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan
from .bytescan import U64, Digests
from .common import chunks, plain_docs
from .near_dedup import similar_radius

SHINGLE, SIMILARITY = 5, 0.8
PRINT_WORDS, BLOCKS, MOST_SCANNED, MOST_STARTS = 4, 8, 1 << 14, 2048
RADIUS = similar_radius(SIMILARITY, 64 * PRINT_WORDS)
ITEM_BLOCK_BYTES, ITEM_BLOCK_SHINGLES = 8 << 20, 1 << 20
RESULT = "doc_id long, item_id long, similarity double, start_word long, n_window_words long"
#: Scripts that are written without spaces, kana and Han.
UNSPACED = "\u3040-\u30ff\u3400-\u4dbf\u4e00-\u9fff\uf900-\ufaff"
WORD = re.compile(f"[{UNSPACED}]|[^\\W_{UNSPACED}]+")


def words_of(text: bytes) -> list[bytes]:
    return [w.encode() for w in WORD.findall(text.decode("utf-8", "replace").lower())]


def _shingles(words: list[bytes]) -> Counter:
    k = min(SHINGLE, len(words))
    return Counter(tuple(words[i : i + k]) for i in range(len(words) - k + 1)) if words else Counter()


def weighted_similarity(a: Counter, b: Counter) -> float:
    """Sum of the lesser over sum of the greater multiplicities."""
    if not a or not b:
        return 0.0
    common = sum(min(n, b[x]) for x, n in a.items() if x in b)
    return common / (sum(a.values()) + sum(b.values()) - common)


def _bits(shingles: np.ndarray) -> np.ndarray:
    """(shingles, 256) signed bits of shingle hashes, as 0 and 1."""
    wide = np.stack([bytescan.mix(shingles ^ U64(bytescan.MIX_A * (j + 1) & (1 << 64) - 1)) for j in range(PRINT_WORDS)], axis=1)
    return np.unpackbits(wide.view(np.uint8).reshape(len(shingles), -1), axis=1, bitorder="little")


def window_prints(shingles: np.ndarray, starts: np.ndarray, span: int) -> np.ndarray:
    """(starts, 4) fingerprints of the windows of `span` shingles at these places."""
    sums = np.zeros((len(shingles) + 1, 64 * PRINT_WORDS), np.int32)
    np.cumsum(_bits(shingles), axis=0, dtype=np.int32, out=sums[1:])
    over = 2 * (sums[starts + span] - sums[starts]) > span
    return np.packbits(over, axis=1, bitorder="little").view(U64)


class MultiIndex:
    """Fingerprints of items of one size, found through blocks of 32 bits."""

    def __init__(self, prints: np.ndarray, radius: int, most_scanned: int = MOST_SCANNED):
        self.prints, self.radius, self.within = prints, radius, radius // BLOCKS
        blocks = np.ascontiguousarray(prints).view(np.uint32).reshape(len(prints), BLOCKS)
        self.blocks = [np.unique(blocks[:, b], return_inverse=True) for b in range(BLOCKS)]
        self.scanned = max(len(keys) for keys, _ in self.blocks) <= most_scanned
        flips = [sum(1 << i for i in c) for n in range(self.within // 2 + 1) for c in combinations(range(16), n)]
        self.flips = np.array([] if self.scanned else flips, np.uint32)
        self.halves = [] if self.scanned else [[self._half(keys, s) for s in (0, 16)] for keys, _ in self.blocks]

    @staticmethod
    def _half(keys: np.ndarray, shift: int) -> tuple[np.ndarray, np.ndarray]:
        """Places of the keys by the value of a half, and where each value begins."""
        half = keys >> np.uint32(shift) & np.uint32(0xFFFF)
        order = np.argsort(half, kind="stable")
        return order, np.searchsorted(half[order], np.arange((1 << 16) + 1))

    def _close(self, b: int, one: np.uint32) -> np.ndarray:
        """Places of the keys of block b within the block's distance, by probing: one half is within half of it."""
        found = []
        for shift, (order, begins) in zip((0, 16), self.halves[b], strict=True):
            half = (one >> np.uint32(shift) & np.uint32(0xFFFF)) ^ self.flips
            found += [order[x:y] for x, y in zip(begins[half].tolist(), begins[half + 1].tolist(), strict=True) if y > x]
        at = np.unique(np.concatenate(found)) if found else np.zeros(0, int)
        return at[np.bitwise_count(self.blocks[b][0][at] ^ one) <= self.within]

    def candidates(self, prints: np.ndarray) -> np.ndarray:
        """(prints, items): who agrees on some block within the block's distance."""
        mine = np.ascontiguousarray(prints).view(np.uint32).reshape(len(prints), BLOCKS)
        out = np.zeros((len(prints), len(self.prints)), bool)
        for b, (keys, of) in enumerate(self.blocks):
            if self.scanned:
                close = np.bitwise_count(keys ^ mine[:, b, None]) <= self.within
            else:
                close = np.zeros((len(prints), len(keys)), bool)
                for row, one in zip(close, mine[:, b], strict=True):
                    row[self._close(b, one)] = True
            out |= close[:, of]
        return out

    def near(self, prints: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (row of prints, item) within the radius."""
        rows, items = np.nonzero(self.candidates(prints))
        keep = np.bitwise_count(prints[rows] ^ self.prints[items]).sum(axis=1) <= self.radius
        return rows[keep], items[keep]


class Items:
    """Items of the benchmark, their shingles in one sorted table, and a multi-index for each item size."""

    def __init__(self, items: list[tuple[int, str]], radius: int = RADIUS):
        digests, pairs, by_size = Digests(8), [], defaultdict(list)
        self.ids, self.words = [], []
        for item_id, text in items:
            words = words_of((text or "").encode())
            if not words:
                continue
            n, m = len(self.ids), len(words)
            self.ids.append(item_id)
            self.words.append(words)
            g = bytescan.grams(digests.of(words)[:, 0], min(SHINGLE, m))
            pairs.append((np.unique(g), n))
            by_size[m].append((n, window_prints(g, np.zeros(1, int), len(g))))
        self.numbers = {m: np.array([n for n, _ in x]) for m, x in by_size.items()}
        self.index = {m: MultiIndex(np.concatenate([p for _, p in x]), radius) for m, x in by_size.items()}
        shingles = np.concatenate([g for g, _ in pairs]) if pairs else np.zeros(0, U64)
        owners = np.repeat([n for _, n in pairs], [len(g) for g, _ in pairs]) if pairs else np.zeros(0, int)
        order = np.argsort(shingles, kind="stable")
        self.shingles, self.owners = shingles[order], owners[order].astype(np.int32)
        self.held = np.zeros(1 << 20, bool)
        self.held[(self.shingles >> U64(44)).astype(np.int64)] = True
        self._counts: dict[int, Counter] = {}

    def holds(self, g: np.ndarray) -> np.ndarray:
        """Places in g of shingles that some item has."""
        at = np.flatnonzero(self.held[(g >> U64(44)).astype(np.int64)])
        place = np.minimum(np.searchsorted(self.shingles, g[at]), max(len(self.shingles) - 1, 0))
        return at[self.shingles[place] == g[at]] if len(self.shingles) else at[:0]

    def sizes(self, shingle: np.uint64) -> set[int]:
        a, b = np.searchsorted(self.shingles, shingle, "left"), np.searchsorted(self.shingles, shingle, "right")
        return {len(self.words[n]) for n in self.owners[a:b].tolist()}

    def counts(self, n: int) -> Counter:
        if n not in self._counts:
            self._counts[n] = _shingles(self.words[n])
        return self._counts[n]

    def matches(self, words: list[bytes], g: np.ndarray, hits: list[int]) -> dict[int, tuple[float, int, int]]:
        """By item: the best similarity, the window's first word and size. hits: positions of item shingles in g."""
        best: dict[int, tuple[float, int, int]] = {}
        places: dict[int, set[int]] = defaultdict(set)
        for p in hits:
            for m in self.sizes(g[p]):
                span = max(1, min(m, len(words)) - SHINGLE + 1)
                places[m].update(range(max(0, p - span + 1), min(p, max(0, len(g) - span)) + 1))
        for m, starts in places.items():
            span = max(1, min(m, len(words)) - SHINGLE + 1)
            order = np.array(sorted(starts))
            for run in np.split(order, np.flatnonzero(np.diff(order) > span) + 1):
                for part in np.split(run, range(MOST_STARTS, len(run), MOST_STARTS)):
                    lo = int(part[0])
                    rows, found = self.index[m].near(window_prints(g[lo : int(part[-1]) + span], part - lo, span))
                    for at, n in zip(part[rows].tolist(), self.numbers[m][found].tolist(), strict=True):
                        s = weighted_similarity(_shingles(words[at : at + m]), self.counts(n))
                        if s >= SIMILARITY and s > best.get(n, (0.0,))[0]:
                            best[n] = (s, at, min(m, len(words)))
        return best


def _match(batches: Iterator[pa.RecordBatch], items: Items) -> Iterator[pa.RecordBatch]:
    digests = Digests(8)
    for part, texts in chunks(batches):
        words = [words_of(t) for t in texts]
        first = np.cumsum([0, *map(len, words)])
        h = digests.of(chain.from_iterable(words))[:, 0]
        doc = np.repeat(np.arange(len(words)), np.diff(first))
        g = bytescan.grams(h, SHINGLE)
        at = items.holds(g)
        hits: dict[int, list[int]] = defaultdict(list)
        for p in at[bytescan.whole_runs(doc, SHINGLE)[at]].tolist():
            hits[int(doc[p])].append(p - int(first[doc[p]]))
        rows = []
        for d in sorted({*hits, *np.flatnonzero(np.diff(first) < SHINGLE).tolist()}):
            if not words[d]:
                continue
            own = bytescan.grams(h[first[d] : first[d + 1]], min(SHINGLE, len(words[d])))
            found = hits.get(d) or items.holds(own).tolist()
            if found:
                doc_id = part.column(0)[d].as_py()
                rows += [(doc_id, items.ids[n], *x) for n, x in sorted(items.matches(words[d], own, found).items())]
        kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64())
        columns = zip(*rows, strict=True) if rows else [[]] * 5
        yield pa.RecordBatch.from_arrays(
            [pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)],
            ["doc_id", "item_id", "similarity", "start_word", "n_window_words"],
        )


def _item_blocks(benchmark: DataFrame) -> Iterator[list[tuple[int, str]]]:
    held, size, shingles = [], 0, 0
    for r in benchmark.select("item_id", "text").toLocalIterator():
        raw = (r["text"] or "").encode()
        n, m = len(raw), len(words_of(raw))
        if held and (size + n > ITEM_BLOCK_BYTES or shingles + m > ITEM_BLOCK_SHINGLES):
            yield held
            held, size, shingles = [], 0, 0
        held.append((r["item_id"], r["text"]))
        size, shingles = size + n, shingles + m
    yield held


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, similarity (the best window's), start_word, n_window_words for docs(doc_id, text)."""
    docs = plain_docs(docs, "doc_id", "text")
    found = [docs.mapInArrow(partial(_match, items=Items(block)), RESULT) for block in _item_blocks(benchmark)]
    return reduce(DataFrame.union, found)


def decontaminate(docs: DataFrame, benchmark: DataFrame, row: str) -> DataFrame:
    """docs without the rows (named by the unique long column `row`) that hold an item."""
    keyed = docs.select(F.col(row).alias("doc_id"), "text")
    bad = contaminated(keyed, benchmark).select(F.col("doc_id").alias("_bad")).distinct()
    return docs.join(bad, docs[row] == bad["_bad"], "left_anti")
