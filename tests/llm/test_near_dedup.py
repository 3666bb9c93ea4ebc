"""The pipeline's near-duplicate groups against brute force over exact shingle similarity."""

from __future__ import annotations

from collections import defaultdict
from itertools import combinations

import numpy as np
from pyspark.sql import functions as F

from synopsis_engine.llm import near_dedup

from ..conftest import MEDIUM


def shingles(text: str | None) -> frozenset:
    w = (text or "").encode().lower().split()
    k = min(5, len(w))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if w else frozenset()


def brute_force(rows: list[tuple[int, str | None]]) -> set[frozenset]:
    """Groups of ids connected by pairs of similarity 0.8 or more; texts without words are one group."""
    sets, held, root = {i: shingles(t) for i, t in rows}, defaultdict(list), {i: i for i, _ in rows}

    def find(x: int) -> int:
        while root[x] != x:
            x = root[x]
        return x

    for i, s in sets.items():
        for x in s or [None]:
            held[x].append(i)
    for i, j in {p for ids in held.values() for p in combinations(ids, 2)}:
        a, b = sets[i], sets[j]
        if not a | b or 5 * len(a & b) >= 4 * len(a | b):
            root[find(i)] = find(j)
    groups = defaultdict(set)
    for i in sets:
        groups[find(i)].add(i)
    return {frozenset(g) for g in groups.values()}


def planted() -> list[tuple[int, str | None]]:
    """Pairs just above and below 0.8, sizes of few shingles, and a chain whose ends are unlike each other."""
    rng, out = np.random.default_rng(5), []
    word = lambda: f"w{rng.integers(10**9)}"
    for n in range(150):
        base = [word() for _ in range(204)]
        for changed in (0, 22 if n % 2 else 24):
            out.append((10**6 + len(out), " ".join(base[: 204 - changed] + [word() for _ in range(changed)])))
    for _ in range(40):
        base = [word() for _ in range(9)]
        out += [(10**6 + len(out) + e, " ".join(base[: 8 + e])) for e in (0, 1)]
    chain = [word() for _ in range(300)]
    for step in range(8):
        out.append((10**6 + len(out), " ".join(chain[20 * step : 20 * step + 204 - step % 2])))
    return [*out, (2 * 10**6, None), (2 * 10**6 + 1, ""), (2 * 10**6 + 2, " \n")]


def test_similar_groups_equal_brute_force(spark):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "text")
    docs = docs.union(spark.createDataFrame(planted(), "doc_id long, text string")).withColumn("_row", F.monotonically_increasing_id()).cache()
    rows = {r["_row"]: r["text"] for r in docs.collect()}
    got = defaultdict(set)
    for r in near_dedup.similar_groups(docs, "_row").collect():
        got[r["component_id"]].add(r["row"])
    want = brute_force(list(rows.items()))
    mine = {frozenset(g) for g in got.values()}
    assert mine == want, (len(mine - want), len(want - mine), [sorted(g) for g in list(mine ^ want)[:4]])


def test_exact_links_are_a_forest():
    sets = [np.arange(a, a + n).astype(np.uint64) for a, n in ((0, 10), (1, 10), (2, 10), (50, 4), (50, 5), (0, 0), (0, 0), (90, 1))]
    links = near_dedup.exact_links(sets, 0.8)
    assert sorted(sorted(x) for x in links) in ([[0, 1], [1, 2], [3, 4]], [[0, 1], [0, 2], [3, 4]])
