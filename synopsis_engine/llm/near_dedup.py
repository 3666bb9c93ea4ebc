"""SimHash near-duplicates: groups of documents whose fingerprints are linked within a Hamming radius.

Two settings of one method:

* `fingerprint_groups`: 64-bit fingerprints of three-word shingles (XXH64, seed 42), radius 2. Fingerprints that differ
  in at most two bits agree on two of four 16-bit blocks, so six tables of block pairs hold every link: none is lost.
* `similar_groups`: for documents of a similarity of 0.8 or more on five-word shingles. Fingerprints have 256 bits and
  the radius covers that similarity (`similar_radius`); tables are keyed by the least value of each of eight hashes
  over the shingles, and two documents of similarity s share none of the eight with probability (1 - s) ** 8, which is
  under three in a million at 0.8. Fingerprints only say which texts have to be compared: what they connect is grouped
  again by the exact Jaccard similarity of the distinct shingles (`exact_links`), all members of a group being
  comparable with each other, so that no link depends on which Hamming links were found first.

Equal fingerprints are one node from the start (partial aggregation before the exchange), so copies cost no links. In a
table, rows of one key are compared bit-sliced (`bitslice`). Keys with more than `hot` fingerprints are dealt again: for
radius 2 by the bits outside the key, of which one third must agree; for the wide tables by each of the other least hashes.
A node is ordered by its least id, so that the root of a component is the id of the group, and no group is gathered for it.

Defined cases: null and empty texts have fingerprint zero and are linked like any other; a text of fewer words than
a shingle has is one shingle; a null id never becomes a component's id unless all its ids are null; repeated
rows give repeated rows; an empty table gives none; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bytescan
from .bitslice import group_links
from .bytescan import U64
from .common import chunks, cut, plain_docs, shuffle_width
from .components import components

SEED, SHINGLE, RADIUS = 42, 3, 2
HOT = 4096
WIDE_WORDS, WIDE_SHINGLE, WIDE_SIMILARITY, WIDE_KEYS = 4, 5, 0.8, 8


def shingle_hashes(words: list[bytes], k: int) -> np.ndarray:
    """XXH64 of each run of k words, joined by one space; of all words if they are fewer."""
    if not words:
        return np.zeros(0, U64)
    line = b" ".join(words)
    ends, at = [], -1
    for w in words:
        at += len(w) + 1
        ends.append(at)
    starts = [0, *[e + 1 for e in ends[:-1]]]
    digest = xxhash.xxh64_intdigest
    return np.array([digest(line[s:e], SEED) for s, e in zip(starts, ends[k - 1 :] or ends[-1:], strict=False)], U64)


def majority(h: np.ndarray) -> np.ndarray:
    """Words of 64 bits, each bit set if over half of the rows of h (n, k) have it."""
    if not len(h):
        return np.zeros(h.shape[1] if h.ndim > 1 else 1, U64)
    bits = np.unpackbits(np.ascontiguousarray(h).view(np.uint8).reshape(len(h), -1), axis=1, bitorder="little")
    return np.packbits(2 * bits.sum(axis=0, dtype=np.int64) > len(h), bitorder="little").view(U64)


def fingerprint(text: bytes, k: int = SHINGLE) -> int:
    return int(majority(shingle_hashes(text.lower().split(), k)[:, None])[0])


def _fingerprints(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    for part, texts in chunks(batches):
        fp = np.array([fingerprint(t, k) for t in texts], U64).view(np.int64)
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array(fp)], ["doc_id", "fp"])


def _block_pairs() -> list[tuple[int, int, list[int]]]:
    """The six pairs of 16-bit blocks, each with the blocks outside it."""
    pairs = [(i, j) for i in range(4) for j in range(i + 1, 4)]
    return [(i, j, [b for b in range(4) if b not in (i, j)]) for i, j in pairs]


def _bits(fp: Column, at: int, n: int) -> Column:
    return F.shiftrightunsigned(fp, at).bitwiseAND(F.lit((1 << n) - 1).cast("long"))


def _table_keys(fp: Column) -> Column:
    """Keys (table, block, block) of a 64-bit fingerprint, as strings of three numbers."""
    return F.array(
        *[
            F.struct(
                (F.lit(t).cast("long") * (1 << 32) + _bits(fp, 16 * i, 16) * 65536 + _bits(fp, 16 * j, 16)).alias("key"),
                F.lit(0).cast("long").alias("part"),
                (_bits(fp, 16 * a, 16) * 65536 + _bits(fp, 16 * b, 16)).alias("rest"),
            )
            for t, (i, j, (a, b)) in enumerate(_block_pairs())
        ]
    )


def _narrow_tables(nodes: DataFrame, hot: int) -> DataFrame:
    """fp, node, key, part: rows that a link within two bits shares with its other end."""
    rows = nodes.select("fp", "node", F.explode(_table_keys(F.col("fp"))).alias("x")).select("fp", "node", "x.*")
    crowd = rows.groupBy("key").count().where(F.col("count") > hot).select("key", F.lit(True).alias("hot"))
    thirds = F.array(
        *[F.lit((p + 1) << 16).cast("long") + _bits(F.col("rest"), s, n) for p, (s, n) in enumerate(((0, 11), (11, 11), (22, 10)))]
    )
    parts = F.when(F.col("hot"), thirds).otherwise(F.array(F.col("part")))
    return rows.join(crowd, "key", "left").select("fp", "node", "key", F.explode(parts).alias("part"))


def _wide_tables(nodes: DataFrame, hot: int) -> DataFrame:
    """fp, node, key, part: a row for each least hash. Rows of a crowded one are dealt again by each of the other least hashes,
    of which two texts of similarity s share none with probability (1 - s) ** 7."""
    rows = nodes.select("fp", "node", "least_hashes", F.posexplode("least_hashes").alias("part", "key"))
    rows = rows.withColumn("part", F.col("part").cast("long"))
    crowd = rows.groupBy("part", "key").count().where(F.col("count") > hot).select("part", "key", F.lit(True).alias("hot"))
    others = F.filter(F.transform("least_hashes", lambda x, j: F.struct(j.alias("j"), F.xxhash64("key", x).alias("key"))), lambda x: x["j"] != F.col("part"))
    again = F.transform(others, lambda x: F.struct(x["key"].alias("key"), ((F.col("part") + 1) * WIDE_KEYS + x["j"]).alias("part")))
    keys = F.when(F.col("hot"), again).otherwise(F.array(F.struct("key", "part")))
    return rows.join(crowd, ["part", "key"], "left").select("fp", "node", F.explode(keys).alias("x")).select("fp", "node", "x.*")


def _links(batches: Iterator[pa.RecordBatch], radius: int, words: int) -> Iterator[pa.RecordBatch]:
    """Links between nodes in a partition sorted by (key, part, fp); a group may go on in the next batch."""
    rest = None

    def out(key: np.ndarray, fp: np.ndarray, node: pa.Array) -> pa.RecordBatch:
        group = np.cumsum(np.concatenate(([0], (key[1:] != key[:-1]).any(axis=1)))) if len(key) else np.zeros(0, int)
        a, b = group_links(group, fp, radius)
        return pa.RecordBatch.from_arrays([node.take(pa.array(a)), node.take(pa.array(b))], ["u", "v"])

    for batch in batches:
        raw, node = batch.column(0), batch.column(3)
        if words == 1:
            fp = raw.to_numpy(zero_copy_only=False).astype(np.int64).view(U64)[:, None]
        else:
            fp = np.frombuffer(b"".join(x[: 8 * words] for x in raw.to_pylist()), U64).reshape(-1, words)
        key = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in (1, 2)], axis=1)
        if rest is not None:
            key, fp, node = np.concatenate((rest[0], key)), np.concatenate((rest[1], fp)), pa.concat_arrays([rest[2], node])
        if not len(key):
            continue
        last = int(np.flatnonzero((key[1:] != key[:-1]).any(axis=1))[-1]) + 1 if (key[1:] != key[:-1]).any() else 0
        if last:
            yield out(key[:last], fp[:last], node.slice(0, last))
        rest = (key[last:], fp[last:], node.slice(last))
    if rest is not None:
        yield out(*rest)


def _linked(tables: DataFrame, radius: int, words: int, width: int) -> DataFrame:
    dealt = tables.select("fp", "key", "part", "node").repartition(width, "key", "part").sortWithinPartitions("key", "part", "fp")
    kind = tables.schema["node"].dataType.simpleString()
    return dealt.mapInArrow(partial(_links, radius=radius, words=words), f"u {kind}, v {kind}")


def _grouped(prints: DataFrame, nodes: DataFrame, links: DataFrame) -> DataFrame:
    """prints with component_id, the least node that its own is connected with.

    A node is ordered by its least id, so that the root of a component is its id: no group of a component is ever gathered.
    """
    found = components(links).withColumnRenamed("node", "_node")
    by_print = nodes.join(found, F.col("node") == F.col("_node"), "left").select("fp", F.coalesce("root", "node").alias("component_id"))
    return prints.join(by_print, "fp")


def fingerprint_groups(docs: DataFrame, hot: int = HOT) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id for each row of docs(doc_id, text)."""
    docs, width = plain_docs(docs, "doc_id", "text"), shuffle_width(docs.sparkSession)
    prints = cut(docs.mapInArrow(partial(_fingerprints, k=SHINGLE), "doc_id long, fp long"))
    order = F.struct(F.min("doc_id").isNull().alias("none"), F.min("doc_id").alias("id"), F.col("fp").alias("print"))
    nodes = cut(prints.groupBy("fp").agg(order.alias("node")))
    links = _linked(_narrow_tables(nodes, hot), RADIUS, 1, width)
    out = _grouped(prints, nodes, links)
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component_id.id").alias("component_id"))


def similar_radius(similarity: float = WIDE_SIMILARITY, bits: int = 64 * WIDE_WORDS) -> int:
    """Bits that differ between fingerprints of shingle sets of this Jaccard similarity: the mean plus four deviations.

    Sets of few shingles differ in more bits than large ones do: four shingles against five in 3 of 16 bits.
    """
    p = max(math.acos(2 * similarity / (1 + similarity)) / math.pi, 3 / 16)
    return round(bits * p + 4 * math.sqrt(bits * p * (1 - p)))


def shingle_sets(texts: list[bytes], k: int) -> Iterator[np.ndarray]:
    """Hashes of the distinct k-word shingles of each text, sorted; of all words if they are fewer."""
    scan = bytescan.Scan([t.lower() for t in texts], bytescan.SPACED)
    h = scan.hashes()
    for a, b in zip(scan.first[:-1].tolist(), scan.first[1:].tolist(), strict=True):
        yield np.unique(bytescan.grams(h[a:b], min(k, b - a))) if b > a else np.zeros(0, U64)


def exact_links(sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Links (i, j) that connect what pairs of this Jaccard similarity or more connect: a spanning forest.

    Trees grow one after the other; a member is compared with all that no tree holds yet, in one pass over their shingles.
    """
    links: list[tuple[int, int]] = []
    size = np.fromiter(map(len, sets), np.int64, len(sets))
    held = np.flatnonzero(size)
    if len(held) < 2:
        return links
    ids = np.unique(np.concatenate([sets[i] for i in held]), return_inverse=True)[1]
    ends = np.cumsum(size[held])
    own = dict(zip(held.tolist(), np.split(ids, ends[:-1]), strict=True))
    mark, free, queue = np.zeros(int(ids.max()) + 1, bool), np.ones(len(held), bool), []
    while free.any():
        if queue:
            one = queue.pop()
        else:
            at = int(free.argmax())
            one, free[at] = int(held[at]), False
        mark[own[one]] = True
        common = np.add.reduceat(mark[ids], np.concatenate(([0], ends[:-1])), dtype=np.int64)
        mark[own[one]] = False
        found = held[hit := free & (common >= similarity * (size[held] + size[one] - common))].tolist()
        links += [(one, j) for j in found]
        free[hit] = False
        queue += found
        if 2 * np.count_nonzero(free) < len(held) and free.any():
            held, free = held[free], np.ones(np.count_nonzero(free), bool)
            ids, ends = np.concatenate([own[i] for i in held.tolist()]), np.cumsum(size[held])
    return links


def _exact(batches: Iterator[pa.RecordBatch], k: int, similarity: float) -> Iterator[pa.RecordBatch]:
    """Links of the groups in a partition sorted by root; a group may go on in the next batch."""
    root, names, sets = None, [], []

    def out() -> pa.RecordBatch:
        pairs = exact_links(sets, similarity)
        return pa.RecordBatch.from_arrays([pa.array([names[x[e]] for x in pairs], kind) for e in (0, 1)], ["u", "v"])

    for part, texts in chunks(batches, limit=1 << 20):
        kind = part.column(1).type
        for at, name, found in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), shingle_sets(texts, k), strict=True):
            if at != root:
                if len(sets) > 1:
                    yield out()
                root, names, sets = at, [], []
            names.append(name)
            sets.append(found)
    if len(sets) > 1:
        yield out()


def wide_prints(texts: list[bytes], k: int, words: int, keys: int) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """Fingerprints (n, words) and least hash values (n, keys) over the distinct k-word shingles of each text, and a
    digest of these, which tells sets of one fingerprint apart."""
    fp, least = np.zeros((len(texts), words), U64), np.zeros((len(texts), keys), U64)
    digests = []
    for i, g in enumerate(shingle_sets(texts, k)):
        digests.append(xxhash.xxh3_128_digest(g.tobytes()))
        if not len(g):
            continue
        fp[i] = majority(np.stack([bytescan.mix(g ^ U64(bytescan.MIX_A * (j + 1) & (1 << 64) - 1)) for j in range(words)], axis=1))
        least[i] = [(g * U64(bytescan.BYTE_BASE + 2 * j)).min() for j in range(keys)]
    return fp, least, digests


def _wide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part, texts in chunks(batches, limit=1 << 20):
        fp, least, digests = wide_prints(texts, WIDE_SHINGLE, WIDE_WORDS, WIDE_KEYS)
        held = pa.ListArray.from_arrays(np.arange(0, least.size + 1, WIDE_KEYS, dtype=np.int32), pa.array(least.view(np.int64).ravel()))
        raw = pa.array([x.tobytes() + d for x, d in zip(fp, digests, strict=True)], pa.binary())
        yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), raw, held], ["doc_id", "row", "fp", "least_hashes"])


def similar_groups(docs: DataFrame, row: str, radius: int | None = None, hot: int = HOT) -> DataFrame:
    """row, doc_id, fp, component_id (none, doc_id, row) for docs(doc_id, text, row): groups of similar texts, row being unique."""
    width = shuffle_width(docs.sparkSession)
    prints = cut(docs.select("doc_id", F.col(row).alias("row"), "text").mapInArrow(_wide, "doc_id long, row long, fp binary, least_hashes array<long>"))
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    nodes = cut(prints.groupBy("fp").agg(F.min(order).alias("node"), F.min("least_hashes").alias("least_hashes")))
    tables = _wide_tables(nodes, hot)
    near = components(_linked(tables, similar_radius() if radius is None else radius, WIDE_WORDS, width))
    known = near.select("root", F.col("node").alias("_member"))
    texts = docs.select(F.col(row).alias("_at"), "text").join(known, F.col("_at") == F.col("_member.row")).select("root", "_member", "text")
    members = texts.repartition(width, "root").sortWithinPartitions("root", "_member")
    kind = nodes.schema["node"].dataType.simpleString()
    links = members.mapInArrow(partial(_exact, k=WIDE_SHINGLE, similarity=WIDE_SIMILARITY), f"u {kind}, v {kind}")
    return _grouped(prints.select("doc_id", "row", "fp"), nodes.select("fp", "node"), links)
