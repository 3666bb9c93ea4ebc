"""Shards of nearly equal bytes by sampled splitters, on DataFrame functions only.

Records are ordered by a hash of id and text, then by their place in the input, so every key is unique and a group
of equal texts, however large, is cut like any other. A sample drawn with probability proportional to size gives splitters at
equal shares of bytes; records are range-partitioned by them; ranges that turn out overfull get further splitters from a
denser sample of their own. Exact bytes and counts of the ranges, few rows, give every record its offset, hence its
shard and slot. Sample, splitters and tallies are bounded by the number of ranges, MOST_RANGES at most: beyond ROWS_A_RANGE rows in
each, a task sorts more (spilling), with the same result. No text is shuffled.

Defined cases: null text counts as empty (16 bytes, CRC 0); a null id is carried through; repeated rows each get a slot;
an empty table gives no rows; a record larger than a shard's share has the shard to itself as far as neighbours allow;
other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, plain_docs

SHARDS, OVERHEAD, RANGES_A_SHARD, ROWS_A_RANGE, DRAWS_A_RANGE, OVERFULL, ROUNDS = 40, 16, 4, 1_000_000, 32, 2.0, 4
MOST_RANGES = 1 << 12
Key = tuple[int, int]


def _records(docs: DataFrame) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    return plain_docs(docs, "doc_id", "text").select(
        "doc_id",
        (F.octet_length(text) + OVERHEAD).cast("long").alias("size"),
        F.crc32(text.cast("binary")).alias("text_crc32"),
        F.xxhash64("doc_id", "text").alias("key"),
        F.monotonically_increasing_id().alias("place"),
    )


def _draw(records: DataFrame, wanted: int, total: int) -> list[Key]:
    """About `wanted` keys, each record with probability wanted * size / total; by hash, so the same at every run."""
    uniform = F.shiftrightunsigned(F.xxhash64("key", "place", F.lit("draw")), 11) / float(1 << 53)
    rows = records.where(uniform * total < F.col("size") * wanted).select("key", "place").orderBy("key", "place").collect()
    return [(r["key"], r["place"]) for r in rows]


def _quantiles(sample: list[Key], parts: int) -> list[Key]:
    return sorted({sample[i * len(sample) // parts] for i in range(1, parts)}) if sample else []


def _range_of(splitters: list[Key]) -> Column:
    """How many splitters are at most (key, place): one look over every k-th, then one over the k after it."""
    if not splitters:
        return F.lit(0)
    k = max(1, int(len(splitters) ** 0.5))
    one = lambda s: F.struct(F.lit(s[0]).cast("long").alias("key"), F.lit(s[1]).cast("long").alias("place"))
    blocks = [splitters[i : i + k] for i in range(0, len(splitters), k)]
    own = F.struct("key", "place")
    upto = lambda b: F.size(F.filter(b, lambda s: s <= own))
    coarse = upto(F.array(*[one(b[0]) for b in blocks]))
    inner = F.get(F.array(*[F.array(*[one(s) for s in b]) for b in blocks]), coarse - 1)
    return F.when(coarse == 0, 0).otherwise((coarse - 1) * k + upto(inner))


def _tally(records: DataFrame, splitters: list[Key]) -> list[tuple[int, int]]:
    """Bytes and records of each range."""
    out = [(0, 0)] * (len(splitters) + 1)
    for r in records.groupBy(_range_of(splitters).alias("range")).agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect():
        out[r["range"]] = (r["b"], r["n"])
    return out


def splitters_of(records: DataFrame, ranges: int, total: int) -> tuple[list[Key], list[tuple[int, int]]]:
    """Splitters, and the bytes and records of each range, none over OVERFULL shares if it can be cut."""
    splitters = _quantiles(_draw(records, ranges * DRAWS_A_RANGE, total), ranges)
    share = total / ranges
    for _ in range(ROUNDS):
        tally = _tally(records, splitters)
        full = {i: b for i, (b, n) in enumerate(tally) if b > OVERFULL * share and n > 1}
        if not full:
            break
        inside = records.where(_range_of(splitters).isin(list(full)))
        more = _draw(inside, DRAWS_A_RANGE * sum(round(b / share) + 1 for b in full.values()), sum(full.values()))
        by_range: dict[int, list[Key]] = {}
        for key in more:
            by_range.setdefault(bisect_right(splitters, key), []).append(key)
        new = {s for i, keys in by_range.items() for s in _quantiles(keys, round(full[i] / share) + 1)}
        if new <= set(splitters):
            break
        splitters = sorted({*splitters, *new})
    return splitters, _tally(records, splitters)


def shard(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, law ('bytes'), shard, slot, grown_shard (null) for docs(doc_id, text)."""
    records = cut(_records(docs))
    spark = records.sparkSession
    n, total = records.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).head()
    ranges = min(MOST_RANGES, max(shards * RANGES_A_SHARD, -(-n // ROWS_A_RANGE)))
    splitters, tally = splitters_of(records, ranges, max(total, 1))
    before = [0, *accumulate(b for b, _ in tally)][:-1]
    starts = spark.createDataFrame(list(enumerate(before)), "range int, before long")
    ranged = records.withColumn("range", _range_of(splitters).cast("int")).join(F.broadcast(starts), "range")
    order = Window.partitionBy("range").orderBy("key", "place")
    middle = F.col("before") + F.sum("size").over(order) - F.col("size") / 2
    placed = ranged.select(
        "doc_id", "size", "text_crc32", "range", F.row_number().over(order).alias("nth"),
        F.least(F.lit(shards - 1), F.floor(middle * shards / max(total, 1))).cast("int").alias("shard"),
    )
    placed = cut(placed)
    counts = sorted((r["range"], r["shard"], r["n"]) for r in placed.groupBy("range", "shard").agg(F.count("*").alias("n")).collect())
    in_shard, in_range, shift = dict.fromkeys(range(shards), 0), {}, []
    for r, s, k in counts:
        shift.append((r, s, in_shard[s] - in_range.get(r, 0)))
        in_shard[s] += k
        in_range[r] = in_range.get(r, 0) + k
    moved = placed.join(F.broadcast(spark.createDataFrame(shift, "range int, shard int, shift long")), ["range", "shard"])
    return moved.select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard",
        (F.col("nth") - 1 + F.col("shift")).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )
