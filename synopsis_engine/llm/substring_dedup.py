"""Removal of word passages that an earlier document already holds (log-structured fingerprint index).

A window is `width` consecutive words of one document. A word goes if a window that covers it also starts in a
document of smaller id; windows are judged on the input.

`FingerprintIndex` keeps sorted immutable runs of window hashes on shared storage, in a table that is bucketed by range
of the hash. A batch is taken in as follows: each task cuts its documents into chunks and sends each range the chunk's sorted
distinct hashes as one packed row, so a passage that a third of all documents share costs one entry a chunk, not one a
document, and a hot hash is never more than that in its range. The task of a range merge-joins the batch with itself
and with the runs of the range, which lie in its bucket and are not exchanged, verifies each match, and answers the chunks
that have one. Chunks (compressed) and answers meet by chunk id, and words are removed there. Then the batch's hashes become a
run, and runs are merged once there are more than `most_runs`. `dedup_passages` takes a whole table in through such an
index, in batches by id.

Verification does not rest on the hash that found the match. A word has a 128-bit cryptographic digest; a window's key comes from
one half of its words' digests, and its check, 32 bits, from the other half in another polynomial. So words that differ never count
as equal by structure, and two different windows pass for equal with probability 2**-96.

Size: an entry is about 12 bytes in the exchange and 9 in a run, whatever the number of ranges; document ids are sent as small
differences. A chunk grows with the number of ranges, up to `MOST_CHUNK`. Shuffle files of a batch go when its results are written.

Defined cases: null or empty text has no words; a text of fewer than `width` words keeps all; a null id counts as
larger than any id, and null ids never remove from each other; repeated rows of one id keep their words; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from contextlib import contextmanager
from functools import partial, reduce
from itertools import chain, groupby

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytescan
from .bytescan import CHECK_BASE, U64, Digests
from .common import chunks, plain_docs, scratch, text_bytes

WIDTH, BATCHES = 13, 2
NO_ID = np.iinfo(np.int64).max
CHUNK_BYTES, MOST_CHUNK, BYTES_A_ROW = 2 << 20, 16 << 20, 16 << 10
RANGE_BYTES = 8 << 20

PACKED = "slot int, uid binary, kind int, at long, body binary"
RUNS = "slot int, run int, body binary"
RESULT = "doc_id long, n_words long, n_removed long, kept_sha256 string"
#: kinds of packed rows
TEXT, BATCH, ANSWER = 0, 1, 2
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def _planes(x: np.ndarray) -> bytes:
    """Bytes of numbers by significance, so that high bytes that are all zero compress away in the exchange."""
    return x.astype(U64).view(np.uint8).reshape(-1, 8).T.tobytes()


def _unplanes(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint8).reshape(8, -1).T.copy().view(U64).ravel()


def _entries(keys: np.ndarray, checks: np.ndarray, docs: np.ndarray | None = None) -> bytes:
    """Sorted keys as differences, checks, and documents as differences from the least."""
    base = int(docs.min()) if docs is not None and len(docs) else 0
    head = len(keys).to_bytes(8, "little") + base.to_bytes(8, "little", signed=True)
    apart = b"" if docs is None else _planes(docs.view(U64) - U64(base & (1 << 64) - 1))
    return head + _planes(np.diff(keys, prepend=keys[:1] * U64(0))) + checks.tobytes() + apart


def _read_entries(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    n, base = int.from_bytes(raw[:8], "little"), int.from_bytes(raw[8:16], "little", signed=True)
    keys, checks = np.cumsum(_unplanes(raw[16 : 16 + 8 * n]), dtype=U64), np.frombuffer(raw, np.uint32, n, 16 + 8 * n)
    rest = raw[16 + 12 * n :]
    return keys, checks, (_unplanes(rest) + U64(base & (1 << 64) - 1)).view(np.int64) if rest else None


def _order(keys: np.ndarray, checks: np.ndarray, docs: np.ndarray) -> np.ndarray:
    """By key, check and document; only where a key repeats do the other two matter."""
    order = np.argsort(keys, kind="stable")
    sorted_keys = keys[order]
    same = np.flatnonzero(sorted_keys[1:] == sorted_keys[:-1])
    if len(same):
        hit = np.zeros(len(keys), bool)
        hit[same] = hit[same + 1] = True
        at = np.flatnonzero(hit)
        some = order[at]
        order[at] = some[np.lexsort((docs[some], checks[some], keys[some]))]
    return order


def _heads(keys: np.ndarray, checks: np.ndarray) -> np.ndarray:
    """True at the first of each run of equal (key, check)."""
    new = np.ones(len(keys), bool)
    new[1:] = (keys[1:] != keys[:-1]) | (checks[1:] != checks[:-1])
    return new


class Windows:
    """The windows of a chunk, in the order of (key, check, document id)."""

    def __init__(self, texts: list[bytes], ids: np.ndarray, width: int, digests: Digests):
        # bytes.split() cuts at space and U+0009 to U+000D, just as the contract's words do
        self.words = [t.split() for t in texts]
        self.counts = np.fromiter(map(len, self.words), np.int64, len(texts))
        doc = np.repeat(np.arange(len(texts)), self.counts)
        halves = digests.of(chain.from_iterable(self.words))
        self.at = np.flatnonzero(bytescan.whole_runs(doc, width))
        key = bytescan.grams(np.ascontiguousarray(halves[:, 0]), width)[self.at]
        check = (bytescan.grams(np.ascontiguousarray(halves[:, 1]), width, CHECK_BASE)[self.at] >> U64(32)).astype(np.uint32)
        own = ids[doc[self.at]]
        order = _order(key, check, own)
        self.at, key, check, self.own = self.at[order], key[order], check[order], own[order]
        new = _heads(key, check)
        self.group = np.cumsum(new) - 1
        self.key, self.check, self.least = key[new], check[new], self.own[new]

    def ranges(self, n: int) -> np.ndarray:
        """Bounds of each of n ranges of keys in `key`."""
        edges = np.array([((i << 64) + n - 1) // n for i in range(1, n)], U64)
        return np.concatenate(([0], np.searchsorted(self.key, edges), [len(self.key)]))


def _ids(column: pa.Array) -> np.ndarray:
    return column.fill_null(NO_ID).to_numpy(zero_copy_only=False).astype(np.int64)


def _uid(ids: np.ndarray, texts: list[bytes]) -> bytes:
    """Of a chunk, from its content: the same in every scan and every retry."""
    h = hashlib.blake2b(ids.tobytes(), digest_size=16)
    for t in texts:
        h.update(len(t).to_bytes(8, "little"))
        h.update(t)
    return h.digest()


def _pack(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.binary(), pa.int32(), pa.int64(), pa.binary())
    columns = zip(*rows, strict=True) if rows else [[]] * 5
    return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(columns, kinds, strict=True)], ["slot", "uid", "kind", "at", "body"])


def _chunk_bytes(ranges: int) -> int:
    return min(MOST_CHUNK, max(CHUNK_BYTES, ranges * BYTES_A_ROW))


def _to_ranges(batches: Iterator[pa.RecordBatch], n: int, width: int, with_docs: bool) -> Iterator[pa.RecordBatch]:
    digests = Digests(16)
    for part, texts in chunks(batches, limit=_chunk_bytes(n)):
        ids = _ids(part.column(0))
        w = Windows(texts, ids, width, digests)
        if not len(w.key):
            continue
        uid, bounds = _uid(ids, texts), w.ranges(n).tolist()
        cuts = [(i, a, b) for i, (a, b) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)) if b > a]
        yield _pack([(i, uid, BATCH, a, _entries(w.key[a:b], w.check[a:b], w.least[a:b] if with_docs else None)) for i, a, b in cuts])


def _to_texts(batches: Iterator[pa.RecordBatch], n: int) -> Iterator[pa.RecordBatch]:
    squeeze = zstandard.ZstdCompressor(level=3)
    for part, texts in chunks(batches, limit=_chunk_bytes(n)):
        ids = _ids(part.column(0))
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        raw = squeeze.compress(ids.tobytes() + sizes.tobytes() + b"".join(texts))
        yield _pack([(-1, _uid(ids, texts), TEXT, len(texts), raw)])


def _found(run: tuple[np.ndarray, np.ndarray], keys: np.ndarray, checks: np.ndarray) -> np.ndarray:
    """Merge join of two sorted sequences: which (key, check) the run holds."""
    out, left = np.zeros(len(keys), bool), np.arange(len(keys))
    at = np.searchsorted(run[0], keys)
    while len(left):  # a key of several checks is a collision: step on to the next entry of the key
        inside = at < len(run[0])
        left, at = left[inside], at[inside]
        same = run[0][at] == keys[left]
        left, at = left[same], at[same]
        hit = run[1][at] == checks[left]
        out[left[hit]] = True
        left, at = left[~hit], at[~hit] + 1
    return out


def _batch_entries(batch: pa.Table) -> tuple[list[tuple[bytes, int]], np.ndarray, list[tuple]]:
    """Chunks of a range with the place of their entries, the number of entries before each, and the entries."""
    names, held = [], []
    seen = set()
    for uid, at, body in zip(*(batch.column(c).to_pylist() for c in ("uid", "at", "body")), strict=True):
        if uid not in seen:  # the same chunk read twice: one answer serves both
            seen.add(uid)
            names.append((uid, at))
            held.append(_read_entries(body))
    return names, np.cumsum([0, *(len(x[0]) for x in held)]), held


def _judge(batch: pa.Table, history: pa.Table | None = None) -> pa.Table:
    """For each chunk of the batch in a range: a bit an entry, set if a smaller document of the batch or any run holds it."""
    names, bounds, held = _batch_entries(batch)
    if not names:
        return pa.Table.from_batches([_pack([])])
    keys, checks, docs = (np.concatenate(x) for x in zip(*held, strict=True))
    del held
    order = _order(keys, checks, docs)
    new = _heads(keys[order], checks[order])
    first = order[new]
    group = np.cumsum(new) - 1
    known = np.zeros(len(first), bool)
    for body in history.column("body").to_pylist() if history is not None else []:
        known |= _found(_read_entries(body)[:2], keys[first], checks[first])
    earlier = np.empty(len(keys), bool)
    earlier[order] = known[group] | (docs[first][group] < docs[order])
    rows = []
    for (uid, at), a, b in zip(names, bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if earlier[a:b].any():
            rows.append((-1, uid, ANSWER, at, (b - a).to_bytes(8, "little") + np.packbits(earlier[a:b]).tobytes()))
    return pa.Table.from_batches([_pack(rows)])


def _merged(runs: list[tuple], slot: int, number: int) -> pa.Table:
    """One sorted run of the distinct entries of several."""
    body = []
    if runs:
        keys, checks = (np.concatenate([r[i] for r in runs]) for i in (0, 1))
        order = _order(keys, checks, checks)
        keys, checks = keys[order], checks[order]
        new = _heads(keys, checks)
        body = [_entries(keys[new], checks[new])]
    return pa.table({"slot": pa.array([slot] * len(body), pa.int32()), "run": pa.array([number] * len(body), pa.int32()), "body": pa.array(body, pa.binary())})


def _run_of(key: tuple, batch: pa.Table, number: int) -> pa.Table:
    return _merged(_batch_entries(batch)[2], key[0].as_py(), number)


def _compacted(key: tuple, history: pa.Table, number: int) -> pa.Table:
    return _merged([_read_entries(b) for b in history.column("body").to_pylist()], key[0].as_py(), number)


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple]:
    for b in batches:
        columns = [b.column(i) for i in range(b.num_columns)]
        for i in range(b.num_rows):
            yield tuple(c[i].as_py() for c in columns)


def _remove(batches: Iterator[pa.RecordBatch], width: int, with_text: bool) -> Iterator[pa.RecordBatch]:
    squeeze, digests = zstandard.ZstdDecompressor(), Digests(16)
    for _, rows in groupby(_rows(batches), key=lambda r: r[1]):
        copies, raw, answers = 0, b"", []
        for _, _, kind, at, body in rows:
            if kind == TEXT:
                copies, n, raw = copies + 1, at, body
            else:
                answers.append((at, np.unpackbits(np.frombuffer(body, np.uint8, offset=8), count=int.from_bytes(body[:8], "little"))))
        if not copies:
            raise ValueError("answers arrived for a chunk that was not read again: the input changed during the run")
        raw = squeeze.decompress(raw)
        ids, sizes = np.frombuffer(raw, np.int64, 2 * n).reshape(2, -1)
        ends = np.cumsum(sizes) + 16 * n
        texts = [raw[e - s : e] for e, s in zip(ends.tolist(), sizes.tolist(), strict=True)]
        del raw
        w = Windows(texts, ids, width, digests)
        earlier = np.zeros(len(w.key), bool)
        for at, bits in answers:
            earlier[at : at + len(bits)] = bits.astype(bool)
        out = _kept(w, w.at[(w.own > w.least[w.group]) | earlier[w.group]], width, with_text)
        for _ in range(copies):
            yield pa.RecordBatch.from_arrays([pa.array(ids, mask=ids == NO_ID), *out], ["doc_id", "n_words", "n_removed", "kept_sha256", *(["kept_text"] if with_text else [])])


def _kept(w: Windows, at: np.ndarray, width: int, with_text: bool) -> list[pa.Array]:
    """Words, removed words, digest and text of what is left, by text, once the windows starting at `at` go."""
    n = int(w.counts.sum())
    cover = np.bincount(at, minlength=n + 1)[: n + 1] - np.bincount(at + width, minlength=n + 1)[: n + 1]
    stays = np.cumsum(cover[:n]) == 0
    first = np.concatenate(([0], np.cumsum(w.counts)))
    upto = np.concatenate(([0], np.cumsum(stays)))
    left = upto[first[1:]] - upto[first[:-1]]
    texts = []
    for words, a, full, some in zip(w.words, first.tolist(), w.counts.tolist(), left.tolist(), strict=False):
        if some < full:
            words = [words[i] for i in np.flatnonzero(stays[a : a + full]).tolist()]
        texts.append(b" ".join(words))
    out = [pa.array(w.counts, pa.int64()), pa.array(w.counts - left, pa.int64()), pa.array([hashlib.sha256(t).hexdigest() for t in texts], pa.string())]
    return [*out, pa.array([t.decode("utf-8", "replace") for t in texts], pa.string())] if with_text else out


@contextmanager
def _shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Shuffle files go at the end of each query inside, which leaves its results on shared storage."""
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.set(CLEANUP, before)


def _packed_windows(docs: DataFrame, ranges: int, width: int, with_docs: bool = True) -> DataFrame:
    return docs.mapInArrow(partial(_to_ranges, n=ranges, width=width, with_docs=with_docs), PACKED)


def _judged(packed: DataFrame, history: DataFrame | None) -> DataFrame:
    by_range = packed.groupBy("slot")
    if history is None:
        return by_range.applyInArrow(lambda batch: _judge(batch), PACKED)
    return by_range.cogroup(history.groupBy("slot")).applyInArrow(lambda batch, runs: _judge(batch, runs), PACKED)


def _assembled(docs: DataFrame, answers: DataFrame, ranges: int, width: int, with_text: bool) -> DataFrame:
    met = docs.mapInArrow(partial(_to_texts, n=ranges), PACKED).union(answers).repartition("uid").sortWithinPartitions("uid", "kind")
    return met.mapInArrow(partial(_remove, width=width, with_text=with_text), RESULT + ", kept_text string" if with_text else RESULT)


class FingerprintIndex:
    """Runs of earlier ingests under `path`, on storage that driver and executors share.

    `ingest` judges a new batch against all runs and against itself, adds the batch's run, and merges the runs into
    one once there are more than `most_runs`. What the index holds counts as earlier, whatever its ids; a batch never changes
    what an earlier ingest returned. Runs are rows of a table bucketed by range; merged runs are a new table, and the newest
    table that was written whole is the index, so a lost ingest or merge leaves no trace.
    """

    def __init__(self, spark: SparkSession, path: str, ranges: int = 64, width: int = WIDTH, most_runs: int = 4):
        self.spark, self.path, self.ranges, self.width, self.most_runs = spark, path.rstrip("/"), ranges, width, most_runs
        self.buckets = max(4, ranges // 2)

    def _fs(self):
        jvm = self.spark._jvm
        at = jvm.org.apache.hadoop.fs.Path(self.path)
        return at.getFileSystem(self.spark._jsc.hadoopConfiguration()), jvm.org.apache.hadoop.fs.Path

    def _generations(self) -> list[int]:
        fs, at = self._fs()
        if not fs.exists(at(self.path)):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(at(self.path))]
        return sorted(int(n[4:]) for n in names if n.startswith("gen-") and fs.exists(at(f"{self.path}/{n}/_SUCCESS")))

    def _table(self, generation: int) -> str:
        """The table of a generation, known to the session's catalog."""
        name = f"window_runs_{hashlib.md5(self.path.encode()).hexdigest()[:12]}_{generation}"
        where = f"CLUSTERED BY (slot) SORTED BY (slot) INTO {self.buckets} BUCKETS LOCATION '{self.path}/gen-{generation:06d}'"
        self.spark.sql(f"CREATE TABLE IF NOT EXISTS {name} ({RUNS}) USING parquet OPTIONS (compression 'zstd') {where}")
        self.spark.catalog.refreshTable(name)
        return name

    def _write(self, runs: DataFrame, generation: int) -> None:
        runs.repartition(self.buckets, "slot").write.insertInto(self._table(generation))

    def history(self) -> DataFrame | None:
        known = self._generations()
        return self.spark.table(self._table(known[-1])) if known else None

    def runs(self) -> list[int]:
        held = self.history()
        return [] if held is None else sorted(r["run"] for r in held.select("run").distinct().collect())

    def ingest(self, docs: DataFrame, with_text: bool = False, keep: bool = True) -> DataFrame:
        """Rows of RESULT (and kept_text) for docs(doc_id, text). keep: the batch becomes a run for later ones."""
        docs, old = plain_docs(docs, "doc_id", "text"), self.history()
        path = scratch(self.spark, "passages")
        with _shuffles_removed(self.spark):
            answers = _judged(_packed_windows(docs, self.ranges, self.width), old)
            _assembled(docs, answers, self.ranges, self.width, with_text).write.parquet(path)
            if keep:
                self._add(docs)
        return self.spark.read.parquet(path)

    def _add(self, docs: DataFrame) -> None:
        known, numbers = self._generations(), self.runs()
        fresh = _packed_windows(docs, self.ranges, self.width, with_docs=False).groupBy("slot")
        number = max(numbers, default=-1) + 1
        self._write(fresh.applyInArrow(lambda key, batch: _run_of(key, batch, number), RUNS), known[-1] if known else 0)
        if len(numbers) + 1 > self.most_runs:
            self.compact()

    def compact(self) -> None:
        """All runs into one, in a new table; each task reads the runs of its own ranges."""
        known, numbers = self._generations(), self.runs()
        if len(numbers) > 1:
            number = max(numbers) + 1
            merged = self.spark.table(self._table(known[-1])).groupBy("slot").applyInArrow(lambda key, held: _compacted(key, held, number), RUNS)
            self._write(merged, known[-1] + 1)
            fs, at = self._fs()
            for g in known:
                self.spark.sql(f"DROP TABLE IF EXISTS {self._table(g)}")
                fs.delete(at(f"{self.path}/gen-{g:06d}"), True)

    def drop(self) -> None:
        for g in self._generations():
            self.spark.sql(f"DROP TABLE IF EXISTS {self._table(g)}")
        fs, at = self._fs()
        fs.delete(at(self.path), True)


def _by_id(docs: DataFrame, batches: int) -> list[DataFrame]:
    """docs in batches of about as many rows, by ascending id; rows of one id stay together, null ids come last."""
    shares = [i / batches for i in range(1, batches)]
    edges = docs.agg(F.percentile_approx("doc_id", shares, 10_000)).head()[0] if shares else []
    edges, i = sorted(set(edges or [])), F.col("doc_id")
    lows, highs = [None, *edges], [*edges, None]
    out = []
    for low, high in zip(lows, highs, strict=True):
        inside = F.lit(True) if low is None else (i > low) | i.isNull() if high is None else i > low
        out.append(docs.where(inside if high is None else inside & (i <= high)))
    return out


def dedup_passages(docs: DataFrame, width: int = WIDTH, with_text: bool = False, batches: int = BATCHES) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept_text) of each row of docs(doc_id, text)."""
    docs = plain_docs(docs, "doc_id", "text")
    spark = docs.sparkSession
    index = FingerprintIndex(spark, scratch(spark, "passage-index"), max(8, -(-text_bytes(docs) // RANGE_BYTES)), width)
    try:
        parts = _by_id(docs, batches)
        out = [index.ingest(part, with_text, keep=n + 1 < len(parts)) for n, part in enumerate(parts)]
    finally:
        index.drop()
    return reduce(DataFrame.union, out)
