"""Quality scores by supervised subword embeddings, trained by stochastic gradient descent in numpy.

A document is the mean of learned vectors of its words and of its n-grams of 3 and 4 UTF-8 bytes, all hashed into one table (a
character of other scripts is two to four bytes, so a gram there is one or two characters);
a softmax over two classes follows. As everything after the table is linear before the softmax, scoring needs one
number a feature: the product of the table with the class vectors' difference.

Training takes at most `TRAIN_ROWS` labelled rows outside the held-out fold, the ones of smallest id hash; whole texts are
used in training and in scoring. Documents are scored in one map without exchange.

Defined cases: null and empty texts score as the class prior that the bias holds; a null id is outside the held-out
fold; rows of labels without a document or with a null quality are not learned from; without any labelled row the score
is 0.5; repeated rows give repeated rows; an empty table gives none; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan
from .bytescan import U64, Scan
from .common import chunks, plain_docs
from .folds import bounded_sample, held_out

TRAIN_ROWS, EPOCHS, RATE, DIMENSION, TABLE_BITS, SEED = 3000, 6, 1.0, 8, 17, 42
GRAM_SIZES = (3, 4)
STEP = 1 << 16


def _gram_slots(buf: np.ndarray, n: int) -> np.ndarray:
    """Table slots of all runs of n bytes."""
    m = len(buf) - n + 1
    x = np.full(m, 0x9E37 + n, np.uint32)
    for j in range(n):
        x *= np.uint32(0x01000193)
        x ^= buf[j : j + m]
    x *= np.uint32(0x9E3779B1)
    return x >> np.uint32(32 - TABLE_BITS)


def _word_slots(scan: Scan) -> np.ndarray:
    return (scan.hashes() >> U64(64 - TABLE_BITS)).astype(np.int64)


def features(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Distinct slots of a text and how often each occurs."""
    scan = Scan([text.lower()], bytescan.SPACED)
    parts = [_word_slots(scan), *[_gram_slots(scan.buf, n) for n in GRAM_SIZES if len(scan.buf) >= n]]
    counts = np.bincount(np.concatenate(parts).astype(np.int64), minlength=1)
    slots = np.flatnonzero(counts)
    return slots, counts[slots].astype(np.float32)


@dataclass(frozen=True)
class Model:
    weight: np.ndarray
    bias: float

    def scores(self, texts: list[bytes]) -> np.ndarray:
        """Probability of class 1 for each text."""
        scan = Scan([t.lower() for t in texts], bytescan.SPACED)
        bounds = np.concatenate(([0], scan.doc_end))
        total = np.zeros(len(texts))
        count = np.zeros(len(texts), np.int64)
        if len(scan.start):
            total += np.bincount(scan.doc, self.weight[_word_slots(scan)], len(texts))
            count += np.diff(scan.first)
        for n in GRAM_SIZES:
            upto = np.zeros(len(scan.buf) + 2)
            for a in range(0, max(0, len(scan.buf) - n + 1), STEP):
                part = self.weight[_gram_slots(scan.buf[a : a + STEP + n - 1], n)]
                np.cumsum(part, dtype=np.float64, out=upto[a + 1 : a + 1 + len(part)])
                upto[a + 1 : a + 1 + len(part)] += upto[a]
            lo = bounds[:-1]
            hi = np.maximum(lo, bounds[1:] - n)  # a text ends one byte before the next begins
            total += upto[hi] - upto[lo]
            count += hi - lo
        logit = self.bias + total / np.maximum(count, 1)
        return 1 / (1 + np.exp(-logit))


def train(rows: list[tuple[bytes, int]]) -> Model:
    """Softmax over two classes on mean feature vectors, by stochastic gradient descent with a falling rate."""
    rng = np.random.default_rng(SEED)
    table = (rng.random((1 << TABLE_BITS, DIMENSION), np.float32) - 0.5) / DIMENSION
    out, bias = np.zeros((DIMENSION, 2), np.float32), np.zeros(2, np.float32)
    data = [(*features(t), y) for t, y in rows]
    data = [(s, c / c.sum(), y) for s, c, y in data if len(s)]
    step, steps = 0, max(1, EPOCHS * len(data))
    for _ in range(EPOCHS):
        for i in rng.permutation(len(data)):
            slots, share, y = data[i]
            rate = RATE * (1 - step / steps)
            step += 1
            mean = share @ table[slots]
            logit = mean @ out + bias
            p = np.exp(logit - logit.max())
            p /= p.sum()
            p[y] -= 1
            back = out @ p
            out -= rate * np.outer(mean, p).astype(np.float32)
            bias -= np.float32(rate * 0.1) * p
            table[slots] -= (rate * len(slots) * share / share.max() / len(slots))[:, None] * back
    return Model((table @ (out[:, 1] - out[:, 0])).astype(np.float32), float(bias[1] - bias[0]))


def fit(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> Model:
    """From labelled documents outside the held-out fold; at most `rows` of them come to the driver."""
    known = labels.select("doc_id", "quality").where(F.col("quality").isNotNull() & ~held_out())
    some = bounded_sample(known, "doc_id", rows)
    got = plain_docs(docs, "doc_id", "text").join(F.broadcast(some), "doc_id").orderBy("doc_id", F.xxhash64("text")).limit(rows)
    data = [((r["text"] or "").encode(), int(r["quality"] == 1)) for r in got.select("text", "quality").collect()]
    return train(data) if data else Model(np.zeros(1 << TABLE_BITS, np.float32), 0.0)


def _scored(batches: Iterator[pa.RecordBatch], model: Model) -> Iterator[pa.RecordBatch]:
    for part, texts in chunks(batches):
        yield pa.RecordBatch.from_arrays(
            [*[part.column(i) for i in range(part.num_columns - 1)], pa.array(model.scores(texts))],
            [*part.schema.names[:-1], "score"],
        )


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted for each row of docs(doc_id, text)."""
    rows = plain_docs(docs, "doc_id", "text").select("doc_id", held_out().alias("held_out"), "text")
    scored = rows.mapInArrow(partial(_scored, model=model), "doc_id long, held_out boolean, score double")
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def _accepted(batches: Iterator[pa.RecordBatch], model: Model) -> Iterator[pa.RecordBatch]:
    for part, texts in chunks(batches):
        yield part.filter(pa.array(model.scores(texts) >= 0.5))


def keep_good(docs: DataFrame, model: Model) -> DataFrame:
    """docs without the rows that the model scores under 0.5."""
    return docs.mapInArrow(partial(_accepted, model=model), docs.schema)
