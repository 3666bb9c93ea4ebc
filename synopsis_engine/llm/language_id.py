"""Language of a text by a bidirectional gated recurrent network over its bytes, in numpy.

Every byte gets a distribution over the languages from a forward and a backward recurrent state; the mean of these over
all bytes of the document is its distribution. Texts are cut into segments of `SEGMENT` bytes that start from a zero
state, so that thousands of segments run side by side and memory does not depend on the length of a text; every byte of
every text is labelled. Weights come from backpropagation through time with Adam on segments of at most `TRAIN_ROWS`
documents outside the held-out fold.

Defined cases: null text and text without a letter are `und` with score 0; a null id is outside the held-out fold;
without any row to learn from all are `und`; repeated rows give repeated rows; an empty table gives none; other
columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import partial

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunks, plain_docs
from .folds import bounded_sample, held_out

HIDDEN, SEGMENT, LANES = 8, 128, 4096
TRAIN_ROWS, TRAIN_LENGTH, BATCH, STEPS, RATE, SEED = 2000, 32, 256, 350, 0.02, 42
LETTER = regex.compile(r"\p{L}")
F32 = np.float32


@dataclass
class Direction:
    """One gated recurrent layer: gates z, r and candidate n, stacked in that order."""

    inp: np.ndarray  # (3 hidden, 256), the input weights of each byte with the bias
    rec: np.ndarray  # (3 hidden, hidden)

    def run(self, codes: np.ndarray, valid: np.ndarray | None, tape: list | None = None) -> np.ndarray:
        """States (steps, hidden, lanes) over codes (steps, lanes)."""
        k = self.rec.shape[1]
        steps, lanes = codes.shape
        out, h = np.empty((steps, k, lanes), F32), np.zeros((k, lanes), F32)
        x, u = np.empty((3 * k, lanes), F32), np.empty((3 * k, lanes), F32)
        for t in range(steps):
            np.take(self.inp, codes[t], axis=1, out=x, mode="clip")
            np.matmul(self.rec, h, out=u)
            gates = x[: 2 * k] + u[: 2 * k]
            np.negative(gates, out=gates)
            np.exp(gates, out=gates)
            gates += F32(1)
            np.reciprocal(gates, out=gates)
            n = u[2 * k :] * gates[k:]
            n += x[2 * k :]
            np.tanh(n, out=n)
            new = h - n
            new *= gates[:k]
            new += n
            if valid is not None:
                new *= valid[t]
            if tape is not None:
                tape.append((h, gates, n, u[2 * k :].copy()))
            out[t] = h = new
        return out

    def gradients(self, codes: np.ndarray, tape: list, d_out: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backpropagation through time: gradients of inp and rec from those of the states."""
        k = self.rec.shape[1]
        d_inp, d_rec, d_h = np.zeros_like(self.inp), np.zeros_like(self.rec), np.zeros_like(d_out[0])
        for t in range(len(codes) - 1, -1, -1):
            h, gates, n, un = tape[t]
            z, r = gates[:k], gates[k:]
            d = d_h + d_out[t]
            d_n = d * (1 - z) * (1 - n * n)
            d_a = np.concatenate((d * (h - n) * z * (1 - z), d_n * un * r * (1 - r), d_n))
            d_u = np.concatenate((d_a[: 2 * k], d_n * r))
            d_rec += d_u @ h.T
            for row in range(3 * k):
                d_inp[row] += np.bincount(codes[t], d_a[row], 256)[:256]
            d_h = d * z + self.rec.T @ d_u
        return d_inp, d_rec


@dataclass
class Network:
    languages: list[str]
    forward: Direction
    backward: Direction
    read: np.ndarray  # (languages, 2 hidden)
    bias: np.ndarray

    @classmethod
    def fresh(cls, languages: list[str], rng: np.random.Generator) -> Network:
        make = lambda *s: (rng.standard_normal(s) * 0.3).astype(F32)
        side = lambda: Direction(make(3 * HIDDEN, 256), make(3 * HIDDEN, HIDDEN))
        return cls(languages, side(), side(), make(len(languages), 2 * HIDDEN), np.zeros(len(languages), F32))

    def weights(self) -> list[np.ndarray]:
        return [self.forward.inp, self.forward.rec, self.backward.inp, self.backward.rec, self.read, self.bias]

    def _probabilities(self, ahead: np.ndarray, back: np.ndarray) -> np.ndarray:
        k = HIDDEN
        logit = np.matmul(self.read[:, :k], ahead) + np.matmul(self.read[:, k:], back) + self.bias[:, None]
        np.exp(logit, out=logit)  # states lie in (-1, 1), so no logit can overflow
        logit /= logit.sum(axis=1, keepdims=True)
        return logit

    def label(self, codes: np.ndarray, valid: np.ndarray | None) -> np.ndarray:
        """(languages, lanes): sums over positions of each lane's distributions; codes (steps, lanes)."""
        ahead = self.forward.run(codes, valid)
        back = self.backward.run(codes[::-1], None if valid is None else valid[::-1])[::-1]
        p = self._probabilities(ahead, back)
        if valid is not None:
            p *= valid[:, None, :]
        return p.sum(axis=0)

    def learn(self, codes: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
        """Gradients of the mean cross-entropy of all positions."""
        ahead_tape, back_tape, k = [], [], HIDDEN
        ahead = self.forward.run(codes, None, ahead_tape)
        back = self.backward.run(codes[::-1], None, back_tape)[::-1]
        d = self._probabilities(ahead, back)
        d[:, y, np.arange(len(y))] -= 1
        d /= F32(d.shape[0] * d.shape[2])
        d_read = np.concatenate((np.einsum("tlb,tkb->lk", d, ahead), np.einsum("tlb,tkb->lk", d, back)), axis=1)
        ahead_grads = self.forward.gradients(codes, ahead_tape, np.matmul(self.read[:, :k].T, d))
        back_grads = self.backward.gradients(codes[::-1], back_tape, np.matmul(self.read[:, k:].T, d)[::-1])
        return [*ahead_grads, *back_grads, d_read, d.sum(axis=(0, 2))]

    def documents(self, texts: list[bytes]) -> np.ndarray:
        """(texts, languages): mean distribution over all bytes of each text."""
        out = np.zeros((len(texts), len(self.languages)))
        size = np.fromiter(map(len, texts), np.int64, len(texts))
        buf = np.frombuffer(b"".join(texts), np.uint8)
        pieces = -(-size // SEGMENT)
        doc = np.repeat(np.arange(len(texts)), pieces)
        within = np.arange(len(doc)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
        start = (np.cumsum(size) - size)[doc] + within * SEGMENT
        length = np.minimum(SEGMENT, size[doc] - within * SEGMENT)
        order = np.argsort(-length, kind="stable")  # whole segments first: they need no mask
        for a in range(0, len(order), LANES):
            lane = order[a : a + LANES]
            steps = int(length[lane[0]])
            at = start[lane] + np.arange(steps)[:, None]
            valid = None
            if length[lane[-1]] < steps:
                valid = (np.arange(steps)[:, None] < length[lane]).astype(F32)
                at = np.minimum(at, len(buf) - 1)
            sums = self.label(buf[at], valid)
            for i in range(len(self.languages)):
                out[:, i] += np.bincount(doc[lane], sums[i], len(texts))
        return out / np.maximum(size, 1)[:, None]


def train(rows: list[tuple[bytes, str]]) -> Network | None:
    """From (text, language) rows; segments are drawn evenly over the languages."""
    languages = sorted({y for _, y in rows})
    if not languages:
        return None
    rng = np.random.default_rng(SEED)
    net = Network.fresh(languages, rng)
    joined = [np.frombuffer(b" ".join(t for t, y in rows if y == lang), np.uint8) for lang in languages]
    joined = [x if len(x) >= TRAIN_LENGTH else np.resize(x if len(x) else np.full(1, 32, np.uint8), TRAIN_LENGTH) for x in joined]
    first = [np.zeros_like(w) for w in net.weights()]
    second = [np.zeros_like(w) for w in net.weights()]
    for step in range(1, STEPS + 1):
        y = rng.integers(len(languages), size=BATCH)
        at = [rng.integers(len(joined[i]) - TRAIN_LENGTH + 1) for i in y]
        codes = np.stack([joined[i][a : a + TRAIN_LENGTH] for i, a in zip(y, at, strict=True)], axis=1)
        rate = RATE * (1 - (step - 1) / STEPS)
        for w, g, m, v in zip(net.weights(), net.learn(codes, y), first, second, strict=True):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            w -= (rate * m / (1 - 0.9**step) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)).astype(F32)
    return net


def fit(docs: DataFrame, rows: int = TRAIN_ROWS) -> Network | None:
    """From text and language of at most `rows` documents outside the held-out fold."""
    known = plain_docs(docs, "doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out())
    chosen = bounded_sample(known.select("doc_id"), "doc_id", rows).distinct()
    got = known.join(F.broadcast(chosen), "doc_id").orderBy("doc_id", F.xxhash64("text")).limit(rows)
    return train([(r["text"].encode(), r["lang"]) for r in got.select("text", "lang").collect()])


def _labelled(batches: Iterator[pa.RecordBatch], net: Network | None) -> Iterator[pa.RecordBatch]:
    for part, texts in chunks(batches):
        n = len(texts)
        p = net.documents(texts) if net else np.zeros((n, 1))
        known = [net is not None and LETTER.search(t.decode("utf-8", "replace")) is not None for t in texts]
        best = p.argmax(axis=1)
        names = [net.languages[b] if k else "und" for k, b in zip(known, best.tolist(), strict=True)]
        score = np.where(known, np.clip(p[np.arange(n), best], 0, 1), 0.0)
        yield pa.RecordBatch.from_arrays(
            [part.column(0), part.column(1), pa.array(names, pa.string()), pa.array(score, pa.float64())],
            ["doc_id", "held_out", "lang_pred", "score"],
        )


def identify(docs: DataFrame, net: Network | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of docs(doc_id, text)."""
    rows = plain_docs(docs, "doc_id", "text").select("doc_id", held_out().alias("held_out"), "text")
    return rows.mapInArrow(partial(_labelled, net=net), "doc_id long, held_out boolean, lang_pred string, score double")
