"""Byte-level BPE encoding and decoding on a sentencepiece model written from a rank file.

Each rank becomes a piece: its bytes mapped to 256 printable characters, scored by the negative rank, so that
sentencepiece's highest score is the lowest rank. Normalisation is the identity (no prefix, no space handling). The
unknown piece stands behind the last rank and never occurs, as all bytes have pieces. A pre-token (one match of the
pattern) is looked up whole first, as the rank library does, and else encoded; pre-tokens are cached in a bounded
table, as words repeat. Decoding maps ids to pieces and their characters back to bytes.

Defined cases: null is the empty text: no ids, empty bytes; repeated rows give repeated rows; an empty table gives none;
other columns are ignored (or kept, by `roundtrip_rows`).
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from functools import lru_cache, partial

import numpy as np
import pyarrow as pa
import regex
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from sentencepiece import sentencepiece_model_pb2 as proto

from .common import chunks, plain_docs

CACHE = 1 << 17
RESULT = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def byte_characters() -> list[str]:
    """A printable character for each byte: itself where it is one, else the next from U+0100."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """Byte strings by rank from lines of base64 and rank."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    out = [b""] * len(pairs)
    for token, rank in pairs:
        out[int(rank)] = base64.b64decode(token)
    return out


def model_bytes(ranks: list[bytes]) -> bytes:
    """A serialised sentencepiece model with the id of each piece equal to its rank."""
    chars, model = byte_characters(), proto.ModelProto()
    for rank, raw in enumerate(ranks):
        model.pieces.add(piece="".join(chars[b] for b in raw), score=-float(rank), type=proto.ModelProto.SentencePiece.NORMAL)
    model.pieces.add(piece="<unk>", score=0.0, type=proto.ModelProto.SentencePiece.UNKNOWN)
    t, n = model.trainer_spec, model.normalizer_spec
    t.model_type, t.vocab_size = proto.TrainerSpec.BPE, len(ranks) + 1
    t.unk_id, t.bos_id, t.eos_id, t.pad_id = len(ranks), -1, -1, -1
    t.treat_whitespace_as_suffix = False
    n.name, n.add_dummy_prefix, n.remove_extra_whitespaces, n.escape_whitespaces = "identity", False, False, False
    return model.SerializeToString()


class Codec:
    def __init__(self, path: str, pattern: str):
        ranks = read_ranks(path)
        self.split = regex.compile(pattern).findall
        self.model = sentencepiece.SentencePieceProcessor(model_proto=model_bytes(ranks))
        chars = byte_characters()
        self.to_chars = {b: c for b, c in enumerate(chars)}
        self.whole = {raw: i for i, raw in enumerate(ranks)}
        back = {c: b for b, c in enumerate(chars)}
        self.raw = [bytes(back[c] for c in self.model.id_to_piece(i)) for i in range(len(ranks))]
        self.cache: dict[str, bytes] = {}

    def _piece(self, token: str) -> bytes:
        """Ids of one pre-token, as little-endian 32-bit integers."""
        raw = token.encode()
        one = self.whole.get(raw)
        ids = [one] if one is not None else self.model.encode(raw.decode("latin-1").translate(self.to_chars))
        if len(self.cache) >= CACHE:
            self.cache.clear()
        out = np.array(ids, "<u4").tobytes()
        if len(raw) <= 64:
            self.cache[token] = out
        return out

    def encode(self, text: str) -> bytes:
        get, make = self.cache.get, self._piece
        return b"".join([get(t) or make(t) for t in self.split(text)])

    def decode(self, ids: bytes) -> bytes:
        raw = self.raw
        return b"".join([raw[i] for i in np.frombuffer(ids, "<u4").tolist()])


@lru_cache(maxsize=2)
def codec(path: str, pattern: str) -> Codec:
    return Codec(path, pattern)


def _digests(batches: Iterator[pa.RecordBatch], path: str, pattern: str) -> Iterator[pa.RecordBatch]:
    c = codec(path, pattern)
    for part, texts in chunks(batches):
        counts, ids_sha, out_sha = [], [], []
        for t in texts:
            ids = c.encode(t.decode("utf-8", "replace"))
            counts.append(len(ids) // 4)
            ids_sha.append(hashlib.sha256(ids).hexdigest())
            out_sha.append(hashlib.sha256(c.decode(ids)).hexdigest())
        yield pa.RecordBatch.from_arrays(
            [part.column(0), pa.array(counts, pa.int64()), pa.array(ids_sha), pa.array(out_sha)],
            ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
        )


def _encoded(batches: Iterator[pa.RecordBatch], path: str, pattern: str) -> Iterator[pa.RecordBatch]:
    """Appends the ids and the text that decoding gives back."""
    c = codec(path, pattern)
    for part, texts in chunks(batches):
        codes = [c.encode(t.decode("utf-8", "replace")) for t in texts]
        back = [c.decode(x).decode("utf-8", "replace") for x in codes]
        offsets = np.concatenate(([0], np.cumsum([len(x) // 4 for x in codes]))).astype(np.int32)
        flat = pa.array(np.frombuffer(b"".join(codes), "<u4").astype(np.int32))
        yield pa.RecordBatch.from_arrays(
            [*part.columns, pa.ListArray.from_arrays(offsets, flat), pa.array(back)], [*part.schema.names, "token_ids", "decoded"]
        )


def encode_digests(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 for each row of docs(doc_id, text)."""
    return plain_docs(docs, "doc_id", "text").mapInArrow(partial(_digests, path=path, pattern=pattern), RESULT)


def roundtrip_rows(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """docs(doc_id, text, lang, source, n_chars) with token_ids array<int> and decoded, the text from the ids."""
    docs = plain_docs(docs, "doc_id", "text", "lang", "source", "n_chars")
    schema = "doc_id long, text string, lang string, source string, n_chars long, token_ids array<int>, decoded string"
    cast = docs.select(*[F.col(c).cast("long" if c in ("doc_id", "n_chars") else "string") for c in docs.columns])
    return cast.mapInArrow(partial(_encoded, path=path, pattern=pattern), schema)
