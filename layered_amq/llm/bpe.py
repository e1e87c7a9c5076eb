"""Byte-level BPE through a sentencepiece model that is written straight from a rank file.

Each vocabulary entry becomes a piece in the printable byte alphabet with score -rank, so the
unigram of merges with the best score is the merge of lowest rank. The model's normaliser is
the identity. A text is cut by the pre-token pattern; a pre-token that is itself an entry is
that one id, any other is merged by sentencepiece. Ids are decoded by the inverse mapping.

Defined results: null or empty text has no ids; repeated rows give repeated results; an empty
table gives an empty result. Python strings come from Spark as valid Unicode.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame

from ..shipping import ship_package
from .common import map_rows

CACHE = 400_000


def byte_letters() -> list[str]:
    """A printable character for each byte: printable Latin-1 stands for itself, the rest start at U+0100."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    letters, extra = [""] * 256, 0
    for b in range(256):
        if b in plain:
            letters[b] = chr(b)
        else:
            letters[b], extra = chr(256 + extra), extra + 1
    return letters


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes(out) + bytes([n])


def _field(number: int, value) -> bytes:
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    return _varint(number << 3) + _varint(int(value))


def model_bytes(ranks: dict[bytes, int]) -> bytes:
    """A serialised model: unknown piece 0, then each entry in rank order; entry of rank r has piece id r' + 1."""
    # Field numbers and enumeration values are fixed by the public model format.
    normal, unknown, bpe = 1, 2, 2
    letters = byte_letters()
    piece = lambda text, score, kind: _field(1, _field(1, text.encode()) + _field(2, float(score)) + _field(3, kind))
    body = [piece("<unk>", 0, unknown)]
    body += [piece("".join(letters[b] for b in token), -rank, normal) for token, rank in sorted(ranks.items(), key=lambda x: x[1])]
    trainer = _field(3, bpe) + _field(4, len(ranks) + 1) + _field(40, 0)
    normaliser = _field(1, b"identity") + _field(2, b"") + _field(3, 0) + _field(4, 0) + _field(5, 0)
    return b"".join(body) + _field(2, trainer) + _field(3, normaliser)


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Encoder(dict):
    """A bounded cache from pre-token to its ids as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str, pattern: str):
        import regex
        import sentencepiece

        super().__init__()
        self.ranks = read_ranks(path)
        ordered = sorted(self.ranks.items(), key=lambda x: x[1])
        self.ids = np.array([r for _, r in ordered], dtype="<u4")
        self.model = sentencepiece.SentencePieceProcessor(model_proto=model_bytes(self.ranks))
        letters = byte_letters()
        self.letters = {i: c for i, c in enumerate(letters)}
        self.tokens = {r: t for t, r in ordered}
        self.split = regex.compile(pattern).findall

    def __missing__(self, pre: str) -> bytes:
        raw = pre.encode("utf-8", "surrogatepass")
        if (rank := self.ranks.get(raw)) is not None:
            out = rank.to_bytes(4, "little")
        else:
            out = self.ids[np.array(self.model.encode(raw.decode("latin-1").translate(self.letters)), dtype=np.int64) - 1].tobytes()
        if len(pre) <= 64:
            if len(self) >= CACHE:
                self.clear()
            self[pre] = out
        return out

    def encode(self, text: str) -> bytes:
        get = self.__getitem__
        return b"".join([get(x) for x in self.split(text)])

    def decode(self, ids: bytes) -> bytes:
        get = self.tokens.__getitem__
        return b"".join([get(i) for i in np.frombuffer(ids, "<u4").tolist()])


@lru_cache(maxsize=4)
def encoder(path: str, pattern: str) -> Encoder:
    """One encoder per Python worker and vocabulary."""
    return Encoder(path, pattern)


def bpe_encode(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids array<int>."""

    def run(ids, texts):
        enc = encoder(path, pattern)
        return {"doc_id": ids, "ids": [np.frombuffer(enc.encode(t), "<u4").astype(np.int32) for t in texts]}

    return map_rows(df, run, "doc_id long, ids array<int>", id_col, text_col)


def bpe_decode(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, data binary: the inverse mapping of an id column (null as empty)."""
    import pyarrow as pa
    from pyspark.sql import functions as F

    ship_package(df.sparkSession)

    def run(batches):
        for batch in batches:
            enc = encoder(path, pattern)
            data = [b"".join(enc.tokens[i] for i in x or []) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(data, pa.binary())], names=["doc_id", "data"])

    return df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(ids_col)).mapInArrow(run, "doc_id long, data binary")


def bpe_digests(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode each whole text, decode its ids, digest both."""

    def run(ids, texts):
        enc, out = encoder(path, pattern), {"doc_id": ids, "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
        for text in texts:
            got = enc.encode(text)
            out["n_tokens"].append(len(got) // 4)
            out["ids_sha256"].append(hashlib.sha256(got).hexdigest())
            out["decoded_sha256"].append(hashlib.sha256(enc.decode(got)).hexdigest())
        return out

    return map_rows(df, run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", id_col, text_col)
