"""Byte-level BPE by a sentencepiece model written straight from a rank file.

Every token becomes a piece of byte letters scored by its negative rank, with identity normalisation, so that the
library's best-scored merge is the lowest-ranked one. Pre-tokens are encoded one by one; decoding maps each id back to
its bytes.
"""

from __future__ import annotations

import base64
import functools
import hashlib
import struct
from array import array

import numpy as np
from graphdigest import _tokenizer_assets
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphdigest.llm import common, pretokens


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes([*out, n])


def _field(number: int, value: int | float | bytes) -> bytes:
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    return _varint(number << 3) + _varint(value)


def serialise(ranks: dict[bytes, int]) -> bytes:
    """The model; its piece numbers are the ranks, which have to be 0, 1, 2 and so on; the unknown piece comes last."""
    letters, out = pretokens.byte_letters(), bytearray()
    unknown, normal, bpe = 2, 1, 2  # fixed values of the model format
    if sorted(ranks.values()) != list(range(len(ranks))):
        raise ValueError("ranks have gaps")
    for token, rank in sorted(ranks.items(), key=lambda x: x[1]):
        out += _field(1, _field(1, "".join(letters[b] for b in token).encode()) + _field(2, float(-rank)) + _field(3, normal))
    out += _field(1, _field(1, b"<unk>") + _field(2, 0.0) + _field(3, unknown))
    # trainer: model kind, ids of unknown, begin, end, padding (-1: none); normaliser: identity, no dummy prefix, spaces kept
    absent = (1 << 64) - 1
    out += _field(2, _field(3, bpe) + _field(4, len(ranks) + 1) + _field(40, len(ranks)) + _field(41, absent) + _field(42, absent) + _field(43, absent))
    out += _field(3, _field(1, b"identity") + _field(3, 0) + _field(4, 0) + _field(5, 0))
    return bytes(out)


class Codec:
    def __init__(self, path: str):
        self.ranks = read_ranks(path)
        self.model = sentencepiece.SentencePieceProcessor(model_proto=serialise(self.ranks))
        self.tokens = [token for token, _ in sorted(self.ranks.items(), key=lambda x: x[1])]
        self.letters = str.maketrans({b: c for b, c in enumerate(pretokens.byte_letters()) if chr(b) != c})
        self.space = pretokens.byte_letters()[32]
        self.texts = pretokens.Texts(self._pieces, b"".join)

    def _pieces(self, pieces: list[str]) -> list[bytes]:
        mapped = [p.replace(" ", self.space) if p.isascii() and p.isprintable() else p.encode().decode("latin-1").translate(self.letters) for p in pieces]
        out = [array("I", ids).tobytes() for ids in self.model.encode(mapped, num_threads=1)] if mapped else []
        for i, p in enumerate(pieces):  # a token in the file stands for itself, whatever its merges
            whole = self.ranks.get(p.encode()) if len(out[i]) > 4 else None
            if whole is not None:
                out[i] = struct.pack("<I", whole)
        return out

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        return self.texts(texts)

    def encode(self, text: str) -> bytes:
        return self.texts([text])[0]

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, dtype="<u4").tolist()))


@functools.cache
def codec(path: str) -> Codec:
    return Codec(path)


def default_path() -> str:
    return _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def encode_texts(docs: DataFrame, text: str = "text", path: str | None = None, out: str = "token_ids") -> DataFrame:
    """``docs`` with the ids of each whole text in an array column ``out`` (a null text gives none).

    If ``out`` is taken, underscores go before it. Repeated rows repeat; an empty table gives no rows.
    """
    path, out = path or default_path(), common.fresh_name(docs, out)

    @F.pandas_udf("binary")
    def ids(texts):
        encode = codec(path).encode
        return texts.map(lambda t: encode(t or ""))

    return docs.withColumn(out, _unpack(ids(F.col(text))))


def _unpack(ids):
    @F.pandas_udf("array<int>")
    def unpacked(x):
        return x.map(lambda b: np.frombuffer(b, dtype="<u4").astype(np.int32))

    return unpacked(ids)


def decode_ids(rows: DataFrame, ids: str = "token_ids", path: str | None = None, out: str = "decoded") -> DataFrame:
    """``rows`` with the bytes of each id array in a binary column ``out``; null ids give empty bytes."""
    path, out = path or default_path(), common.fresh_name(rows, out)

    @F.pandas_udf("binary")
    def decoded(x):
        decode = codec(path).decode
        return x.map(lambda v: decode(np.asarray(v if v is not None else [], dtype="<u4").tobytes()))

    return rows.withColumn(out, decoded(F.col(ids)))


def round_trip(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None) -> DataFrame:
    """One row a row of ``docs``: key, n_tokens, ids_sha256, decoded_sha256 of encoding and then decoding.

    A null text is encoded as empty; a long text whole; other columns aren't read. A narrow map.
    """
    path = path or default_path()
    kind = docs.schema[key].dataType.simpleString()

    def coded(batches):
        c = codec(path)
        for part, texts in common.slices(batches, "t"):
            rows = []
            for ids in c.encode_all([t or "" for t in texts]):
                rows.append((len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(c.decode(ids)).hexdigest()))
            n, a, b = zip(*rows)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], names=["k", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col(key).alias("k"), F.col(text).alias("t")).mapInArrow(coded, f"k {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string").withColumnRenamed("k", key)
