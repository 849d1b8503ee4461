"""Byte-level BPE by a sentencepiece model that is written directly from a rank file: no training.

Each vocabulary entry becomes a piece whose bytes are mapped to printable characters; its score is its negative rank, so
that the best-scored merge is the lowest-ranked one. Normalisation is the identity. A text is cut into pre-tokens by
the published pattern; each distinct pre-token is encoded once and kept in a bounded cache. Decoding maps ids back to bytes.

Defined results: a null text is an empty one (no tokens); repeated rows each get a result; any length is
encoded whole; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

#: Distinct pre-tokens a worker remembers before it starts anew.
CACHE = 150_000
#: Longer pre-tokens are not kept, so the cache has a bound in bytes too.
CACHED_CHARS = 64
SCHEMA = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"


def byte_alphabet() -> list[str]:
    """A printable character for each byte: itself where printable in Latin-1, else the next one from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(rest)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """Token bytes in the order of their ranks."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    out = [b""] * len(pairs)
    for token, rank in pairs:
        out[int(rank)] = base64.b64decode(token)
    return out


def _varint(n: int) -> bytes:
    n &= (1 << 64) - 1
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes([*out, n])


def _field(number: int, value: bytes | int | float) -> bytes:
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    if isinstance(value, int):
        return _varint(number << 3) + _varint(value)
    return _varint(number << 3 | 2) + _varint(len(value)) + value


def sentencepiece_model(tokens: list[bytes]) -> bytes:
    """A serialised BPE model: pieces in rank order, the unknown piece last."""
    letters = byte_alphabet()
    pieces = [_field(1, "".join(letters[b] for b in t).encode()) + _field(2, float(-rank)) + _field(3, 1) for rank, t in enumerate(tokens)]
    pieces.append(_field(1, b"<unk>") + _field(2, 0.0) + _field(3, 2))
    trainer = _field(3, 2) + _field(4, len(pieces)) + _field(40, len(tokens)) + b"".join(_field(n, -1) for n in (41, 42, 43))
    normalizer = _field(1, b"identity") + b"".join(_field(n, 0) for n in (3, 4, 5))
    return b"".join(_field(1, p) for p in pieces) + _field(2, trainer) + _field(3, normalizer)


class Codec:
    """Encodes texts to packed little-endian ids and decodes them."""

    def __init__(self, rank_file: str, pattern: str):
        import regex
        import sentencepiece

        self.tokens = read_ranks(rank_file)
        self.whole = {t: i for i, t in enumerate(self.tokens)}
        self.letters = {b: c for b, c in enumerate(byte_alphabet())}
        self.processor = sentencepiece.SentencePieceProcessor(model_proto=sentencepiece_model(self.tokens))
        self.split = regex.compile(pattern).findall
        codec = self

        class Cache(dict):
            def __missing__(self, pre: str) -> bytes:
                if len(self) >= CACHE:
                    self.clear()
                ids = codec.encode_pre_token(pre)
                packed = struct.pack(f"<{len(ids)}I", *ids)
                if len(pre) <= CACHED_CHARS:
                    self[pre] = packed
                return packed

        self.cache = Cache()

    def encode_pre_token(self, pre: str) -> list[int]:
        raw = pre.encode("utf-8")
        if (known := self.whole.get(raw)) is not None:
            return [known]
        return self.processor.encode(raw.decode("latin-1").translate(self.letters))

    def encode(self, text: str | None) -> bytes:
        return b"".join(map(self.cache.__getitem__, self.split(text or "")))

    def decode(self, packed: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, memoryview(packed).cast("I")))


@lru_cache(maxsize=2)
def codec(rank_file: str, pattern: str) -> Codec:
    return Codec(rank_file, pattern)


def encode_documents(docs: DataFrame, rank_file: str, pattern: str, keep_ids: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256), and with keep_ids the ids as packed little-endian binary."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(rank_file, pattern)
        for batch in batches:
            rows = []
            for text in batch.column("text"):
                packed = c.encode(text.as_py())
                row = (len(packed) // 4, hashlib.sha256(packed).hexdigest(), hashlib.sha256(c.decode(packed)).hexdigest())
                rows.append((*row, packed) if keep_ids else row)
            kinds = (pa.int64(), pa.string(), pa.string(), pa.binary())
            names = ["n_tokens", "ids_sha256", "decoded_sha256", "ids"][: 3 + keep_ids]
            columns = [pa.array([r[i] for r in rows], kinds[i]) for i in range(len(names))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), *columns], ["doc_id", *names])

    return docs.select("doc_id", "text").mapInArrow(run, SCHEMA + ", ids binary" * keep_ids)
