"""Byte-level BPE encoding and decoding with a local rank file.

Texts are encoded by the tiktoken library. A long text is first cut at boundaries
that the split pattern can never match across, so each call handles a bounded piece
and the ids are those of the whole text. Decoding works on raw bytes.

Defined cases: a null text counts as empty and gives no ids; repeated rows are encoded
each for itself; an empty table gives an empty table; columns other than the id and the
text are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
from functools import lru_cache

import numpy as np
from ctxseek import _tokenizer_assets
import tiktoken
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import read, stream_rows, type_of

#: Characters of text that one call of the encoder gets, give or take the way to the next safe boundary.
PIECE_CHARS = 1 << 16
#: A place where a match always ends: after a character that is no white space, before a blank or a
#: line feed; or between an ASCII letter and an ASCII digit.
SAFE = re.compile(r"(?<=\S)(?=[ \n])|(?<=[A-Za-z])(?=[0-9])|(?<=[0-9])(?=[A-Za-z])")


def pieces(text: str, limit: int = PIECE_CHARS):
    """Cut a text into pieces of about ``limit`` characters at safe boundaries; joined they are the text."""
    start = 0
    while len(text) - start > limit:
        cut = SAFE.search(text, start + limit)
        if cut is None:
            break
        yield text[start : cut.start()]
        start = cut.start()
    yield text[start:]


@lru_cache(maxsize=2)
def _encoding(digest: str, path_bytes: bytes, pattern: str) -> tiktoken.Encoding:
    ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in path_bytes.splitlines() if line)}
    return tiktoken.Encoding(digest, pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


class Codec:
    """A rank file and its split pattern, shipped to the executors as one broadcast of the file's fixed size."""

    def __init__(self, spark: SparkSession, path: str, pattern: str = _tokenizer_assets.PATTERN):
        with open(path, "rb") as f:
            raw = f.read()
        self.pattern = pattern
        self.digest = hashlib.sha256(raw).hexdigest()
        self.ranks = spark.sparkContext.broadcast(raw)

    def _maker(self):
        ranks, digest, pattern = self.ranks, self.digest, self.pattern
        return lambda: _encoding(digest, ranks.value, pattern)

    def encode(self, docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
        """(key, ids): ids as packed little-endian unsigned 32-bit integers."""
        load = self._maker()

        def make():
            enc = load()
            return lambda k, t: [(k, encode_text(enc, t))]

        return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, ids binary")

    def decode(self, encoded: DataFrame, key: str = "doc_id", ids: str = "ids") -> DataFrame:
        """(key, decoded): the raw bytes of packed ids."""
        load = self._maker()

        def make():
            enc = load()
            return lambda k, packed: [(k, decode_ids(enc, packed))]

        return stream_rows(encoded, [F.col(key), F.col(ids)], make, f"{key} {type_of(encoded, key)}, decoded binary")

    def encode_checked(self, docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
        """(key, n_tokens, ids, exact): ids as array<bigint>, and whether they decode to the text's bytes."""
        load = self._maker()

        def make():
            enc = load()

            def step(k, t):
                packed = encode_text(enc, t)
                exact = decode_ids(enc, packed) == (t or "").encode("utf-8", "surrogatepass")
                yield k, len(packed) // 4, np.frombuffer(packed, dtype="<u4").astype(np.int64), exact

            return step

        return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, n_tokens bigint, ids array<bigint>, exact boolean")

    def round_trip(self, docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
        """(key, ids, decoded) in one pass over the texts."""
        load = self._maker()

        def make():
            enc = load()

            def step(k, t):
                packed = encode_text(enc, t)
                yield k, packed, decode_ids(enc, packed)

            return step

        return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, ids binary, decoded binary")


def encode_text(enc: tiktoken.Encoding, text: str | None) -> bytes:
    if not text:
        return b""
    return b"".join(np.asarray(enc.encode_ordinary(piece), dtype="<u4").tobytes() for piece in pieces(text))


def decode_ids(enc: tiktoken.Encoding, packed: bytes | None) -> bytes:
    if not packed:
        return b""
    ids = np.frombuffer(packed, dtype="<u4")
    return b"".join(enc.decode_bytes(ids[i : i + PIECE_CHARS].tolist()) for i in range(0, len(ids), PIECE_CHARS))


def unpack(column):
    """Packed ids as array<bigint>, with DataFrame functions."""
    column = F.col(column) if isinstance(column, str) else column
    hexed = F.lower(F.hex(column))
    quad = lambda i: F.concat(*(F.substring(hexed, (i * 8 + 2 * b + 1).cast("int"), F.lit(2)) for b in (3, 2, 1, 0)))
    n = F.floor(F.octet_length(column) / 4).cast("int")
    return F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.conv(quad(i), 16, 10).cast("bigint"))).otherwise(
        F.array().cast("array<bigint>")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    codec = Codec(spark, _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    done = codec.round_trip(read(spark, sf_dir, "documents"))
    return done.select(
        "doc_id",
        F.floor(F.octet_length("ids") / 4).cast("bigint").alias("n_tokens"),
        F.sha2("ids", 256).alias("ids_sha256"),
        F.sha2("decoded", 256).alias("decoded_sha256"),
    )
