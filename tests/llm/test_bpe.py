import base64
import hashlib
import random

import numpy as np
from ctxseek import _tokenizer_assets
import pytest
import tiktoken

from ctxseek.llm import bpe
from ctxseek.llm.common import read

PATH = _tokenizer_assets.path("byte_bpe_50k.tiktoken")


@pytest.fixture(scope="module")
def enc():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(PATH, "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_pieces_give_the_whole_texts_ids(enc):
    rnd = random.Random(1)
    alphabet = ["a", "B", " ", "  ", "\n", "'s", "'", "1", "22", "é", "日", "!", "\u00a0", "\t", "x'll ", "\r\n"]
    for _ in range(300):
        text = "".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 120)))
        for limit in (1, 3, 10):
            parts = list(bpe.pieces(text, limit))
            assert "".join(parts) == text
            assert [i for p in parts for i in enc.encode_ordinary(p)] == enc.encode_ordinary(text)


def test_query_equals_the_library(spark, data, enc):
    want = {}
    for r in read(spark, data, "documents").select("doc_id", "text").collect():
        ids = enc.encode_ordinary(r["text"] or "")
        want[r["doc_id"]] = (len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256((r["text"] or "").encode()).hexdigest())
    got = {r["doc_id"]: (r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in bpe.query(spark, data).collect()}
    assert got == want


def test_edges(spark, edges, empty, enc):
    codec = bpe.Codec(spark, PATH)
    rows = codec.round_trip(edges).collect()
    assert len(rows) == edges.count()
    for r, e in zip(sorted(rows, key=lambda r: bytes(r["decoded"])), sorted(edges.collect(), key=lambda e: (e["text"] or "").encode())):
        assert bytes(r["decoded"]) == (e["text"] or "").encode()
        assert np.frombuffer(r["ids"], dtype="<u4").tolist() == enc.encode_ordinary(e["text"] or "")
    assert codec.round_trip(empty).count() == 0
    again = codec.decode(codec.encode(edges))
    assert sorted(bytes(r["decoded"]) for r in again.collect()) == sorted(bytes(r["decoded"]) for r in rows)
    ids = codec.encode(edges.where("doc_id = 8")).select(bpe.unpack("ids").alias("i")).first()["i"]
    assert ids == enc.encode_ordinary("It's they're I'll 123abc  \n\n  !!??")
    assert all(r["exact"] for r in codec.encode_checked(edges).collect())
