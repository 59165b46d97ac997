"""The pipeline against a plain version of its stages."""

import base64

from ctxseek import _tokenizer_assets
import tiktoken

import corpus_pipeline
from ctxseek.llm import decontaminate, secretscan, simhash, toxicity
from ctxseek.llm.common import read
from tests.llm.test_simhash import brute_near


def test_run_equals_plain_stages(spark, data):
    docs = [(r["doc_id"], r["text"]) for r in read(spark, data, "documents").collect()]
    score = toxicity.fit(read(spark, data, "documents"), read(spark, data, "labels")).scorer()
    docs = [(k, t) for k, t in docs if score(t) < 0.5]
    stay = {c for *_, c in brute_near(docs)}
    docs = [(k, t) for k, t in docs if k in stay]
    index = decontaminate.Index([(r["item_id"], r["text"]) for r in read(spark, data, "benchmark").collect()])
    docs = [(k, t) for k, t in docs if not index.matches(t)]
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb"))}
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = {}
    for k, t in docs:
        out, at = "", 0
        for _, a, b in secretscan.scan_text(t):
            if a >= at:
                out += t[at:a] + "[SECRET]"
            at = max(at, b)
        want[k] = enc.encode_ordinary(out + t[at:])
    got = {r["doc_id"]: list(r["ids"]) for r in corpus_pipeline.run(spark, data).collect()}
    assert got == want


def test_stages_keep_columns_and_stand_edges(spark, data, wide):
    docs = wide.select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, data)
        assert out.columns == docs.columns, name
        assert out.where("text = 'a'").count() == 1, name
        assert stage(spark, docs.where("false"), data).count() == 0, name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, data).count() == docs.count()


def test_names():
    import __spark_entry__ as e

    names = [n for n in e.queries() if n.startswith("op")]
    assert [n.split("_")[0] for n in names] == [f"op{i}" for i in range(1, 11)] and "pipeline" in e.queries()
    assert simhash.RADIUS == 2
