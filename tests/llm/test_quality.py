import re
from collections import Counter

import numpy as np

from ctxseek.llm import quality
from ctxseek.llm.common import read


def plain(text):
    text = text or ""
    words = re.findall(r"[^\x20\x09-\x0D]+", text)
    lines, seen, dup = text.split("\n"), [], 0
    for line in lines:
        if re.search(r"[^\x20\x09-\x0D]", line):
            dup += line in seen
            seen.append(line)
    windows = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    n = Counter(windows)
    again = {j for i, w in enumerate(windows) if n[w] >= 2 for j in range(i, i + 3)}
    failed = len(words) < 50 or 100 * len(again) > 50 * len(words)
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(again), failed


def test_query_equals_brute_force(spark, data):
    got = {r["doc_id"]: r for r in quality.query(spark, data).collect()}
    for d in read(spark, data, "documents").collect():
        r = got[d["doc_id"]]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == plain(d["text"])
        assert not (r["base_failed"] and r["kept"])


def test_verdicts_follow_labels(spark):
    sf = "/root/testdata/sf0.01"
    got = quality.query(spark, sf).join(read(spark, sf, "labels"), "doc_id").where("NOT base_failed").groupBy("quality", "kept").count().collect()
    n = {(r["quality"], r["kept"]): r["count"] for r in got}
    assert n[1, True] > 0.97 * (n[1, True] + n.get((1, False), 0)) and n[0, False] > 0.9 * (n[0, False] + n.get((0, True), 0))


def test_edges(spark, edges, empty):
    labels = spark.createDataFrame([(1, None), (4, 1), (None, 1)], "doc_id bigint, quality int")
    for text, r in zip([e["text"] for e in edges.collect()], quality.judge(edges, quality.fit(edges, labels)).collect()):
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == plain(text)
    assert quality.judge(empty, quality.fit(empty, labels.where("false"))).count() == 0


def test_cut():
    assert 1.0 < quality.STEPS * quality.best_cut([(0, 0, 1), (1, 0, 1), (3, 1, 0), (4, 1, 0)]) < 3.0
    assert quality.best_cut([(1, 0, 5)]) == float("-inf") == quality.best_cut([])


def test_model_equals_plain_counts(spark, data):
    """Ratios and verdicts over all documents and all labels, counted plainly."""
    docs, labels = read(spark, data, "documents"), read(spark, data, "labels")
    model, hasher = quality.fit(docs, labels), quality.Hasher()
    good = {r["doc_id"]: r["quality"] for r in labels.collect()}
    raw, target = np.ones(quality.BUCKETS), np.ones(quality.BUCKETS)
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for k, t in texts.items():
        for b in quality.ngram_buckets((t or "").encode().split(), hasher):
            raw[b] += 1
            target[b] += good.get(k) == 1
    ratio = np.log(target / target.sum()) - np.log(raw / raw.sum())
    assert np.allclose(model.ratio, ratio)
    for r in quality.judge(docs, model).collect():
        b = quality.ngram_buckets((texts[r["doc_id"]] or "").encode().split(), hasher)
        s = ratio[b].mean() if len(b) else -99.0
        assert r["kept"] == (not r["base_failed"] and s >= model.threshold) or abs(s - model.threshold) < 1e-9


