import math
import zlib

import numpy as np

from ctxseek.llm import toxicity
from ctxseek.llm.common import read


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    rows = toxicity.query(spark, sf).join(read(spark, sf, "labels"), "doc_id").where("held_out").collect()
    right = sum(r["predicted"] == r["toxic"] for r in rows) / len(rows)
    caught = [r["predicted"] for r in rows if r["toxic"]]
    assert right > 0.97 and sum(caught) > 0.85 * len(caught)


def test_rows_and_split(spark, data):
    got = toxicity.query(spark, data).collect()
    assert len(got) == read(spark, data, "documents").count()
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.5)


def test_labels_of_held_out_rows_are_never_read(spark, data):
    docs, labels = read(spark, data, "documents"), read(spark, data, "labels")
    from pyspark.sql import functions as F

    turned = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = toxicity.fit(docs, labels), toxicity.fit(docs, turned)
    assert a.weights == b.weights and a.bias == b.bias


def plain_posterior(votes, on0, on1, prior, share):
    """Naive Bayes row by row, for two classes."""
    out = []
    for row in votes:
        z = math.log(prior / (1 - prior))
        for v, a, b, s in zip(row, on0, on1, share):
            z += s * (math.log(b / a) if v else math.log((1 - b) / (1 - a)))
        out.append(1 / (1 + math.exp(-max(-30.0, min(30.0, z)))))
    return out


def test_label_model_finds_good_and_copied_voters():
    """Accuracies are found from votes alone, started from poor guesses; a copied voter counts half."""
    rnd = np.random.default_rng(1)
    y = rnd.random(6000) < 0.2
    fire = lambda p1, p0: (rnd.random(6000) < np.where(y, p1, p0)).astype(float)
    good = [fire(0.7, 0.02) for _ in range(4)]
    bad = fire(0.3, 0.28)
    copy = np.where(rnd.random(6000) < 0.95, bad, fire(0.3, 0.28))
    votes = np.stack([*good, bad, copy], axis=1)
    on0, on1 = np.full(6, 0.1), np.full(6, 0.5)
    post, share = toxicity.label_model(votes, on0, on1, 0.2, weight=50.0)
    assert ((post > 0.5) == y).mean() > 0.97
    assert list(share) == [1, 1, 1, 1, 0.5, 0.5]
    first, _ = toxicity.label_model(votes, on0, on1, 0.2, rounds=1)
    assert np.allclose(first, plain_posterior(votes, on0, on1, 0.2, np.ones(6)))


def test_pattern_voters():
    fired = lambda t: {k for k, v in toxicity.votes_of_patterns(t, toxicity.WORD.findall(t.lower())).items() if v}
    assert fired("you are an idiot") == {"p:addressed", "p:dense"} and fired("THIS IS AN OUTRAGE, ALL OF IT!") == {"p:shouting"}
    assert fired("what?! " + "word " * 60 + "idiot " + "word " * 60 + "trash") == {"p:marks", "p:repeated_insult"} and not fired("")


def test_sample_is_bounded_and_parts_labelled_from_others(spark):
    """One id on very many rows still brings no more rows to the driver than the bound."""
    docs = spark.range(400).selectExpr("id % 40 AS doc_id", "concat('word', id, ' idiot') AS text")
    labels = spark.range(0, 40, 2).selectExpr("id AS doc_id", "CAST(id % 4 = 0 AS INT) AS toxic")
    got = toxicity.sample(docs, labels, 5)
    per = {r["doc_id"]: r["toxic"] for r in got.select("doc_id", "toxic").distinct().collect()}
    assert sum(t >= 0 for t in per.values()) == 5 and all((t >= 0) == (k % 2 == 0) for k, t in per.items())
    assert not [k for k in per if zlib.crc32(str(k).encode()) % 5 == 0]
    assert len(toxicity.gather(got, [], ["idiot"], 5)) <= 10


def test_edges(spark, edges, wide, empty):
    labels = spark.createDataFrame([(4, 1), (10, 0), (None, 1), (7, None)], "doc_id bigint, toxic int")
    model = toxicity.fit(edges, labels)
    assert toxicity.score(edges, model).count() == edges.count()
    none = toxicity.fit(empty, labels.where("false"))
    assert toxicity.score(empty, none).count() == 0
    assert none.scorer()("you idiot") > 0.5 > none.scorer()(None)
    kept = toxicity.keep_clean(wide, none)
    assert kept.columns == wide.columns and kept.count() == wide.count()
