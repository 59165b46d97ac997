"""Toxicity by weak supervision: voters, a generative label model, and a linear classifier.

Lexicon voters (given words, and words and word beginnings mined from labelled rows) and pattern
voters vote on sampled documents, labelled or not. The label model starts from the voters' rates on
labelled rows and estimates by expectation-maximisation over all sampled rows, whose labels it never
sees, how often each voter fires on either class; it discounts voters that fire together beyond what the
class explains, and gives each document a posterior. A logistic model over hashed words and word
beginnings is trained on the posteriors and scores every whole text; its cut is set on labelled rows by
scores of models that were trained without them.

Only rows whose ``crc32(doc_id as text) mod 5`` is not 0 are ever used for fitting: at most
``FIT_ROWS`` labelled ones and as many without a label, chosen by a hash. Ids, languages, sources and
labels are no features.

Defined cases: null and empty texts get the score of no features; repeated rows are scored each for
itself; with no usable label the score is the prior of the given lexicon; empty tables give an
empty table; further columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import read, stream_rows, whole_rows, type_of

#: Labelled rows that the models are fitted on, at most, and rows without a label.
FIT_ROWS = 6000
#: Hashed features, and lengths of word beginnings that are features.
BUCKETS, BEGINNINGS = 1 << 18, (4, 5, 6, 7, 8)
#: Features that the classifier keeps, those with the strongest odds first.
FEATURES = 3000
#: Words that insult.
LEXICON = (
    "idiot", "stupid", "moron", "loser", "trash", "scum", "pathetic", "worthless", "disgusting", "clown",
    "dumb", "imbecile", "jerk", "garbage", "vermin", "filth", "dimwit", "bastard", "retard", "freak",
)
#: Mined voters: how many at most, the documents that one needs, and the smoothed odds that it needs by so many standard errors.
MINED, MIN_DOCS, MIN_ODDS, ERRORS = 400, 4, 8.0, 1.64
#: Correlation beyond what the class explains from which voters count as fellows, and rows that a voter's rates on labelled rows weigh.
CORRELATED, WEIGHT = 0.7, 1000.0
#: Words that address someone, and words around an insult in which one makes it an address.
ADDRESS, NEAR = frozenset("you your yours ye u vous toi tu du dich ihr sie usted".split()), 4

WORD = re.compile(r"[^\W\d_]+")


def features_of(word: str) -> list[str]:
    return [word, *(f"{word[:n]}*" for n in BEGINNINGS if len(word) > n)]


def bucket(feature: str) -> int:
    return zlib.crc32(feature.encode("utf-8", "surrogatepass")) & (BUCKETS - 1)


def held_out(key):
    """Whether a row is kept from fitting, as a Column."""
    return F.crc32(key.cast("string").cast("binary")) % 5 == 0


PATTERNS = ("p:shouting", "p:marks", "p:repeated_insult", "p:addressed", "p:dense")


def votes_of_patterns(text: str, words: list[str]) -> dict[str, bool]:
    """Pattern voters: capitals with an exclamation, runs of marks, two insults, an insult to someone, and one insult in fifty words."""
    upper = sum(c.isupper() for c in text)
    insults = [i for i, w in enumerate(words) if w in _LEXICON]
    return {
        "p:shouting": len(text) > 20 and upper > 0.5 * len(text) and "!" in text,
        "p:marks": "!!!" in text or "?!" in text,
        "p:repeated_insult": len(insults) >= 2,
        "p:addressed": any(ADDRESS.intersection(words[max(0, i - NEAR) : i + NEAR + 1]) for i in insults),
        "p:dense": bool(insults) and 50 * len(insults) >= len(words),
    }


_LEXICON = frozenset(LEXICON)


def sample(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> DataFrame:
    """(doc_id, text, toxic): documents that may be used for fitting, by a hash of the id; toxic is -1 for at most so many without a label."""
    may = lambda df: df.where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    usable = may(labels.where(F.col("toxic").isNotNull()))
    chosen = usable.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    others = may(docs.select("doc_id")).orderBy(F.xxhash64("doc_id", F.lit(1)), "doc_id").limit(rows).distinct()
    known = labels.select("doc_id").join(F.broadcast(others), "doc_id", "left_semi").distinct()
    every = chosen.unionByName(others.join(known, "doc_id", "left_anti").withColumn("toxic", F.lit(-1)))
    return docs.select("doc_id", "text").join(F.broadcast(every), "doc_id")  # twice ``rows`` at most


def feature_counts(sampled: DataFrame) -> DataFrame:
    """(feature, clean, bad): how many labelled rows of either class hold each feature that ``MIN_DOCS`` of them hold."""

    def make():
        def step(text, toxic):
            if toxic >= 0:
                for f in {f for w in set(WORD.findall((text or "").lower())) for f in features_of(w)}:
                    yield f, toxic

        return step

    rows = stream_rows(sampled, [F.col("text"), F.col("toxic")], make, "feature string, toxic int")
    return rows.groupBy("feature").agg(F.count_if(F.col("toxic") == 0).alias("clean"), F.count_if(F.col("toxic") == 1).alias("bad")).where(F.col("clean") + F.col("bad") >= MIN_DOCS)


def chosen_features(counts: DataFrame, n0: int, n1: int) -> tuple[list[str], list[str]]:
    """(features, mined voters), the strongest first."""
    odds = F.log((F.col("bad") + 0.5) / (n1 + 1)) - F.log((F.col("clean") + 0.5) / (n0 + 1))
    scored = counts.select("feature", "bad", (F.col("bad") + F.col("clean")).alias("n"), F.round(odds, 9).alias("odds"))
    features = scored.orderBy(F.desc(F.abs("odds") * F.sqrt("n")), "feature").limit(FEATURES).collect()
    sure = F.col("odds") - ERRORS * F.sqrt(1 / (F.col("bad") + 0.5) + 1 / (F.col("n") - F.col("bad") + 0.5))
    mined = scored.where(sure >= math.log(MIN_ODDS)).orderBy(F.desc(F.col("odds") * F.sqrt("bad")), "feature").limit(MINED).collect()
    return [r["feature"] for r in features], [r["feature"] for r in mined]


def gather(sampled: DataFrame, features: list[str], voters: list[str], rows: int = FIT_ROWS) -> list:
    """(toxic, features, votes) of twice ``rows`` sampled rows at most: packed pairs of a feature's number and count, and packed numbers of the voters that fire."""
    place, votes = {f: i for i, f in enumerate(features)}, {f: i for i, f in enumerate(voters)}
    shipped = sampled.sparkSession.sparkContext.broadcast((place, votes))

    def make():
        place, votes = shipped.value

        def step(doc_id, text, toxic):
            text = text or ""
            words = WORD.findall(text.lower())
            counts = Counter(f for w in set(words) for f in features_of(w))
            fired = [votes[f] for f in counts if f in votes] + [votes[k] for k, v in votes_of_patterns(text, words).items() if v and k in votes]
            held = [x for f, n in counts.items() if f in place for x in (place[f], n)]
            yield doc_id, zlib.crc32(text.encode("utf-8", "surrogatepass")), toxic, np.array(held, dtype="<i4").tobytes(), np.array(fired, dtype="<i4").tobytes()

        return step

    key = type_of(sampled, "doc_id")
    got = stream_rows(sampled, [F.col("doc_id"), F.col("text"), F.col("toxic")], make, f"doc_id {key}, mark bigint, toxic int, features binary, votes binary")
    return got.orderBy(F.xxhash64("doc_id"), "doc_id", "mark").limit(2 * rows).collect()


def label_model(votes: np.ndarray, on0: np.ndarray, on1: np.ndarray, prior: float, weight: float = WEIGHT, rounds: int = 25) -> tuple[np.ndarray, np.ndarray]:
    """Posterior of each row and the share of each voter's evidence that counts.

    votes: rows x voters of 0 and 1. on0, on1: how often the voters fire on either class, as a first guess that weighs
    as much as ``weight`` rows; prior: the share of the class. EM estimates the rates from the votes alone. What voters fire together
    beyond what the classes explain gives each the number of its correlated fellows, by which its evidence is divided.
    """
    n, m = votes.shape
    first0, first1, share = on0, on1, np.ones(m)
    post = np.full(n, prior)
    for step in range(rounds):
        odds = np.log(prior / (1 - prior)) + votes @ (share * np.log(on1 / on0)) + (1 - votes) @ (share * np.log((1 - on1) / (1 - on0)))
        new = 1 / (1 + np.exp(-np.clip(odds, -30, 30)))
        moved, post = np.abs(new - post).max(initial=0.0), new
        if step > 1 and moved < 1e-4:
            break
        on1 = np.clip((post @ votes + weight * first1) / (post.sum() + weight), 1e-5, 1 - 1e-5)
        on0 = np.clip(((1 - post) @ votes + weight * first0) / ((1 - post).sum() + weight), 1e-5, 1 - 1e-5)
        if step == 0 and m:
            rest = (votes - np.outer(post, on1) - np.outer(1 - post, on0)).astype(np.float32)
            cov = rest.T @ rest / n
            sd = np.sqrt(np.maximum(np.diag(cov), 1e-9))
            share = 1.0 / np.maximum(1.0, (np.abs(cov / np.outer(sd, sd)) > CORRELATED).sum(axis=0))
    return post, share


def train(rows_: np.ndarray, cols: np.ndarray, vals: np.ndarray, n: int, m: int, target: np.ndarray, l2: float = 2e-3, steps: int = 150) -> tuple[np.ndarray, float]:
    """Logistic regression on soft targets by accelerated gradient steps over a sparse matrix."""
    w, b = np.zeros(m), float(np.log(max(target.mean(), 1e-3) / max(1 - target.mean(), 1e-3)))
    mw, vw, mb, vb = np.zeros(m), np.zeros(m), 0.0, 0.0
    pos = np.clip(target.mean(), 0.02, 0.98)
    weight = np.where(target >= 0.5, 0.5 / pos, 0.5 / (1 - pos)) ** 0.5
    for t in range(1, steps + 1):
        z = np.bincount(rows_, weights=vals * w[cols], minlength=n) + b
        g = weight * (1 / (1 + np.exp(-np.clip(z, -30, 30))) - target) / n
        gw, gb = np.bincount(cols, weights=vals * g[rows_], minlength=m) + l2 * w, g.sum()
        mw, vw = 0.9 * mw + 0.1 * gw, 0.999 * vw + 0.001 * gw**2
        mb, vb = 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb**2
        c1, c2 = 1 - 0.9**t, 1 - 0.999**t
        w = w - 0.05 * (mw / c1) / (np.sqrt(vw / c2) + 1e-8)
        b = b - 0.05 * (mb / c1) / (math.sqrt(vb / c2) + 1e-8)
    return w, float(b)


def held_scores(ri: np.ndarray, ci: np.ndarray, va: np.ndarray, n: int, m: int, target: np.ndarray, folds: int = 3) -> np.ndarray:
    """Log odds of every row by a model that was trained without it."""
    out = np.zeros(n)
    fold = np.arange(n) % folds
    for k in range(folds):
        mine = fold[ri] != k
        rows_ = np.flatnonzero(fold != k)
        place = np.full(n, -1)
        place[rows_] = np.arange(len(rows_))
        w, b = train(place[ri[mine]], ci[mine], va[mine], len(rows_), m, target[rows_], steps=100)
        rest = ~mine
        z = np.bincount(ri[rest], weights=va[rest] * w[ci[rest]], minlength=n) + b
        out[fold == k] = z[fold == k]
    return out


def best_cut(z: np.ndarray, gold: np.ndarray, most: float = 3.0) -> float:
    """The middle of the log odds at which the fewest rows are judged against their label."""
    cuts = np.linspace(-most, most, 121)
    right = np.array([((z >= c) == (gold == 1)).sum() for c in cuts])
    best = cuts[right == right.max()]
    return float(best[len(best) // 2])


class Model:
    """Weights of hashed features; a word's weight is the sum over its features, so texts are scored by word."""

    def __init__(self, weights: dict[int, float], bias: float):
        self.weights, self.bias = weights, bias

    def scorer(self):
        weights = self.weights

        class Words(dict):
            def __missing__(self, word):
                if len(self) > 300_000:
                    self.clear()
                x = sum(weights.get(bucket(f), 0.0) for f in features_of(word))
                self[word] = x
                return x

        by_word, bias = Words(), self.bias

        def score(text: str | None) -> float:
            z = bias + sum(map(by_word.__getitem__, sorted(set(WORD.findall((text or "").lower())))))
            return 1 / (1 + math.exp(-max(-30.0, min(30.0, z))))

        return score


def fit(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> Model:
    """Voters, label model and classifier from a bounded sample of rows."""
    given = Model({bucket(w): 4.0 for w in LEXICON}, -3.0)
    sampled = sample(docs, labels, rows)
    sizes = {r["toxic"]: r["count"] for r in sampled.where("toxic >= 0").groupBy("toxic").count().collect()}
    n0, n1 = sizes.get(0, 0), sizes.get(1, 0)
    if not n0 or not n1:
        return given
    used, mined = chosen_features(feature_counts(sampled), n0, n1)
    voters = [*dict.fromkeys([*LEXICON, *mined, *PATTERNS])]
    got = gather(sampled, used, voters, rows)
    gold = np.array([r["toxic"] for r in got])
    votes = np.zeros((len(got), len(voters)), dtype=np.float32)
    ri, ci, va = [], [], []
    for i, r in enumerate(got):
        votes[i, np.frombuffer(r["votes"], dtype="<i4")] = 1
        held = np.frombuffer(r["features"], dtype="<i4").reshape(-1, 2)
        ri.append(np.full(len(held), i)), ci.append(held[:, 0]), va.append(held[:, 1])
    ri, ci, va = (np.concatenate(x).astype(t) for x, t in ((ri, np.int64), (ci, np.int64), (va, np.float64)))
    rate = lambda y: (votes[gold == y].sum(axis=0) + 0.05) / ((gold == y).sum() + 1.0)
    post, _ = label_model(votes, rate(0), rate(1), n1 / (n0 + n1))
    n, m, labelled = len(got), len(used), gold >= 0
    w, b = train(ri, ci, va, n, m, post)
    b -= best_cut(held_scores(ri, ci, va, n, m, post)[labelled], gold[labelled])
    weights = {bucket(x): 1.0 for x in LEXICON if x not in used}
    for f, x in zip(used, w):
        if abs(x) > 1e-4:
            weights[bucket(f)] = weights.get(bucket(f), 0.0) + float(x)
    return Model(weights, b)


def score(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, score) of every whole text."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        f = shipped.value.scorer()
        return lambda k, t: [(k, f(t))]

    return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, score double")


def keep_clean(docs: DataFrame, model: Model, text: str = "text", cut: float = 0.5) -> DataFrame:
    """The documents that score below the cut, all columns."""
    shipped, columns = docs.sparkSession.sparkContext.broadcast(model), docs.columns

    def make():
        f, at = shipped.value.scorer(), columns.index(text)
        return lambda *row: [] if f(row[at]) >= cut else [row]

    return stream_rows(docs, whole_rows(docs), make, docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    scored = score(docs, fit(docs, read(spark, sf_dir, "labels")))
    return scored.select(
        "doc_id",
        F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"),
        "score",
        (F.col("score") >= 0.5).cast("int").alias("predicted"),
    )
