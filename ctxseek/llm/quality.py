"""Quality rules: repetition rules and a hashed n-gram log-likelihood ratio.

Counts of hashed unigrams and bigrams, over words and over word shapes, are gathered from every
document (the raw corpus) and from every document labelled good (the target). A document's
score is the mean log ratio of the two multinomials over its n-grams; it is kept if the score
reaches a threshold, which is set once from a histogram over all labelled rows and applied to every document alike.

Defined cases: null and wordless texts have zero counts and fail the base rules; repeated rows are
judged each for itself; with no labelled rows the threshold passes all; empty tables give an empty
table; further columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from itertools import count

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import few, materialise, read, stream_rows, type_of

#: Buckets of the hashed n-grams, and steps of a score of one in the histogram that the threshold is read from.
BUCKETS, STEPS = 1 << 14, 10_000
#: Fixed values of the base rules.
MIN_WORDS, REPEAT_SHARE = 50, 50
SPACE = "\x20\x09\x0a\x0b\x0c\x0d"
SYMBOLS = "#*$%&|<>"
#: Mixed into the second word's hash of a bigram, so that order counts.
_PRIME = np.uint32(2654435761)


def repeated_words(words: list[bytes], window: int = 3) -> int:
    """Words that lie in a window of words which the text has twice or more."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    # a word's number is its first place, so that no word is looked up twice
    ids = np.fromiter(map({}.setdefault, words, count()), dtype=np.int64, count=len(words))
    key = ids[:n]
    for i in range(1, window):
        _, key = np.unique(key * len(words) + ids[i : i + n], return_inverse=True)
    again = np.bincount(key)[key] >= 2
    if not again.any():
        return 0
    covered = np.zeros(len(words), dtype=bool)
    for i in range(window):
        covered[i : i + n] |= again
    return int(covered.sum())


def base_measures(text: str | None) -> tuple[list[bytes], int, int, int, int]:
    """(words, word_chars, n_symbols, n_dup_lines, n_repeat_words) of a whole text."""
    text = text or ""
    words = text.encode("utf-8", "surrogatepass").split()
    word_chars = len(text) - sum(text.count(c) for c in SPACE)
    n_symbols = sum(text.count(c) for c in SYMBOLS)
    seen: set[str] = set()
    dup = 0
    if "\n" in text:
        for line in text.split("\n"):
            if line.strip(SPACE):
                dup += line in seen
                seen.add(line)
    return words, word_chars, n_symbols, dup, repeated_words(words)


_SHAPES = ((re.compile(rb"[a-z\x80-\xff]+"), b"a"), (re.compile(rb"[A-Z]+"), b"A"), (re.compile(rb"[0-9]+"), b"0"))


class Hasher(dict):
    """Word to its own hash and its shape's, 32 bits each in one number, kept for the words seen last."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 200_000:
            self.clear()
        shape = word
        for pattern, mark in _SHAPES:
            shape = pattern.sub(mark, shape)
        self[word] = out = zlib.crc32(word.lower()) << 32 | zlib.crc32(b"\x00" + shape[:8])
        return out


def ngram_buckets(words: list[bytes], hasher: Hasher) -> np.ndarray:
    """Buckets of all unigrams and bigrams of words and of shapes, repeats included."""
    if not words:
        return np.zeros(0, dtype=np.int64)
    both = np.fromiter(map(hasher.__getitem__, words), dtype=np.uint64, count=len(words)).view(np.uint32).reshape(-1, 2)
    pair = both[:-1] ^ (both[1:] * _PRIME + np.uint32(1))
    pair ^= pair >> np.uint32(15)
    return (np.concatenate((both.ravel(), pair.ravel())) & np.uint32(BUCKETS - 1)).astype(np.int64)


class Model:
    """Log ratio of each bucket and the threshold on the mean."""

    def __init__(self, ratio: np.ndarray, threshold: float):
        self.ratio, self.threshold = ratio, threshold

    def score(self, words: list[bytes], hasher: Hasher) -> float:
        buckets = ngram_buckets(words, hasher)
        return float(self.ratio[buckets].mean()) if len(buckets) else -99.0


def labelled(labels: DataFrame) -> DataFrame:
    """(doc_id, quality): one row for each labelled id, its worst label."""
    usable = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull())
    return usable.groupBy("doc_id").agg(F.min("quality").cast("int").alias("quality"))


def with_quality(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(text, quality) of every document; labels are few numbers a row and are sent only if there are few of them."""
    written = materialise(labelled(labels), "labels")
    return docs.select("doc_id", "text").join(few(written), "doc_id", "left").select("text", "quality")


def count_buckets(marked: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Counts of all documents and of the trusted ones, each an array of the fixed number of buckets."""

    def make():
        raw, target, hasher = np.zeros(BUCKETS, dtype=np.int64), np.zeros(BUCKETS, dtype=np.int64), Hasher()

        def step(text, quality):
            b = np.bincount(ngram_buckets((text or "").encode("utf-8", "surrogatepass").split(), hasher), minlength=BUCKETS)
            np.add(raw, b, out=raw)
            if quality == 1:
                np.add(target, b, out=target)

        step.finish = lambda: ((int(i), int(raw[i]), int(target[i])) for i in np.flatnonzero(raw))
        return step

    parts = stream_rows(marked, [F.col("text"), F.col("quality")], make, "bucket int, raw bigint, target bigint")
    raw, target = np.zeros(BUCKETS), np.zeros(BUCKETS)
    for r in parts.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")).collect():
        raw[r["bucket"]], target[r["bucket"]] = r["raw"], r["target"]
    return raw, target


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    marked = with_quality(docs, labels)
    raw, target = count_buckets(marked)
    smooth = lambda c: np.log((c + 1.0) / (c.sum() + BUCKETS))
    ratio = smooth(target) - smooth(raw)
    shipped = docs.sparkSession.sparkContext.broadcast(Model(ratio, 0.0))

    def make():
        model, hasher = shipped.value, Hasher()
        return lambda text, quality: [(int(quality), math.floor(STEPS * model.score((text or "").encode("utf-8", "surrogatepass").split(), hasher)))]

    steps = stream_rows(marked.where(F.col("quality").isin(0, 1)), [F.col("text"), F.col("quality")], make, "quality int, step bigint")
    # log ratios lie between bounds that the number of buckets sets, so that there are so many steps at most
    per = steps.groupBy("step").agg(F.count_if(F.col("quality") == 1).alias("good"), F.count_if(F.col("quality") == 0).alias("bad")).orderBy("step").collect()
    return Model(ratio, best_cut([(r["step"], r["good"], r["bad"]) for r in per]))


def best_cut(steps: list[tuple[int, int, int]]) -> float:
    """The step that parts labelled good from bad best, half-way to the next step with bad ones below; good ones weigh double."""
    all_good, all_bad = sum(g for _, g, _ in steps), sum(b for *_, b in steps)
    if not all_good or not all_bad:
        return -math.inf
    lost = caught = 0
    best, cut, below, last_bad = -math.inf, steps[0][0], None, None
    for step, good, bad in steps:
        gain = caught / all_bad - 2 * lost / all_good
        if gain > best:
            best, cut, below = gain, step, last_bad
        lost, caught = lost + good, caught + bad
        last_bad = step if bad else last_bad
    return ((cut + below + 1) / 2 if below is not None else cut) / STEPS


SCHEMA = "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean, score double"


def judge(docs: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The measures, the base verdict, the score and the final verdict of every whole text."""
    shipped = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        m, hasher = shipped.value, Hasher()

        def step(k, t):
            words, chars, symbols, dup, repeat = base_measures(t)
            n = len(words)
            failed = n < MIN_WORDS or 100 * repeat > REPEAT_SHARE * n
            s = m.score(words, hasher)
            yield k, n, chars, symbols, dup, repeat, failed, not failed and s >= m.threshold, s

        return step

    return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, {SCHEMA}")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    return judge(docs, fit(docs, read(spark, sf_dir, "labels")))
