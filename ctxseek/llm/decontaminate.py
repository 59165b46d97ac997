"""Benchmark decontamination by a BM25 index of the test items with block-max WAND.

The items are cut into segments and indexed once; every passage of every training document is
a query. Impacts are divided by a segment's own full score, so that a score of 1 means that the
passage has all of its words. A passage is scored only where the sum of block maxima of its words
can reach the threshold, which skips blocks and never a hit. Hits are then verified: words of the
question and of the answer must be covered by shared shingles. Passages are taken many at a time: the bound that WAND checks
at a pivot is summed here for every (passage, block) at once, and only blocks that reach the threshold are opened.

The index covers one block of items of bounded size at a time; more items mean more passes over
the documents, never a larger broadcast. Every passage that hits an item is a place to verify, the best first,
until one holds.

Defined cases: null and empty texts and items match nothing; repeated rows, and texts that share an id, are reported
once for each (id, item), with the best place of any; long texts are cut into overlapping passages and lose nothing; empty tables give
an empty result; further columns are ignored.
"""

from __future__ import annotations

import math
import re
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import read, stream_rows, type_of, whole_rows

#: ASCII letters, digits and everything beyond ASCII make words; all else parts them.
_PARTING = bytes(b if chr(b).isalnum() or b >= 128 else 32 for b in range(256))
#: BM25 parameters, words in a segment, part of a segment's own score that makes a candidate.
K1, B, SEGMENT, THRESHOLD = 1.2, 0.75, 64, 0.5
#: Words in a shingle and part of the words that shared shingles must cover.
SHINGLE, COVER = 5, 0.8
#: Segments in a block of the postings' maxima, scores held at once, and characters of items in one index.
BLOCK_ITEMS, DENSE, INDEX_CHARS = 64, 1 << 20, 4 << 20


def words_of(text: str | None) -> list[bytes]:
    return (text or "").lower().encode("utf-8", "surrogatepass").translate(_PARTING).split()


def split_item(text: str) -> tuple[list[bytes], list[bytes]]:
    """Question and answer: the answer is what follows the last question mark, else the last sentence."""
    mark = text.rfind("?")
    if mark < 0 or not words_of(text[mark + 1 :]):
        ends = [m.start() for m in re.finditer(r"[.!?](?=\s+\w)", text)]
        mark = ends[-1] if ends else len(text)
    return words_of(text[: mark + 1]), words_of(text[mark + 1 :])


def shingles(words: list[bytes], size: int = SHINGLE) -> list[tuple[bytes, ...]]:
    size = min(size, len(words))
    return [tuple(words[i : i + size]) for i in range(len(words) - size + 1)] if size else []


def coverage(part: list[bytes], there: set[tuple[bytes, ...]], size: int = SHINGLE) -> float:
    """Part of the words of ``part`` that lie in a shingle that is ``there``; an empty part is covered."""
    if not part:
        return 1.0
    size = min(size, len(part))
    hit = np.zeros(len(part), dtype=bool)
    for i, s in enumerate(shingles(part, size)):
        if s in there:
            hit[i : i + size] = True
    return float(hit.mean())


def _opened(start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The rows of some lists laid end to end: which list each comes from, and where it is stored."""
    ends = np.cumsum(length)
    row = np.repeat(np.arange(len(length)), length)
    return row, np.arange(len(row)) + np.repeat(start - (ends - length), length)


class Index:
    """Postings of item segments with normalised impacts and maxima for each block of segments."""

    def __init__(self, items: list[tuple[int, str]], df: dict[bytes, int] | None = None, n_items: int | None = None):
        self.items = [(i, *split_item(t)) for i, t in items]
        segments: list[tuple[int, list[bytes]]] = []
        for k, (_, q, a) in enumerate(self.items):
            whole = q + a
            step = max(1, math.ceil(len(whole) / SEGMENT))
            size = math.ceil(len(whole) / step) if whole else 1
            segments += [(k, whole[j : j + size]) for j in range(0, len(whole), size)]
        self.owner = np.array([k for k, _ in segments], dtype=np.int64)
        self.longest = max((len(q) + len(a) for _, q, a in self.items), default=0)
        if df is None:
            df = Counter(w for _, q, a in self.items for w in set(q + a))
        n = n_items or len(self.items)
        mean = sum(len(w) for _, w in segments) / len(segments) if segments else 1.0
        postings: dict[bytes, list[tuple[int, float]]] = {}
        for s, (_, words) in enumerate(segments):
            tf = Counter(words)
            own = {w: math.log(1 + (n - df.get(w, 1) + 0.5) / (df.get(w, 1) + 0.5)) * c * (K1 + 1) / (c + K1 * (1 - B + B * len(words) / mean)) for w, c in tf.items()}
            full = sum(own.values())
            for w, x in own.items():
                postings.setdefault(w, []).append((s, x / full))
        self.term = {w: i for i, w in enumerate(postings)}
        lists = list(postings.values())
        self.n_segments = max(1, len(segments))
        self.length = np.array([len(p) for p in lists], dtype=np.int64)
        self.start = np.concatenate(([0], np.cumsum(self.length)))[:-1].astype(np.int64)
        self.segment = np.array([s for p in lists for s, _ in p], dtype=np.int64)
        self.impact = np.array([x for p in lists for _, x in p])
        #: For each term the blocks that it occurs in, with the largest impact there.
        n_blocks = (self.n_segments + BLOCK_ITEMS - 1) // BLOCK_ITEMS
        top = np.zeros((len(lists), n_blocks))
        np.maximum.at(top, (np.repeat(np.arange(len(lists)), self.length), self.segment // BLOCK_ITEMS), self.impact)
        term, self.block = np.nonzero(top)
        self.block_max, self.n_blocks = top[term, self.block], n_blocks
        self.block_length = np.bincount(term, minlength=len(lists))
        self.block_start = np.concatenate(([0], np.cumsum(self.block_length)))[:-1].astype(np.int64)

    def search(self, terms: np.ndarray, passage: np.ndarray, n_passages: int, threshold: float) -> list[tuple[int, int, float]]:
        """(passage, segment, score) wherever a passage's distinct terms reach the threshold.

        ``terms[i]`` occurs in ``passage[i]``, each pair once. Block maxima are summed first; lists
        are opened only for the (passage, block) pairs whose sum reaches the threshold.
        """
        found: list[tuple[int, int, float]] = []
        chunk = max(1, DENSE // self.n_segments)
        for lo in range(0, n_passages, chunk):
            inside = (passage >= lo) & (passage < lo + chunk) if n_passages > chunk else slice(None)
            t, w = terms[inside], passage[inside] - lo
            n = min(chunk, n_passages - lo)
            row, at = _opened(self.block_start[t], self.block_length[t])
            bound = np.bincount(w[row] * self.n_blocks + self.block[at], weights=self.block_max[at], minlength=n * self.n_blocks)
            live = bound >= threshold
            if not live.any():
                continue
            keep = live.reshape(n, self.n_blocks).any(axis=1)[w]
            t, w = t[keep], w[keep]
            row, at = _opened(self.start[t], self.length[t])
            if self.n_blocks > 1:
                some = live[w[row] * self.n_blocks + self.segment[at] // BLOCK_ITEMS]
                row, at = row[some], at[some]
            score = np.bincount(w[row] * self.n_segments + self.segment[at], weights=self.impact[at], minlength=n * self.n_segments)
            found += [(lo + int(i) // self.n_segments, int(i) % self.n_segments, float(score[i])) for i in np.flatnonzero(score >= threshold)]
        return found

    def matches(self, text: str | None, threshold: float = THRESHOLD, cover: float = COVER) -> list[tuple[int, float, float, float, int]]:
        """(item, score, question overlap, answer overlap, first word) of every item that a text leaks."""
        words = words_of(text)
        if not words or not self.term:
            return []
        get = self.term.get
        ids = np.fromiter((get(w, -1) for w in words), dtype=np.int64, count=len(words))
        known = np.flatnonzero(ids >= 0)
        if not len(known):
            return []
        # passages of two steps' words, one beginning at every step; a word counts once in each
        ids, at = ids[known], known // SEGMENT
        order = np.argsort(ids, kind="stable")
        before = np.full(len(ids), -1, dtype=np.int64)
        same = ids[order[1:]] == ids[order[:-1]]
        before[order[1:][same]] = at[order[:-1][same]]
        first, second = before < at, (before < at - 1) & (at > 0)
        terms, passage = np.concatenate((ids[first], ids[second])), np.concatenate((at[first], at[second] - 1))
        hits: dict[int, dict[int, float]] = {}
        for p, s, score in self.search(terms, passage, int(at[-1]) + 1, threshold):
            places = hits.setdefault(int(self.owner[s]), {})
            places[p] = max(score, places.get(p, 0.0))
        out = []
        for k, places in hits.items():
            item, q, ans = self.items[k]
            sizes = {min(SHINGLE, len(p)) for p in (q, ans) if p}
            for p, score in sorted(places.items(), key=lambda x: (-x[1], x[0])):  # the best one that verifies is reported
                a = p * SEGMENT
                around = words[max(0, a - self.longest) : a + 2 * SEGMENT + self.longest]
                there = {tuple(around[i : i + n]) for n in sizes for i in range(len(around) - n + 1)}
                q_cover, a_cover = coverage(q, there), coverage(ans, there)
                if q_cover >= cover and a_cover >= cover:
                    out.append((item, score, q_cover, a_cover, a))
                    break
        return sorted(out)


def item_blocks(items: DataFrame, key: str, text: str, limit: int = INDEX_CHARS):
    """Blocks of items, each of bounded size, with the document frequencies over all items."""
    total = items.agg(F.sum(F.length(text)), F.count(text)).first()
    n = max(1, math.ceil((total[0] or 0) / limit))
    if n == 1:
        yield [(r[0], r[1] or "") for r in items.select(key, text).collect()], None, int(total[1] or 0)
        return
    terms = items.select(key, F.explode(F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(r"[a-z0-9\x{80}-\x{10FFFF}]+"), F.lit(0)))).alias("w"))
    freq = terms.groupBy("w").count()
    part = F.pmod(F.xxhash64(F.col(key)), F.lit(n))
    for b in range(n):
        rows = items.where(part == b).select(key, text).collect()
        mine = terms.where(part == b).select("w").distinct().join(freq, "w").collect()
        yield [(r[0], r[1] or "") for r in rows], {r[0].encode(): r[1] for r in mine}, int(total[1])


def leaks(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", limit: int = INDEX_CHARS) -> DataFrame:
    """(key, item, score, question_overlap, answer_overlap, first_word) for every leaked item of every document."""
    schema = f"{key} {type_of(docs, key)}, {item} {type_of(items, item)}, score double, question_overlap double, answer_overlap double, first_word bigint"
    out = None
    for rows, df, n in item_blocks(items, item, item_text, limit):
        shipped = docs.sparkSession.sparkContext.broadcast((rows, df, n))

        def make(shipped=shipped):
            index = Index(*shipped.value)
            return lambda k, t: [(k, i, round(s, 6), round(q, 6), round(a, 6), at) for i, s, q, a, at in index.matches(t)]

        found = stream_rows(docs, [F.col(key), F.col(text)], make, schema)
        out = found if out is None else out.unionByName(found)
    # one id on several texts: the best place of any, ties by the measures and then the earliest
    best = F.max(F.struct("score", "question_overlap", "answer_overlap", (-F.col("first_word")).alias("at"))).alias("b")
    return out.groupBy(key, item).agg(best).select(key, item, "b.score", "b.question_overlap", "b.answer_overlap", (-F.col("b.at")).alias("first_word"))


def clean(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents that leak no item; every row of a leaking text goes, the rest stays as it is."""
    columns = docs.columns
    out = docs
    for rows, df, n in item_blocks(items, "item_id", "text"):
        shipped = docs.sparkSession.sparkContext.broadcast((rows, df, n))

        def make(shipped=shipped):
            index, at = Index(*shipped.value), columns.index(text)
            return lambda *row: [] if index.matches(row[at]) else [row]

        out = stream_rows(out, whole_rows(docs), make, docs.schema)
    return out


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
