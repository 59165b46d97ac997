"""User functions for what Column expressions can't say, and an independent matcher to hold plans against."""

from __future__ import annotations

import math
import re
from itertools import product

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.udtf import UserDefinedTableFunction

from ctxseek.functions.pattern import Pattern
from ctxseek.functions.shipping import ship_package

#: Parts of the token pattern for Python's engine, which has no letter classes.
_TOKEN = re.compile(
    r"[a-z0-9._%+-]+@[a-z0-9-]+(?:\.[a-z0-9-]+)+|\+1 \([0-9]{3}\) [0-9]{3}-[0-9]{4}"
    r"|[0-9]{1,3}(?:\.[0-9]{1,3}){3}|token = \"[0-9a-f]{40}\"|[^\W_]+"
)


class Tokenise:
    """A table function: tokenise(text) gives a text's (pos, term) rows."""

    def eval(self, text: str):
        for i, m in enumerate(_TOKEN.finditer((text or "").lower())):
            yield i, m[0]


def register_udtfs(spark: SparkSession) -> UserDefinedTableFunction:
    ship_package(spark)
    fn = F.udtf(Tokenise, returnType="pos int, term string")
    spark.udtf.register("tokenise", fn)
    return fn


def gap_score(scale: float = 10.0):
    """A pandas UDF over (array of word positions, the thing's position): the mean exponential of the distance."""

    @F.pandas_udf("double")
    def score(words: pd.Series, thing: pd.Series) -> pd.Series:
        return pd.Series([round(sum(math.exp(-abs(t - w) / scale) for w in ws) / max(1, len(ws)), 6) for ws, t in zip(words, thing)])

    return score


def trimmed_mean(share: float = 0.1):
    """A grouped pandas UDF: the mean without the lowest and highest share of a thing's scores."""

    @F.pandas_udf("double")
    def fold(scores: pd.Series) -> float:
        n = int(len(scores) * share)
        return round(float(scores.sort_values().iloc[n : len(scores) - n].mean()), 6)

    return fold


def matches_here(pattern: Pattern, lists: list[list[int]], thing: int, terms: tuple[str, ...]) -> int:
    """How many choices of one position from each list match around a thing; plain Python."""
    found = 0
    at = len(lists) if pattern.slot is None else pattern.slot
    for words in product(*lists):
        chain = [*words[:at], thing, *words[at:]]
        if pattern.ordered:
            ok = all(a < b for a, b in zip(chain, chain[1:]))
        else:
            ok = thing not in words and len(set(words)) == len(words)
            ok = ok and all(words[i] < words[j] for i in range(len(words)) for j in range(i + 1, len(words)) if terms[i] == terms[j])
        i = 0
        for size in pattern.phrases:
            ok = ok and all(words[j] == words[j - 1] + 1 for j in range(i + 1, i + size))
            i += size
        if ok and pattern.widest is not None and words:
            ok = max(chain) - min(chain) <= pattern.widest
        found += ok
    return found


def matcher_pandas(store: DataFrame, terms: tuple[str, ...], etype: str, pattern: Pattern) -> DataFrame:
    """(entity, score): the document loop, one document at a time, as a check on the plans."""
    ship_package(store.sparkSession)

    def run(frames):
        for frame in frames:
            rows = []
            for tokens, mentions in zip(frame["tokens"], frame["mentions"]):
                lists = [[i for i, t in enumerate(tokens) if t == term] for term in terms]
                for m in mentions:
                    if m["etype"] == etype:
                        n = matches_here(pattern, lists, m["pos"], terms)
                        if n:
                            rows.append((m["entity"], n))
            yield pd.DataFrame(rows, columns=["entity", "n"])

    hits = store.select("tokens", "mentions").mapInPandas(run, "entity string, n bigint")
    return hits.groupBy("entity").agg(F.sum("n").alias("score"))


def cogroup_merge(words: DataFrame, things: DataFrame, window: int = 20) -> DataFrame:
    """(entity, n): a merge of one word's list and the type's, document by document, for ordered windows."""

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        at = sorted(a["pos"])
        out = []
        for e, entity in zip(b["epos"], b["entity"]):
            n = sum(1 for p in at if p < e <= p + window - 1)
            if n:
                out.append((entity, n))
        return pd.DataFrame(out, columns=["entity", "n"])

    pairs = words.groupBy("doc").cogroup(things.groupBy("doc")).applyInPandas(run, "entity string, n bigint")
    return pairs.groupBy("entity").agg(F.sum("n").alias("score"))
