"""Query sets made from the given tables, in the roles of the reported ones."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.functions.pattern import Query
from ctxseek.operators.relational import small
from ctxseek.plans.engine import Engine
from ctxseek.plans.batch import search_batch

SCHEMA = ("qid", "terms", "etype", "truth")


def _numbered(top: DataFrame, order: list, terms, etype: str, truth=None) -> DataFrame:
    """Queries from a few rows: numbered from 1 in the given order."""
    n = F.row_number().over(Window.orderBy(*order))
    return top.select(n.cast("bigint").alias("qid"), terms.alias("terms"), F.lit(etype).alias("etype"), (F.lit(None).cast("string") if truth is None else truth).alias("truth"))


#: Frequent words whose pairs are counted first.
SEEDS = 64


# Every set takes ``words``, (term, count), where the words are counted already.


def workload_1a(store: DataFrame, n: int = 30, etype: str = "phone", words: DataFrame | None = None) -> DataFrame:
    """The most frequent neighbouring pairs of words, each sought near a type.

    A pair is no more frequent than either of its words. The pairs of the most frequent words are counted first; words rarer than the
    last of the best of those can be in no answer, so that by far most pairs are neither shuffled nor counted. The answers are exact, ties too.
    """
    w = F.transform(F.slice("tokens", 1, F.greatest(F.size("tokens") - 1, F.lit(0))), lambda t, i: F.struct(t.alias("a"), F.get("tokens", i + 1).alias("b")))
    every, words = store.select(F.explode(w).alias("p")).select("p.a", "p.b"), word_ranks(store) if words is None else words
    top = [r["term"] for r in words.orderBy(F.desc("count"), "term").limit(SEEDS).collect()]
    best = every.where(F.col("a").isin(top) & F.col("b").isin(top)).groupBy("a", "b").count().orderBy(F.desc("count")).limit(n).collect()
    if len(best) == n and best[-1]["count"] > 1:
        kept = words.where(F.col("count") >= best[-1]["count"]).select(F.col("term").alias("a"))
        kept = small(kept)
        every = every.join(kept, "a", "left_semi").join(kept.withColumnRenamed("a", "b"), "b", "left_semi")
    pairs = every.groupBy("a", "b").count()
    order = [F.desc("count"), F.concat_ws(" ", "a", "b")]
    return _numbered(pairs.orderBy(*order).limit(n), order, F.array("a", "b"), etype)


def workload_1a_events(n: int = 30, kinds: tuple[str, ...] = ("click", "error", "login", "purchase", "view"), spark=None, tokens: DataFrame | None = None) -> DataFrame:
    """Every ordered pair of event types and every single one, sought before ``k``."""
    k = tokens.select("term").distinct()
    pairs = k.select(F.col("term").alias("a")).crossJoin(k.select(F.col("term").alias("b")))  # a handful of event types
    both = pairs.select(F.array("a", "b").alias("terms")).unionByName(k.select(F.array("term").alias("terms")))
    order = [F.size("terms").desc(), F.array_join("terms", " ")]
    return _numbered(both.orderBy(*order).limit(n), order, F.col("terms"), "k")


def word_ranks(store: DataFrame) -> DataFrame:
    return store.select(F.explode("tokens").alias("term")).groupBy("term").count()


def workload_1b(store: DataFrame, n: int = 20, etype: str = "suffixnoun", words: DataFrame | None = None) -> DataFrame:
    """The most frequent single words near the most frequent type."""
    order = [F.desc("count"), F.asc("term")]
    return _numbered((word_ranks(store) if words is None else words).orderBy(*order).limit(n), order, F.array("term"), etype)


def workload_2a(store: DataFrame, n: int = 88, etype: str = "email", left: int = 19, words: DataFrame | None = None) -> DataFrame:
    """For each e-mail instance the rarest word shortly before it; the instance is the known answer."""
    m = store.select("tokens", F.explode("mentions").alias("m")).where(F.col("m.etype") == etype)
    lo = F.greatest(F.col("m.pos") - left, F.lit(0))
    near = m.select(F.col("m.entity").alias("entity"), F.explode(F.slice("tokens", lo + 1, F.col("m.pos") - lo)).alias("term")).distinct()
    freq = word_ranks(store) if words is None else words
    best = near.join(freq, "term").groupBy("entity").agg(F.min(F.struct("count", "term")).alias("b"))
    order = [F.asc("entity")]
    return _numbered(best.orderBy(*order).limit(n), order, F.array("b.term"), etype, F.col("entity"))


def workload_2b(store: DataFrame, n: int = 38, first_rank: int = 41, etype: str = "card", words: DataFrame | None = None) -> DataFrame:
    """Words of middle frequency near a specialised type."""
    order = [F.desc("count"), F.asc("term")]
    top = (word_ranks(store) if words is None else words).orderBy(*order).limit(first_rank + n - 1)
    ranked = top.withColumn("_r", F.row_number().over(Window.orderBy(*order))).where(F.col("_r") >= first_rank)
    return _numbered(ranked, [F.asc("_r")], F.array("term"), etype)


def workloads(store: DataFrame) -> dict[str, DataFrame]:
    return {"1A": workload_1a(store), "1B": workload_1b(store), "2A": workload_2a(store), "2B": workload_2b(store)}


def run_workload(ctx: Engine, queries: DataFrame, plan: str = "document_keyed", k: int | None = None, base: Query | None = None) -> DataFrame:
    """(qid, entity, score, n_tuples, n_docs[, rank]) of all queries of a set, in one job."""
    return search_batch(ctx, queries, plan, k, base)
