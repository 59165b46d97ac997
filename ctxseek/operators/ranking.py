"""Ranked answers, their supporting documents, and page search."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def rank(groups: DataFrame, k: int | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """Answers by score, then by name. With k, at most k for each key, numbered from 1.

    A full ranking is range-partitioned; with k and no key, every task sends at most k rows.
    """
    order = [F.desc("score"), F.asc("entity")]
    if k is None:
        return groups.orderBy(*by, *order)
    if by:
        w = Window.partitionBy(*by).orderBy(*order)
        return groups.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
    top = groups.orderBy(*order).limit(k)
    return top.withColumn("rank", F.row_number().over(Window.orderBy(*order)))  # at most k rows


def with_support(matches: DataFrame, answers: DataFrame) -> DataFrame:
    """The answers with the document that supports each best: the highest match, then the smallest id."""
    best = matches.groupBy("entity").agg(F.max_by("doc", F.struct("mscore", -F.col("doc"))).alias("support_doc"))
    return answers.join(best, "entity", "left")


def evidence(ctx, matches: DataFrame, entity: str, around: int = 10) -> DataFrame:
    """(doc, epos, snippet): every matching place of one answer, with the words around it."""
    places = matches.where(F.col("entity") == entity).select("doc", "epos").distinct()
    lo = F.greatest(F.col("epos") - around, F.lit(0))
    cut = F.array_join(F.slice("tokens", lo + 1, F.col("epos") + around - lo + 1), " ")
    return ctx.store.select("doc", "tokens").join(places, "doc").select("doc", "epos", cut.alias("snippet"))


def page_search(ctx, terms: tuple[str, ...], scorer: str = "tf", k1: float = 1.2, b: float = 0.75) -> DataFrame:
    """(doc, score): the documents that hold all words, by word counts or by BM25."""
    names = list(dict.fromkeys(terms))
    tf = ctx.term_postings().where(F.col("term").isin(*names)).groupBy("doc", "term").agg(F.count("*").alias("tf"))
    if scorer == "tf":
        score = F.sum("tf")
        rows = tf
    elif scorer == "bm25":
        length = ctx.store.select("doc", F.size("tokens").alias("n"))
        total = length.agg(F.count("*").alias("docs"), F.avg("n").alias("mean"))
        df = tf.groupBy("term").agg(F.count("*").alias("df"))
        rows = tf.join(length, "doc").join(F.broadcast(df), "term").crossJoin(F.broadcast(total))  # a row for each word; one row
        idf = F.log(1 + (F.col("docs") - F.col("df") + 0.5) / (F.col("df") + 0.5))
        score = F.round(F.sum(idf * F.col("tf") * (k1 + 1) / (F.col("tf") + k1 * (1 - b + b * F.col("n") / F.col("mean")))), 6)
    else:
        raise ValueError(f"unknown scorer {scorer!r}")
    return rows.groupBy("doc").agg(F.count("*").alias("_w"), score.alias("score")).where(F.col("_w") == len(names)).select("doc", "score")


#: Parts that scores, and keys of one frequent score, are cut into.
PARTS = 64


def positions(found: DataFrame, key: str = "doc", parts: int = PARTS) -> DataFrame:
    """The rows with ``position``, from 1, by score downwards and then by a numeric key.

    Quantiles cut the scores into parts; a score that is a quantile itself, as any frequent one is, makes a part of its own, which
    quantiles of the keys cut further. Counts of the parts, a number of rows that doesn't grow, give every part's first position, and only
    rows of one part are sorted together, so no task gets a large share of all rows.
    """
    at = F.array(*(F.lit(i / parts) for i in range(1, parts)))
    cuts = found.agg(F.percentile_approx("score", at, 10000).alias("s"), F.percentile_approx(key, at, 10000).alias("k")).first()
    scores, keys = (sorted(set(c or ())) for c in (cuts["s"], cuts["k"]))
    place = lambda c, values: sum((F.when(c > F.lit(v), 1).otherwise(0) for v in values), F.lit(0))
    own = F.col("score").isin(scores) if scores else F.lit(False)
    # higher scores come first: parts are numbered from the top, a quantile's own part after the part above it
    part = -(2 * place(F.col("score"), scores) + F.when(own, 1).otherwise(0))
    dealt = found.withColumn("_p", part).withColumn("_q", F.when(own, place(F.col(key), keys)).otherwise(0))
    sizes = dealt.groupBy("_p", "_q").agg(F.count("*").alias("_n"))
    above = F.sum("_n").over(Window.orderBy("_p", "_q").rowsBetween(Window.unboundedPreceding, -1))
    starts = sizes.select("_p", "_q", F.coalesce(above, F.lit(0)).alias("_above"))  # at most twice ``parts`` times ``parts`` rows
    within = F.row_number().over(Window.partitionBy("_p", "_q").orderBy(F.desc("score"), key))
    return dealt.join(F.broadcast(starts), ["_p", "_q"]).withColumn("position", F.col("_above") + within).drop("_p", "_q", "_above")


def best_pages(ctx, terms: tuple[str, ...], top_k: int | None = None, top_percent: int | None = None, scorer: str = "tf") -> DataFrame:
    """(doc): the best pages of a page search, a number of them or a share of those found."""
    found = page_search(ctx, terms, scorer)
    if top_k is not None:
        return found.orderBy(F.desc("score"), F.asc("doc")).limit(top_k).select("doc")
    n = found.count()
    return positions(found).where(F.col("position") <= -(-n * (top_percent or 100) // 100)).select("doc")
