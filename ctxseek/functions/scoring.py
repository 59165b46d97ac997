"""Local scores of tuples and their folding for each thing."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.functions.pattern import Pattern

MICRO = 1_000_000
_LOCAL: dict[str, Callable[..., Column]] = {
    "hit": lambda span, conf: F.lit(1).cast("bigint"),
    "proximity": lambda span, conf: F.floor(F.lit(MICRO) / F.greatest(span, F.lit(1))).cast("bigint"),
    "hit_conf": lambda span, conf: F.round(conf * MICRO).cast("bigint"),
}


def register_local(name: str, fn: Callable[[Column, Column], Column]) -> None:
    """Add a local score: a function of the tuple's span and the mention's confidence, as Columns."""
    _LOCAL[name] = fn


def local_score(name: str, pattern: Pattern, words: list[Column], thing: Column, conf: Column | None = None) -> Column:
    if name not in _LOCAL:
        raise ValueError(f"unknown local score {name!r}")
    return _LOCAL[name](pattern.span(words, thing), F.lit(1.0) if conf is None else conf)


#: Values kept by the mean of the best.
TOP_R = 3


def fold(matches: DataFrame, agg: str = "sum", unit: str = "tuple", key: tuple[str, ...] = ("entity",), stats: DataFrame | None = None) -> DataFrame:
    """(key, score, n_tuples, n_docs): matches (key, doc, epos, mscore) folded for each thing.

    unit "occurrence" first takes the best tuple of each place. Folds have a state of
    fixed size, so that Spark sums before it shuffles; "top_r" ranks within each task first. "lift" divides by what the type's and the thing's
    frequencies let expect; ``stats`` is (entity, n) of the type.
    """
    by = list(key)
    if unit == "occurrence":
        matches = matches.groupBy(*by, "doc", "epos").agg(F.max("mscore").alias("mscore"), F.count("*").alias("_t"))
    elif unit == "tuple":
        matches = matches.withColumn("_t", F.lit(1).cast("bigint"))
    else:
        raise ValueError(f"unknown unit {unit!r}")
    share = F.least(F.col("mscore") / MICRO, F.lit(0.999999))
    kinds = {
        "sum": F.sum("mscore"),
        "max": F.max("mscore"),
        "count": F.count("*"),
        "docs": F.countDistinct("doc"),
        "avg": F.round(F.avg("mscore"), 6),
        "noisy_or": F.round(1 - F.exp(F.sum(F.log1p(-share))), 6),
        "lift": F.sum("mscore"),
        "top_r": F.count("*"),
    }
    if agg not in kinds:
        raise ValueError(f"unknown fold {agg!r}")
    if agg == "top_r":
        # tasks send no more than the best few of a thing
        w = Window.partitionBy(*by).orderBy(F.desc("mscore"))
        best = matches.withColumn("_place", F.row_number().over(w)).where(F.col("_place") <= TOP_R)
        best = best.groupBy(*by).agg(F.round(F.avg("mscore"), 6).alias("_best"))
    out = matches.groupBy(*by).agg(kinds[agg].alias("score"), F.sum("_t").alias("n_tuples"), F.countDistinct("doc").alias("n_docs"))
    if agg == "top_r":
        out = out.join(best, by).select(*by, F.col("_best").alias("score"), "n_tuples", "n_docs")
    if agg == "lift":
        if stats is None:
            raise ValueError("lift needs the frequencies of the type's things")
        every = stats.agg(F.sum("n").alias("all_n"))
        hits = out.agg(F.sum("score").alias("all_s"))
        out = out.join(stats.select("entity", "n"), "entity").crossJoin(F.broadcast(every)).crossJoin(F.broadcast(hits))  # single rows
        out = out.select(*by, F.round(F.col("score") * F.col("all_n") / (F.col("n") * F.col("all_s")), 6).alias("score"), "n_tuples", "n_docs")
    return out
