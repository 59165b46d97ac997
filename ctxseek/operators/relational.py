"""The relational surface that users of the lists need: joins, folds, windows and set tests."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


#: Bytes that are broadcast at most.
BROADCAST_BYTES = 64 << 20


def measured_bytes(df: DataFrame) -> Column:
    """The bytes of a frame's cells, as a fold: letters of strings, of arrays' strings too, and eight for each other cell."""
    size = F.lit(16)
    for f in df.schema.fields:
        kind, c = f.dataType.simpleString(), F.col(f"`{f.name}`")
        if kind == "string":
            size = size + 2 * F.coalesce(F.length(c), F.lit(0)) + 8
        elif kind == "array<string>":
            size = size + F.coalesce(F.aggregate(c, F.lit(0), lambda a, x: a + 2 * F.coalesce(F.length(x), F.lit(0)) + 8), F.lit(0)) + 8
        else:
            size = size + 8
    return F.coalesce(F.sum(size), F.lit(0))


def small(df: DataFrame, limit: int = BROADCAST_BYTES) -> DataFrame:
    """The frame, marked for broadcast only if its measured bytes allow it; else joined by a shuffle."""
    return F.broadcast(df) if df.agg(measured_bytes(df)).first()[0] <= limit else df


def select_list(df: DataFrame, column: str, value, columns: list[str] | None = None) -> DataFrame:
    """Rows of one key, only the columns asked for; filter and columns reach the scan."""
    out = df.where(F.col(column) == value)
    return out.select(*columns) if columns else out


def context_join(lists: list[DataFrame], key: list[str], condition: Column) -> DataFrame:
    """Join lists on equal keys and keep what satisfies a further condition."""
    out = lists[0]
    for one in lists[1:]:
        out = out.join(one, key)
    return out.where(condition)


def semi_docs(lists: list[DataFrame]) -> DataFrame:
    """(doc): documents in all lists."""
    out = lists[0].select("doc").distinct()
    for one in lists[1:]:
        out = out.join(one, "doc", "left_semi")
    return out


def without_term(df: DataFrame, barred: DataFrame) -> DataFrame:
    return df.join(barred, "doc", "left_anti")


def band_join(a: DataFrame, b: DataFrame, width: int, block: int | None = None) -> DataFrame:
    """Pairs of rows of one document at most ``width`` positions apart: (doc, a_pos, b_pos).

    Positions are cut into blocks; a row of the second side visits the blocks that it can reach, so that
    the join has an equal key and no document's rows meet all of its others.
    """
    block = block or max(1, width)
    left = a.select("doc", F.col("pos").alias("a_pos"), F.floor(F.col("pos") / block).alias("_b"))
    reach = F.sequence(F.floor((F.col("pos") - width) / block), F.floor((F.col("pos") + width) / block))
    right = b.select("doc", F.col("pos").alias("b_pos"), F.explode(reach).alias("_b"))
    return left.join(right, ["doc", "_b"]).where(F.abs(F.col("a_pos") - F.col("b_pos")) <= width).select("doc", "a_pos", "b_pos")


def asof_left(a: DataFrame, b: DataFrame, value: str = "pos") -> DataFrame:
    """(doc, pos, before): for each row of the first side the nearest earlier position of the second."""
    both = a.select("doc", "pos", F.lit(None).cast("int").alias("_v"), F.lit(0).alias("_side")).unionByName(b.select("doc", "pos", F.col(value).cast("int").alias("_v"), F.lit(1).alias("_side")))
    w = Window.partitionBy("doc").orderBy("pos", "_side").rowsBetween(Window.unboundedPreceding, -1)
    return both.withColumn("before", F.last("_v", ignorenulls=True).over(w)).where(F.col("_side") == 0).select("doc", "pos", "before")


def interval_join(a: DataFrame, b: DataFrame, key: str, at: str, lo: str, hi: str) -> DataFrame:
    """Rows of both sides with equal key where the first's time lies in the second's interval."""
    return a.join(b, key).where(F.col(at).between(F.col(lo), F.col(hi)))


def zero_fill(every: DataFrame, answers: DataFrame, key: str = "entity") -> DataFrame:
    """All things with their score, zero for those without a match."""
    return every.select(key).distinct().join(answers.select(key, "score"), key, "left").select(key, F.coalesce("score", F.lit(0)).alias("score"))


def star_join(tables: dict[str, DataFrame]) -> DataFrame:
    """Lines with their order, customer, part, supplier, nation and region."""
    t = tables
    return (
        t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
        .join(t["part"], F.col("l_partkey") == F.col("p_partkey"))
        .join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))
        .join(t["nation"], F.col("s_nationkey") == F.col("n_nationkey"))
        .join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    )


def salted_fold(matches: DataFrame, key: str, agg: Column, salts: int = 16, combine=F.sum) -> DataFrame:
    """(key, score): a fold in two steps, for things that own a large share of all rows."""
    part = matches.groupBy(key, F.pmod(F.xxhash64(*matches.columns), F.lit(salts)).alias("_salt")).agg(agg.alias("_part"))
    return part.groupBy(key).agg(combine("_part").alias("score"))


def grouping(df: DataFrame, kind: str, columns: list[str], aggs: list[Column]) -> DataFrame:
    """rollup, cube or plain groups, with the id of the grouping."""
    g = {"rollup": df.rollup, "cube": df.cube, "groups": df.groupBy}[kind](*columns)
    return g.agg(*aggs, *([F.grouping_id().cast("bigint").alias("gid")] if kind != "groups" else []))


def pivot_metrics(costs: DataFrame, metrics: tuple[str, ...]) -> DataFrame:
    """One row for each plan, a column for each metric."""
    return costs.groupBy("plan").pivot("metric", list(metrics)).agg(F.first("value"))


def top_k(df: DataFrame, order: list, k: int, by: list[str] | None = None) -> DataFrame:
    """The first k rows in an order, or the first k for each key."""
    if not by:
        return df.orderBy(*order).limit(k)
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumn("_k", F.row_number().over(w)).where(F.col("_k") <= k).drop("_k")


def union_all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def is_partition(parts: list[DataFrame], whole: DataFrame) -> bool:
    """Whether parts share no row and make up the whole."""
    together = union_all(parts)
    disjoint = all(parts[i].intersect(parts[j]).isEmpty() for i in range(len(parts)) for j in range(i))
    return disjoint and together.exceptAll(whole).isEmpty() and whole.exceptAll(together).isEmpty()
