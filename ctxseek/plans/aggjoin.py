"""Aggregates over joins: the general template, the bank example, and when folding may go first."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.sources.corpus import load
from ctxseek.sources.tables import write_bucketed


def aggregate_join(relations: list[DataFrame], join: list[Column | str | list[str]], group: list, aggs: list[Column], having: Column | None = None, order: list | None = None) -> DataFrame:
    """Join all relations from left to right, group, fold, filter and order."""
    out = relations[0]
    for r, on in zip(relations[1:], join):
        out = out.join(r, on)
    out = out.groupBy(*group).agg(*aggs)
    if having is not None:
        out = out.where(having)
    return out.orderBy(*order) if order else out


@dataclass(frozen=True)
class AggregateSpec:
    """What matters for folding below a join: the sides that the folded values come from, and the keys."""

    value_sides: frozenset[str]
    group_key: frozenset[str]
    join_key: frozenset[str]
    theta: bool = False


#: The bank query folds one side's values by the join key; a search scores tuples of all sides.
BANK = AggregateSpec(frozenset({"accounts"}), frozenset({"customer"}), frozenset({"customer"}))
SEARCH = AggregateSpec(frozenset({"words", "things"}), frozenset({"entity"}), frozenset({"doc"}), theta=True)


def can_push_aggregate(spec: AggregateSpec) -> bool:
    """Whether the fold may run below the join: its values come from one side, by the whole join key, and
    no further condition compares the sides' rows."""
    return len(spec.value_sides) == 1 and spec.group_key >= spec.join_key and not spec.theta


def _tables(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return load(spark, sf_dir, "customer").select("c_custkey", "c_name"), load(spark, sf_dir, "orders").select("o_custkey", "o_totalprice")


def _total():
    return F.sum(F.round(F.col("o_totalprice") * 100).cast("bigint")).alias("total_cents")


def bank_late(spark: SparkSession, sf_dir: str, threshold: int) -> DataFrame:
    """Customers whose orders sum to more than a threshold: join first, fold after."""
    c, o = _tables(spark, sf_dir)
    return aggregate_join([c, o], [F.col("c_custkey") == F.col("o_custkey")], ["c_custkey", "c_name"], [_total()], F.col("total_cents") > threshold * 100)


def bank_early(spark: SparkSession, sf_dir: str, threshold: int) -> DataFrame:
    """The same, folding and filtering the orders before the join."""
    assert can_push_aggregate(BANK)
    c, o = _tables(spark, sf_dir)
    few = o.groupBy("o_custkey").agg(_total()).where(F.col("total_cents") > threshold * 100)
    return c.join(few, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "c_name", "total_cents")


def bank_stored(spark: SparkSession, sf_dir: str, prefix: str, p: int = 15) -> tuple[DataFrame, DataFrame]:
    """Both tables in buckets of the customer, written once."""
    names = [f"{prefix}_customer", f"{prefix}_orders"]
    for table, name, key in zip(_tables(spark, sf_dir), names, ("c_custkey", "o_custkey")):
        write_bucketed(table, name, p, key)
    return spark.table(names[0]), spark.table(names[1])


def bank_copartitioned(c: DataFrame, o: DataFrame, threshold: int) -> DataFrame:
    """The same over both tables stored in buckets of the customer: join and fold need no exchange."""
    joined = c.join(o.hint("merge"), F.col("c_custkey") == F.col("o_custkey"))
    return joined.groupBy("c_custkey", "c_name").agg(_total()).where(F.col("total_cents") > threshold * 100)
