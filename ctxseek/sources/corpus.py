"""Corpora as one shape: a document store of token arrays, from five kinds of tables.

Positions are word ordinals from 0. A structured thing (e-mail, phone number, dotted quad, key
assignment) is a single token at a single position. A null text has no tokens.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Fixed value: the token pattern, alternatives tried from left to right on the lower-cased text.
TOKEN = (
    r"[a-z0-9._%+-]+@[a-z0-9-]+(?:\.[a-z0-9-]+)+|\+1 \([0-9]{3}\) [0-9]{3}-[0-9]{4}"
    r"|[0-9]{1,3}(?:\.[0-9]{1,3}){3}|token = \"[0-9a-f]{40}\"|[\p{L}\p{N}]+"
)
#: Fixed value: what is dropped from a page before it is cut into tokens.
MARKUP = r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>|&[a-z]+;"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def token_array(text):
    """array<string>: the tokens of a text Column in order."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(TOKEN), F.lit(0))


def from_text(df: DataFrame, key: str = "doc_id", text: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc, tokens, kept columns): narrow, no shuffle."""
    return df.select(F.col(key).cast("bigint").alias("doc"), token_array(F.col(text)).alias("tokens"), *keep)


def from_documents(spark: SparkSession, sf_dir: str, deal: int | None = None) -> DataFrame:
    """deal: texts are dealt out by document before they are cut, so that buckets of lists need no second shuffle."""
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", "lang", "source")
    return from_text(docs.repartition(deal, "doc_id") if deal else docs, keep=("lang", "source"))


def from_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = load(spark, sf_dir, "pages")
    bare = F.regexp_replace(F.col("html"), MARKUP, " ")
    return from_text(pages.select("page_id", bare.alias("text"), F.expr("parse_url(url, 'HOST')").alias("host")), "page_id", keep=("host",))


def from_conversations(spark: SparkSession, sf_dir: str, whole: bool = False) -> DataFrame:
    """One document for each turn, or for each whole conversation with its turns in order."""
    turns = load(spark, sf_dir, "conversations")
    if not whole:
        return from_text(turns.select((F.col("conv_id") * 1000 + F.col("turn")).alias("doc_id"), "text"))
    said = F.array_sort(F.collect_list(F.struct("turn", "role", "text")))
    joined = turns.groupBy("conv_id").agg(F.array_join(F.transform(said, lambda s: F.coalesce(s["text"], F.lit(""))), "\n").alias("text"))
    return from_text(joined, "conv_id")


def from_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's events in time order: the type is the token, and every position carries a thing of type ``k``."""
    e = load(spark, sf_dir, "events")
    step = F.struct("ts", "event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    line = e.groupBy(F.col("user_id").alias("doc")).agg(F.array_sort(F.collect_list(step)).alias("s"))
    mention = lambda x, i: F.struct(F.lit("k").alias("etype"), i.alias("pos"), x["k"].alias("entity"), F.lit(1.0).alias("conf"))
    return line.select("doc", F.transform("s", lambda x: x["event_type"]).alias("tokens"), F.filter(F.transform("s", mention), lambda m: m["entity"].isNotNull()).alias("mentions"))


def from_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An order's lines: words of the part's name, two to a line, and the supplier on the second."""
    line, part = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "part").select("p_partkey", "p_name")
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    placed = line.join(part, F.col("l_partkey") == F.col("p_partkey")).withColumn("n", F.row_number().over(w) - 1)
    return placed.select(F.col("l_orderkey").alias("doc"), (F.col("n") * 2).alias("pos"), F.split("p_name", " ").alias("words"), F.col("l_suppkey").cast("string").alias("supplier"))


def basket_lists(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(tokens, mentions) of the basket corpus; a word's position is the line's plus its place in the name."""
    b = from_baskets(spark, sf_dir)
    tokens = b.select("doc", "pos", F.posexplode("words").alias("i", "term")).select("doc", (F.col("pos") + F.col("i")).alias("pos"), "term")
    mentions = b.select(F.lit("supplier").alias("etype"), "doc", (F.col("pos") + 1).alias("pos"), F.col("supplier").alias("entity"), F.lit(1.0).alias("conf"))
    return tokens, mentions


def tokens_of(store: DataFrame) -> DataFrame:
    """(doc, pos, term): one row for each token, straight from the arrays.

    The outer form keeps Spark from testing the arrays' sizes beforehand, for which it would make them again."""
    return store.select("doc", F.posexplode_outer("tokens").alias("pos", "term")).where(F.col("pos").isNotNull())


def mentions_of(store: DataFrame) -> DataFrame:
    """(etype, doc, pos, entity, conf) of a store with mentions."""
    return store.select("doc", F.explode_outer("mentions").alias("m")).where(F.col("m").isNotNull()).select("m.etype", "doc", "m.pos", "m.entity", "m.conf")
