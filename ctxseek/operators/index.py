"""Posting lists: of words, of types, and of the words around every mention."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ctxseek.sources.corpus import mentions_of, tokens_of

#: Words kept on either side of a mention, and tokens in a block of a long document.
HALF_WINDOW, BLOCK = 100, 1024


def build_term_postings(store: DataFrame) -> DataFrame:
    """(term, doc, pos): one row for each token; no shuffle before it is written."""
    return tokens_of(store).select("term", "doc", "pos")


def build_term_packed(store: DataFrame) -> DataFrame:
    """(term, doc, positions): the positions of a word in a document together.

    The arrays are made inside each document, so nothing is shuffled.
    """
    pairs = F.transform("tokens", lambda t, i: F.struct(t.alias("t"), i.alias("i")))
    flat = store.select("doc", F.array_sort(pairs).alias("s"))
    # a run of equal words in sorted order is one posting
    starts = F.filter(F.sequence(F.lit(0), F.size("s") - 1), lambda i: (i == 0) | (F.get("s", i)["t"] != F.get("s", i - 1)["t"]))
    nonempty = flat.where(F.size("s") > 0).select("doc", "s", starts.alias("b"))
    ends = F.transform("b", lambda x, i: F.coalesce(F.get("b", i + 1), F.size("s")))
    runs = nonempty.select("doc", "s", F.explode(F.arrays_zip(F.col("b").alias("b"), ends.alias("e"))).alias("r"))
    return runs.select(F.get("s", F.col("r.b"))["t"].alias("term"), "doc", F.transform(F.slice("s", F.col("r.b") + 1, F.col("r.e") - F.col("r.b")), lambda x: x["i"]).alias("positions"))


def build_type_postings(store: DataFrame) -> DataFrame:
    """(etype, doc, pos, entity, conf)."""
    return mentions_of(store)


def build_type_packed(store: DataFrame) -> DataFrame:
    """(doc, mentions): the mentions of a document together, in order."""
    return store.where(F.size("mentions") > 0).select("doc", F.array_sort("mentions").alias("mentions"))


def context_blocks(store: DataFrame, etypes: list[str] | None = None, half: int = HALF_WINDOW, block: int = BLOCK) -> DataFrame:
    """(doc, base, tokens, mentions): documents in blocks that overlap by the window.

    A mention belongs to the block of its own position, so it is in one block only; copying tokens
    for many mentions of a long document then costs a block, not the document.
    """
    own = F.col("mentions") if etypes is None else F.filter("mentions", lambda m: m["etype"].isin(*etypes))
    n = F.size("tokens")
    parts = store.where(n > 0).select("doc", "tokens", own.alias("mentions")).where(F.size("mentions") > 0)
    cut = parts.select("doc", "tokens", "mentions", F.explode(F.array_distinct(F.transform("mentions", lambda m: F.floor(m["pos"] / block)))).alias("b"))
    base = F.greatest(F.col("b") * block - half, F.lit(0)).cast("int")
    return cut.select(
        "doc", base.alias("base"), F.slice("tokens", base + 1, ((F.col("b") + 1) * block + half - base).cast("int")).alias("tokens"),
        F.filter("mentions", lambda m: F.floor(m["pos"] / block) == F.col("b")).alias("mentions"),
    )


def build_context_postings(store: DataFrame, etypes: list[str] | None = None, half: int = HALF_WINDOW) -> DataFrame:
    """(etype, term, doc, epos, entity, pos, conf): every word within the half-window of every mention."""
    placed = context_blocks(store, etypes, half).select("doc", "base", "tokens", F.explode("mentions").alias("m"))
    lo = F.greatest(F.col("m.pos") - half, F.lit(0))
    near = F.slice("tokens", lo - F.col("base") + 1, F.col("m.pos") + half - lo + 1)
    rows = placed.select("m.etype", "doc", F.col("m.pos").alias("epos"), "m.entity", "m.conf", lo.alias("_lo"), F.posexplode(near).alias("_i", "term"))
    pos = (F.col("_lo") + F.col("_i")).alias("pos")
    return rows.select("etype", "term", "doc", "epos", "entity", pos, "conf").where(F.col("pos") != F.col("epos"))


def build_context_packed(contexts: DataFrame) -> DataFrame:
    """(etype, term, doc, epos, entity, positions): a word's positions around one mention together."""
    by = ["etype", "term", "doc", "epos", "entity"]
    return contexts.groupBy(*by).agg(F.sort_array(F.collect_list("pos")).alias("positions"))


def estimate_context_size(store: DataFrame, half: int = HALF_WINDOW) -> DataFrame:
    """(etype, rows): what the context postings of each type would hold, from positions and lengths alone."""
    m = store.select(F.size("tokens").alias("n"), F.explode("mentions").alias("m"))
    left, right = F.least(F.col("m.pos"), F.lit(half)), F.least(F.col("n") - 1 - F.col("m.pos"), F.lit(half))
    return m.groupBy(F.col("m.etype").alias("etype")).agg(F.sum(left + right).cast("bigint").alias("rows"))


def encode_positions(positions: Column) -> Column:
    """Sorted positions as the first one and gaps, which compress to fewer bytes."""
    return F.transform(positions, lambda p, i: F.when(i == 0, p).otherwise(p - F.get(positions, i - 1)))


def decode_positions(gaps: Column) -> Column:
    """The positions behind ``encode_positions``."""
    start = F.struct(F.array().cast("array<int>").alias("out"), F.lit(0).alias("at"))
    step = lambda a, g: F.struct(F.array_append(a["out"], a["at"] + g).alias("out"), (a["at"] + g).alias("at"))
    return F.aggregate(gaps, start, step, lambda a: a["out"])


def entity_node(entity: Column, p: int) -> Column:
    """The logical node that owns a thing: the same in every engine, unlike Spark's own bucket hash."""
    return F.conv(F.substring(F.md5(entity), 1, 8), 16, 10).cast("bigint") % p


def doc_node(doc: Column, p: int) -> Column:
    return F.pmod(doc, F.lit(p))


def sublist_layout(postings: DataFrame, p: int, by: str = "doc") -> DataFrame:
    """(node, n): how many postings of a list each logical node holds."""
    node = doc_node(F.col("doc"), p) if by == "doc" else entity_node(F.col("entity"), p)
    return postings.groupBy(node.alias("node")).agg(F.count("*").alias("n"))
