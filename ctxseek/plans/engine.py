"""The lists that plans read: computed from a document store, or stored as bucketed tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.operators import index
from ctxseek.sources import corpus, tables

#: Local nodes of the reported cluster; buckets and logical nodes follow it.
NODES = 15


class ReachError(ValueError):
    """The pattern admits words further away than the context lists hold, or a type has no such lists."""


class Engine:
    """Access to term, type and context lists.

    store: (doc, tokens, mentions). tokens and mentions may be given instead, as rows, for corpora whose
    positions are not those of an array; then there is no store to scan. contexts: half-window of the
    context lists for each type that has them.
    """

    def __init__(self, store: DataFrame | None = None, tokens: DataFrame | None = None, mentions: DataFrame | None = None, contexts: dict[str, int] | None = None, nodes: int = NODES):
        self.store = store
        self._tokens = tokens if tokens is not None else (index.build_term_postings(store) if store is not None else None)
        self._mentions = mentions if mentions is not None else (index.build_type_postings(store) if store is not None else None)
        self._contexts: DataFrame | None = None
        self._lengths: DataFrame | None = None
        self._known: dict[str, int] = {}
        #: Types whose context lists are not stored but made from the stored documents when a query asks for them, with their half-window.
        self.derived: dict[str, int] = {}
        #: Types whose context lists are written when a query first asks for them, with their half-window.
        self.pending: dict[str, int] = {}
        #: Buckets of the stored tables; ``nodes`` are the logical nodes that costs are counted for.
        self.buckets = nodes
        self.prefix: str | None = None
        self.contexts, self.nodes = contexts or {}, nodes
        self.spark: SparkSession = self._tokens.sparkSession

    def term_postings(self) -> DataFrame:
        return self._tokens

    def type_postings(self) -> DataFrame:
        return self._mentions

    def context_postings(self, half: int | None = None, etypes: list[str] | None = None) -> DataFrame:
        """The context lists of some or all types; only those asked for are built where none are stored."""
        self.store_contexts(etypes)
        if self._contexts is not None:
            out = self._contexts if etypes is None else self._contexts.where(F.col("etype").isin(*etypes))
            made = [t for t in self.derived if t not in self.contexts and (etypes is None or t in etypes)]
            for width in sorted({self.derived[t] for t in made}):
                part = index.build_context_postings(self.store, [t for t in made if self.derived[t] == width], width)
                out = out.select(*part.columns).unionByName(part)
            return out
        if self.store is None:
            own = self._mentions if etypes is None else self._mentions.where(F.col("etype").isin(*etypes))
            return context_join(self._tokens, own, half or index.HALF_WINDOW)
        return index.build_context_postings(self.store, etypes, half or index.HALF_WINDOW)

    def postings(self, term: str) -> DataFrame:
        """(doc, pos) of one word."""
        return self._tokens.where(F.col("term") == term).select("doc", "pos")

    def type_list(self, etype: str, min_conf: float | None = None) -> DataFrame:
        """(doc, epos, entity, conf) of one type."""
        found = self._mentions.where(F.col("etype") == etype)
        if min_conf is not None:
            found = found.where(F.col("conf") >= min_conf)
        return found.select("doc", F.col("pos").alias("epos"), "entity", "conf")

    def context_list(self, etype: str, term: str, min_conf: float | None = None) -> DataFrame:
        """(entity, doc, epos, pos, conf) of one word around one type."""
        self.store_contexts([etype])
        if self._contexts is not None and (etype in self.contexts or etype not in self.derived):
            found = self._contexts.where((F.col("etype") == etype) & (F.col("term") == term))
        elif self.store is not None:
            found = index.build_context_postings(self.store, [etype], self.half_window(etype)).where(F.col("term") == term)
        else:
            found = context_join(self._tokens.where(F.col("term") == term), self._mentions.where(F.col("etype") == etype), self.contexts.get(etype, index.HALF_WINDOW))
        if min_conf is not None:
            found = found.where(F.col("conf") >= min_conf)
        return found.select("entity", "doc", "epos", "pos", "conf")

    def half_window(self, etype: str) -> int:
        """The half-window of a type's context lists; where lists are stored, a type that has none and none to be derived is refused."""
        known = self.derived | self.pending | self.contexts
        if (self._contexts is not None or self.pending) and etype not in known:
            raise ReachError(f"no context lists of {etype} are stored")
        return known.get(etype, index.HALF_WINDOW)

    def store_contexts(self, etypes: list[str] | None = None) -> None:
        """Write the context lists of some or all types that are to be stored and are not yet."""
        new = {t: h for t, h in self.pending.items() if etypes is None or t in etypes}
        for half in sorted(set(new.values())):
            names = [t for t, h in new.items() if h == half]
            tables.write_entity_partitioned(index.build_context_postings(self.store, names, half), f"{self.prefix}_contexts", self.buckets, mode="append")
            for t in names:
                del self.pending[t]
        if new:
            tables.release(self.spark)
            self._open_contexts()

    def _open_contexts(self) -> None:
        trust_buckets(self.spark)
        self._contexts = self.spark.table(f"{self.prefix}_contexts")

    def word_counts(self) -> DataFrame:
        """(term, count): how frequent each word is, from the stored list lengths where there are any."""
        if self._lengths is None:
            return self._tokens.groupBy("term").count()
        return self._lengths.groupBy("term").agg(F.sum("n").alias("count"))

    def lengths(self, terms: tuple[str, ...]) -> dict[str, int]:
        """List lengths of a query's words: as many rows as the query has words, from a stored table where there is one."""
        new = sorted({t for t in terms if t not in self._known})
        if new:
            table = self._lengths if self._lengths is not None else self._tokens.where(F.col("term").isin(*new)).groupBy("term").agg(F.count("*").alias("n"))
            rows = table.where(F.col("term").isin(*new)).groupBy("term").agg(F.sum("n").alias("n")).collect()
            self._known |= {t: 0 for t in new} | {r["term"]: r["n"] for r in rows}
        return {t: self._known[t] for t in terms}

    def stored_lengths(self, terms: tuple[str, ...]) -> dict[str, int]:
        """What ``lengths`` knows without counting a list; empty where no lengths are stored."""
        return self.lengths(terms) if self._lengths is not None and len(set(terms)) > 1 else {}

    def cache(self, terms: tuple[str, ...] = (), etypes: tuple[str, ...] = ()) -> Engine:
        """An engine that keeps the lists of some words and types in memory, for queries that ask for them again."""
        words = self._tokens.where(F.col("term").isin(*terms)).persist()
        things = self._mentions.where(F.col("etype").isin(*etypes)).persist()
        return Engine(self.store, words, things, self.contexts, self.nodes)

    def save(self, prefix: str, contexts: dict[str, int] | None = None, nodes: int | None = None, dealt: bool = False) -> Engine:
        """Write all lists and the words' list lengths as tables named by the prefix, and return an engine over them.

        dealt: the store's documents are already dealt out over as many partitions by their id.
        """
        p = nodes or self.nodes
        kinds = contexts if contexts is not None else self.contexts
        store, tokens, mentions = self.store, self._tokens, self._mentions
        if store is not None:
            # texts are cut into tokens once; all lists are made from the stored arrays, bucket by bucket
            tables.write_doc_partitioned(store.select("doc", "tokens", "mentions"), f"{prefix}_store", p, ("doc",), dealt)
            # the shuffled texts are as large as the documents
            tables.release(self.spark)
            store = self.spark.table(f"{prefix}_store")
            tokens, mentions = index.build_term_postings(store), index.build_type_postings(store)
        tables.write_doc_partitioned(tokens, f"{prefix}_terms", p, dealt=store is not None)
        tables.write_doc_partitioned(mentions, f"{prefix}_types", p, ("doc", "pos"), store is not None, ("etype",))
        counted = self.spark.table(f"{prefix}_terms").groupBy("term").agg(F.count("*").alias("n"))
        counted.repartitionByRange(p, "term").sortWithinPartitions("term").write.option("parquet.block.size", tables.ROW_GROUP).option("compression", tables.CODEC).mode("overwrite").saveAsTable(f"{prefix}_lengths")
        tables.release(self.spark)
        if kinds:
            built = None
            for half in sorted(set(kinds.values())):
                names = [e for e, h in kinds.items() if h == half]
                part = index.build_context_postings(store, names, half) if store is not None else context_join(tokens, mentions.where(F.col("etype").isin(*names)), half)
                built = part if built is None else built.unionByName(part)
            tables.write_entity_partitioned(built, f"{prefix}_contexts", p)
        return Engine.open(self.spark, prefix, kinds, p, self.store is not None)

    @classmethod
    def open(cls, spark: SparkSession, prefix: str, contexts: dict[str, int] | None = None, nodes: int = NODES, has_store: bool = True) -> Engine:
        """An engine over stored lists. With context lists the session is told to take buckets by thing as enough for joins on more keys."""
        store = spark.table(f"{prefix}_store") if has_store else None
        out = cls(store, spark.table(f"{prefix}_terms"), spark.table(f"{prefix}_types"), contexts, nodes)
        out.prefix, out._lengths = prefix, spark.table(f"{prefix}_lengths")
        if contexts:
            out._open_contexts()
        return out

    def append(self, prefix: str, more: DataFrame) -> None:
        """Add new documents (doc, tokens, mentions) to the stored lists; bucket counts stay. Stored lengths get a row more for
        each new word list, and are summed when they are read."""
        p = self.buckets
        tables.write_doc_partitioned(index.build_term_postings(more), f"{prefix}_terms", p, mode="append")
        tables.write_doc_partitioned(index.build_type_postings(more), f"{prefix}_types", p, ("doc", "pos"), parts=("etype",), mode="append")
        tables.write_doc_partitioned(more.select("doc", "tokens", "mentions"), f"{prefix}_store", p, ("doc",), mode="append")
        index.build_term_postings(more).groupBy("term").agg(F.count("*").alias("n")).write.mode("append").saveAsTable(f"{prefix}_lengths")
        kept = {e: h for e, h in self.contexts.items() if e not in self.pending}
        for half in sorted(set(kept.values())):
            names = [e for e, h in kept.items() if h == half]
            tables.write_entity_partitioned(index.build_context_postings(more, names, half), f"{prefix}_contexts", p, mode="append")
        self._known.clear()


def trust_buckets(spark: SparkSession) -> None:
    """Tell the session to take buckets by one key as enough for joins on more: entities own their buckets, so that joins on
    (entity, doc, epos) and folds by entity need no exchange, and neither do joins on a document and more."""
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")


def context_join(tokens: DataFrame, mentions: DataFrame, half: int) -> DataFrame:
    """Context postings from rows: a band join on position blocks, for corpora without token arrays."""
    width = 2 * half
    t = tokens.select("term", "doc", "pos", F.floor(F.col("pos") / width).alias("_b"))
    near = F.array_distinct(F.array(F.floor((F.col("pos") - half) / width), F.floor((F.col("pos") + half) / width)))
    m = mentions.select("etype", F.col("doc").alias("_d"), F.col("pos").alias("epos"), "entity", "conf", F.explode(near).alias("_mb"))
    on = (t["doc"] == m["_d"]) & (t["_b"] == m["_mb"]) & (F.abs(t["pos"] - m["epos"]) <= half) & (t["pos"] != m["epos"])
    return t.join(m, on).select("etype", "term", "doc", "epos", "entity", "pos", "conf")


_STORED: dict[tuple, Engine] = {}


def stored_documents(spark: SparkSession, sf_dir: str, contexts: dict[str, int], nodes: int = NODES, derived: dict[str, int] | None = None) -> Engine:
    """An engine over the stored lists of ``documents``, which are written once in a session for each set of context lists.

    Word and type lists are written first, in as many buckets as the documents' bytes need; a type's context lists follow when a query
    first asks for them. derived: types whose context lists would take many times the documents' bytes; they are made from the stored
    documents when asked for.
    """
    key = (spark.sparkContext.applicationId, sf_dir, tuple(sorted(contexts.items())), nodes)
    if key not in _STORED:
        prefix = f"ctxseek_{uuid.uuid4().hex}"
        p = tables.buckets_for(corpus.load(spark, sf_dir, "documents"), nodes)
        out = documents_engine(spark, sf_dir, deal=p).save(prefix, {}, p, dealt=True)
        trust_buckets(spark)
        out.nodes, out.contexts, out.pending = nodes, dict(contexts), dict(contexts)
        _STORED[key] = out
    _STORED[key].derived = derived or {}
    return _STORED[key]


def documents_engine(spark: SparkSession, sf_dir: str, contexts: dict[str, int] | None = None, deal: int | None = None) -> Engine:
    """An engine over ``documents`` with the rule and small dictionary types."""
    from ctxseek.operators.extract import with_mentions

    return Engine(with_mentions(corpus.from_documents(spark, sf_dir, deal)), contexts=contexts)
