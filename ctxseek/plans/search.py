"""The ways of executing one query; all give the same matches.

page scan: find the documents that hold all words, then read them whole.
document-keyed: join word lists and the type's list on the document.
term broadcast: send the word lists to all nodes, where the type's list is parted by thing.
entity-keyed: join context lists on the mention, fold on the spot.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ctxseek.functions.pattern import Query
from ctxseek.functions.scoring import fold, local_score
from ctxseek.operators import index
from ctxseek.operators.ranking import rank
from ctxseek.operators.relational import BROADCAST_BYTES
from ctxseek.plans.engine import Engine, ReachError

#: Bytes that a posting (doc, pos) takes when it is sent.
POSTING_BYTES = 16


def _words(m: int) -> list:
    return [F.col(f"p{i}") for i in range(m)]


def _finish(joined: DataFrame, q: Query) -> DataFrame:
    """(entity, doc, epos, mscore) of the tuples that match; the pattern's tests sink into the joins below."""
    m = len(q.terms)
    words, thing = _words(m), F.col("epos")
    ok = q.pattern.condition(words, thing, q.terms)
    score = local_score(q.local, q.pattern, words, thing, F.col("conf"))
    return joined.where(ok).select("entity", "doc", "epos", score.alias("mscore")).where(F.col("mscore") > 0)


def barred(ctx: Engine, q: Query, df: DataFrame) -> DataFrame:
    for t in q.without:
        df = df.join(ctx.postings(t).select("doc").distinct(), "doc", "left_anti")
    return df


def _order(ctx: Engine, q: Query, lengths: dict[str, int] | None) -> list[int]:
    """The slots of a query, rarest list first where lengths are given or stored."""
    known = lengths if lengths is not None else ctx.stored_lengths(q.terms)
    return sorted(range(len(q.terms)), key=lambda i: known.get(q.terms[i], 0))


def pairwise(q: Query, a: int, b: int):
    """What two words' positions must satisfy by themselves, to keep a join's output small."""
    lo, hi = F.col(f"p{min(a, b)}"), F.col(f"p{max(a, b)}")
    ok = F.lit(True)
    if q.pattern.ordered:
        ok = lo < hi
    if q.pattern.widest is not None:
        ok = ok & (F.abs(hi - lo) <= q.pattern.widest)
    return ok


def dk_local(ctx: Engine, q: Query, lengths: dict[str, int] | None = None, where: DataFrame | None = None) -> DataFrame:
    """Matches by joining the word lists and the type's list on the document."""
    things = ctx.type_list(q.etype, q.min_conf)
    if where is not None:
        things = things.join(where.select("doc"), "doc", "left_semi")
    out, done = None, []
    for i in _order(ctx, q, lengths):
        one = ctx.postings(q.terms[i]).select("doc", F.col("pos").alias(f"p{i}"))
        if out is None:
            out = one
        else:
            out = out.join(one, "doc")
            for j in done:
                out = out.where(pairwise(q, j, i))
        done.append(i)
    joined = things if out is None else out.join(things, "doc")
    for i in done:
        joined = joined.where(q.pattern.near(F.col(f"p{i}"), F.col("epos"), i, len(q.terms)))
    return barred(ctx, q, _finish(joined, q))


def _near_in_array(q: Query, i: int):
    return lambda p: q.pattern.near(p, F.col("epos"), i, len(q.terms))


def places_of(term):
    """array<int>: the positions of a word in a document's own token array."""
    return F.filter(F.transform("tokens", lambda x, j: F.when(x == term, j)), lambda j: j.isNotNull())


def dk_packed(ctx: Engine, q: Query) -> DataFrame:
    """Matches from packed lists: one row for each document, positions tested inside arrays."""
    store = ctx.store
    things = index.build_type_packed(store).select("doc", F.filter("mentions", lambda m: m["etype"] == q.etype).alias("_m")).where(F.size("_m") > 0)
    packed = index.build_term_packed(store)
    out = things
    for i, t in enumerate(q.terms):
        out = out.join(packed.where(F.col("term") == t).select("doc", F.col("positions").alias(f"a{i}")), "doc")
    arrays = [f"a{i}" for i in range(len(q.terms))]
    rows = out.select("doc", *arrays, F.explode("_m").alias("m")).select("doc", *arrays, F.col("m.pos").alias("epos"), "m.entity", "m.conf")
    if q.min_conf is not None:
        rows = rows.where(F.col("conf") >= q.min_conf)
    for i in range(len(q.terms)):
        near = F.filter(f"a{i}", _near_in_array(q, i))
        rows = rows.withColumn(f"p{i}", F.explode(near)).drop(f"a{i}")
        for j in range(i):
            rows = rows.where(pairwise(q, j, i))
    return barred(ctx, q, _finish(rows, q))


def ps_candidates(ctx: Engine, q: Query) -> DataFrame:
    """(doc): the documents that hold all words."""
    docs = None
    for t in dict.fromkeys(q.terms):
        one = ctx.postings(t).select("doc").distinct()
        docs = one if docs is None else docs.join(one, "doc", "left_semi")
    return ctx.store.select("doc") if docs is None else docs


def ps_matches(ctx: Engine, q: Query, docs: DataFrame | None = None) -> DataFrame:
    """Matches by reading whole candidate documents: every token and every mention is looked at."""
    docs = ps_candidates(ctx, q) if docs is None else docs
    rows = ctx.store.select("doc", "tokens", "mentions").join(docs.select("doc"), "doc", "left_semi")
    for i, t in enumerate(q.terms):
        rows = rows.withColumn(f"a{i}", places_of(F.lit(t)))
    keep = [f"a{i}" for i in range(len(q.terms))]
    rows = rows.select("doc", *keep, F.explode("mentions").alias("m")).where(F.col("m.etype") == q.etype)
    rows = rows.select("doc", *keep, F.col("m.pos").alias("epos"), "m.entity", "m.conf")
    if q.min_conf is not None:
        rows = rows.where(F.col("conf") >= q.min_conf)
    for i in range(len(q.terms)):
        rows = rows.withColumn(f"p{i}", F.explode(f"a{i}")).drop(f"a{i}")
    return barred(ctx, q, _finish(rows, q))


def tb_matches(ctx: Engine, q: Query, limit: int = BROADCAST_BYTES) -> DataFrame:
    """Matches with the type's list parted by thing and the word lists sent everywhere.

    Lists are broadcast while their counted bytes allow it, the rarest first; what this costs is the point of the plan.
    """
    n = ctx.lengths(q.terms)
    out = ctx.type_list(q.etype, q.min_conf).repartition(ctx.nodes, "entity")
    for i in _order(ctx, q, n):
        one = ctx.postings(q.terms[i]).select("doc", F.col("pos").alias(f"p{i}"))
        limit -= n[q.terms[i]] * POSTING_BYTES
        out = out.join(F.broadcast(one) if limit >= 0 else one, "doc")
        out = out.where(q.pattern.near(F.col(f"p{i}"), F.col("epos"), i, len(q.terms)))
    return barred(ctx, q, _finish(out, q))


def check_reach(q: Query, half: int) -> bool:
    """Whether context lists of this half-window answer the query without loss."""
    reach = q.pattern.reach()
    return bool(q.terms) and reach is not None and reach <= half


def ek_local(ctx: Engine, q: Query, lossy: bool = False, where: DataFrame | None = None) -> DataFrame:
    """Matches by joining the words' context lists on the mention."""
    half = ctx.half_window(q.etype)
    if not q.terms:
        return dk_local(ctx, q, where=where)  # a mention without words around it has no context row
    if not lossy and not check_reach(q, half):
        raise ReachError(f"the pattern reaches beyond {half} words")
    out, done = None, []
    for i in _order(ctx, q, None):
        one = ctx.context_list(q.etype, q.terms[i], q.min_conf).where(q.pattern.near(F.col("pos"), F.col("epos"), i, len(q.terms)))
        one = one.select("entity", "doc", "epos", F.col("pos").alias(f"p{i}"), *(["conf"] if out is None else []))
        if out is None:
            out = one
        else:
            out = out.join(one, ["entity", "doc", "epos"])
            for j in done:
                out = out.where(pairwise(q, j, i))
        done.append(i)
    if where is not None:
        out = out.join(where.select("doc"), "doc", "left_semi")
    return barred(ctx, q, _finish(out, q))


def ek_packed(ctx: Engine, q: Query) -> DataFrame:
    """Matches from packed context lists: one row for each word and mention, positions tested inside arrays."""
    half = ctx.half_window(q.etype)
    if not check_reach(q, half):
        raise ReachError(f"the pattern reaches beyond {half} words, or there is no word")
    out = None
    for i, t in enumerate(q.terms):
        one = ctx.context_list(q.etype, t, q.min_conf).groupBy("entity", "doc", "epos").agg(F.sort_array(F.collect_list("pos")).alias(f"a{i}"), F.max("conf").alias("conf"))
        out = one if out is None else out.join(one.drop("conf"), ["entity", "doc", "epos"])
    for i in range(len(q.terms)):
        out = out.withColumn(f"p{i}", F.explode(F.filter(f"a{i}", _near_in_array(q, i)))).drop(f"a{i}")
        for j in range(i):
            out = out.where(pairwise(q, j, i))
    return barred(ctx, q, _finish(out, q))


PLANS = ("page_scan", "document_keyed", "document_packed", "term_broadcast", "entity_keyed", "entity_packed", "auto")


@dataclass(frozen=True)
class Choice:
    """What the router picked and why."""

    plan: str
    reason: str


def choose(ctx: Engine, q: Query) -> Choice:
    """Entity-keyed where the type has context lists that the pattern can't leave, else document-keyed."""
    if q.etype not in ctx.contexts:
        return Choice("document_keyed", "the type has no context lists")
    if not q.terms:
        return Choice("document_keyed", "no words: the type's own list is complete")
    if not check_reach(q, ctx.contexts[q.etype]):
        return Choice("document_keyed", "the pattern reaches beyond the context")
    return Choice("entity_keyed", "context lists hold all that the pattern can reach")


def matches(ctx: Engine, q: Query, plan: str = "auto", **options) -> DataFrame:
    if plan == "auto":
        plan = choose(ctx, q).plan
    run = {"page_scan": ps_matches, "document_keyed": dk_local, "document_packed": dk_packed, "term_broadcast": tb_matches, "entity_keyed": ek_local, "entity_packed": ek_packed}
    if plan not in run:
        raise ValueError(f"unknown plan {plan!r}")
    return run[plan](ctx, q, **options)


def search(ctx: Engine, q: Query, plan: str = "auto", k: int | None = None, ship: str = "partial", global_nodes: int | None = None, min_score=None, **options) -> DataFrame:
    """(entity, score, n_tuples, n_docs[, rank]): the ranked answers of a query.

    ship "matches" moves every match to its thing's node before folding, as the compared systems do;
    "partial" lets Spark sum first. global_nodes 1 folds on a single node.
    """
    found = matches(ctx, q, plan, **options)
    if ship == "matches":
        found = found.repartition(ctx.nodes, "entity")
    stats = ctx.type_list(q.etype).groupBy("entity").agg(F.count("*").alias("n")) if q.agg == "lift" else None
    groups = fold(found, q.agg, q.unit, stats=stats)
    if global_nodes == 1:
        groups = groups.coalesce(1)
    if min_score is not None:
        groups = groups.where(F.col("score") >= min_score)
    return rank(groups, k)


def search_pairs(ctx: Engine, terms: tuple[str, ...], etypes: tuple[str, str], window: int = 20) -> DataFrame:
    """(first, second, score): pairs of things of two types near all words, unordered, counted by tuple."""
    a = ctx.type_list(etypes[0]).select("doc", F.col("epos").alias("e0"), F.col("entity").alias("first"))
    b = ctx.type_list(etypes[1]).select("doc", F.col("epos").alias("e1"), F.col("entity").alias("second"))
    out = a.join(b, "doc").where((F.col("e0") != F.col("e1")) & (F.abs(F.col("e0") - F.col("e1")) < window))
    at = [F.col("e0"), F.col("e1")]
    for i, t in enumerate(terms):
        out = out.join(ctx.postings(t).select("doc", F.col("pos").alias(f"p{i}")), "doc")
        for x in at:
            out = out.where((F.col(f"p{i}") != x) & (F.abs(F.col(f"p{i}") - x) < window))
        at.append(F.col(f"p{i}"))
    out = out.where(F.greatest(*at) - F.least(*at) < window)
    return out.groupBy("first", "second").agg(F.count("*").alias("score"))
