"""Many queries in one job: shared scans of the lists, by every plan that a single query has.

A batch is (qid, terms array<string>, etype); pattern, scores, folds, barred words and least confidence are those of one
``base`` query. Queries of as many words run together. The answers are those of the single searches, put together:
a plan that is not known, that needs lists which are not stored, or whose lists the pattern can leave is refused.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ctxseek.functions.pattern import Query
from ctxseek.functions.scoring import fold, local_score
from ctxseek.operators import index
from ctxseek.operators.ranking import rank
from ctxseek.operators.relational import BROADCAST_BYTES, small
from ctxseek.plans.engine import Engine
from ctxseek.plans.search import POSTING_BYTES, ReachError, barred, check_reach, pairwise, places_of

PLANS = ("page_scan", "document_keyed", "term_broadcast", "entity_keyed", "auto")


def _things(ctx: Engine, types: list[str], base: Query) -> DataFrame:
    found = ctx.type_postings().where(F.col("etype").isin(*types))
    if base.min_conf is not None:
        found = found.where(F.col("conf") >= base.min_conf)
    return found.select("etype", "doc", F.col("pos").alias("epos"), "entity", "conf")


def _words_of(ctx: Engine, mine: DataFrame) -> DataFrame:
    return ctx.term_postings().join(small(mine), "term")


def _document_keyed(ctx: Engine, mine: DataFrame, m: int, base: Query, types: list[str]) -> DataFrame:
    """Things come first, as the types' lists are the rarest: words meet them by blocks of positions, and two frequent words meet only
    where a thing is near both. Of the word lists only documents with such a thing are taken."""
    things = _things(ctx, types, base)
    out = things.join(small(mine.select("qid", "etype", "_terms").distinct()), "etype")
    hits = _words_of(ctx, mine.select("qid", "term", "_slot")).join(small(things.select("doc").distinct()), "doc", "left_semi")
    for i in range(m):
        one = hits.where(F.col("_slot") == i).select("qid", "doc", F.col("pos").alias(f"p{i}"))
        if base.pattern.widest is None:
            out = out.join(one, ["qid", "doc"])
        else:
            # a word is no further from the thing than the pattern is wide, so in its block or one beside it
            width = base.pattern.widest + 1
            block = F.floor(F.col("epos") / width)
            out = out.withColumn("_b", F.explode(F.array(*(block + s for s in (-1, 0, 1)))))
            out = out.join(one.withColumn("_b", F.floor(F.col(f"p{i}") / width)), ["qid", "doc", "_b"]).drop("_b")
        out = out.where(base.pattern.near(F.col(f"p{i}"), F.col("epos"), i, m))
        for j in range(i):
            out = out.where(pairwise(base, j, i))
    return out


def _term_broadcast(ctx: Engine, mine: DataFrame, m: int, base: Query, types: list[str]) -> DataFrame:
    """The words' lists are sent to where the types' lists are parted by thing, if their counted size allows it. Lists that are too long
    are cut to the documents with such a thing, which are all that can match, before they are sent or else shuffled."""
    hits, things = _words_of(ctx, mine), _things(ctx, types, base)
    fits = lambda df: df.count() * (POSTING_BYTES + 16) <= BROADCAST_BYTES
    sent = fits(hits)
    if not sent:
        hits = hits.join(small(things.select("doc").distinct()), "doc", "left_semi")
        sent = fits(hits)
    out = things.repartition(ctx.nodes, "entity")
    for i in range(m):
        one = hits.where(F.col("_slot") == i).select("qid", "doc", F.col("pos").alias(f"p{i}"), *(["etype", "_terms"] if i == 0 else []))
        out = out.join(F.broadcast(one) if sent else one, ["doc", "etype"] if i == 0 else ["qid", "doc"])
        out = out.where(base.pattern.near(F.col(f"p{i}"), F.col("epos"), i, m))
    return out


def _near_thing(base: Query, i: int, m: int):
    return lambda p: base.pattern.near(p, F.col("epos"), i, m)


def _page_scan(ctx: Engine, mine: DataFrame, m: int, base: Query, types: list[str]) -> DataFrame:
    """Documents that hold all words of a query are read whole, for that query. A word is looked up once in a document, however often it
    stands there and however many queries ask for it; a document that has no thing of the types is not copied for its queries."""
    if ctx.store is None:
        raise ValueError("a page scan needs whole documents")
    kinds = mine.select("qid", "etype", "_terms", "term").distinct()
    seen = ctx.term_postings().join(small(kinds.select("term").distinct()), "term", "left_semi").select("doc", "term").distinct()
    held = seen.join(small(kinds), "term").groupBy("qid", "etype", "_terms", "doc").agg(F.count("*").alias("_held"))
    pages = held.where(F.col("_held") == F.size(F.array_distinct("_terms"))).drop("_held")
    own = F.filter("mentions", lambda x: x["etype"].isin(*types))
    rows = pages.join(ctx.store.select("doc", "tokens", own.alias("mentions")).where(F.size("mentions") > 0), "doc")
    for i in range(m):
        rows = rows.withColumn(f"a{i}", places_of(F.get("_terms", F.lit(i))))
    keep = ["qid", "doc", "_terms", *(f"a{i}" for i in range(m))]
    rows = rows.select(*keep, F.explode(F.filter("mentions", lambda x: x["etype"] == F.col("etype"))).alias("m"))
    rows = rows.select(*keep, F.col("m.pos").alias("epos"), "m.entity", "m.conf")
    if base.min_conf is not None:
        rows = rows.where(F.col("conf") >= base.min_conf)
    for i in range(m):
        rows = rows.withColumn(f"p{i}", F.explode(F.filter(f"a{i}", _near_thing(base, i, m)))).drop(f"a{i}")
    return rows


def _entity_keyed(ctx: Engine, mine: DataFrame, m: int, base: Query, types: list[str]) -> DataFrame:
    halves: dict[int, list[str]] = {}
    for t in types:
        halves.setdefault(ctx.half_window(t), []).append(t)
        if not check_reach(base.using(terms=("",) * m), ctx.half_window(t)):
            raise ReachError(f"the pattern reaches beyond the {ctx.half_window(t)} words around {t}")
    lists = [ctx.context_postings(half, names) for half, names in sorted(halves.items())]
    around = lists[0]
    for more in lists[1:]:
        around = around.unionByName(more)
    if base.min_conf is not None:
        around = around.where(F.col("conf") >= base.min_conf)
    hits, out = around.join(small(mine), ["etype", "term"]), None
    for i in range(m):
        one = hits.where(F.col("_slot") == i).where(base.pattern.near(F.col("pos"), F.col("epos"), i, m))
        one = one.select("qid", "entity", "doc", "epos", F.col("pos").alias(f"p{i}"), *(["conf", "_terms"] if i == 0 else []))
        out = one if out is None else out.join(one, ["qid", "entity", "doc", "epos"])
        for j in range(i):
            out = out.where(pairwise(base, j, i))
    return out


_RUN = {"page_scan": _page_scan, "document_keyed": _document_keyed, "term_broadcast": _term_broadcast, "entity_keyed": _entity_keyed}


def batch_matches(ctx: Engine, queries: DataFrame, plan: str = "document_keyed", base: Query | None = None) -> DataFrame:
    """(qid, entity, doc, epos, mscore) of all queries; ``auto`` sends each type's queries where the router sends a single one."""
    if plan not in PLANS:
        raise ValueError(f"unknown plan {plan!r}")
    base = base or Query((), "")
    kinds = queries.select("etype", F.size("terms").alias("m")).distinct().collect()  # types times lengths
    out = None
    for m in sorted({r["m"] for r in kinds}):
        types = sorted({r["etype"] for r in kinds if r["m"] == m})
        routes = {plan: types}
        if plan == "auto":
            lists = [t for t in types if t in ctx.contexts and check_reach(base.using(terms=("",) * m), ctx.contexts[t])]
            routes = {"entity_keyed": lists, "document_keyed": [t for t in types if t not in lists]}
        for route, own in routes.items():
            if not own:
                continue
            asked = queries.where((F.size("terms") == m) & F.col("etype").isin(*own))
            if m == 0:
                joined = _things(ctx, own, base).join(small(asked.select("qid", "etype")), "etype")
            else:
                slots = asked.select("qid", "etype", F.col("terms").alias("_terms"), F.posexplode("terms").alias("_slot", "term"))
                joined = _RUN[route](ctx, slots, m, base, own)
            words = [F.col(f"p{i}") for i in range(m)]
            ok = base.pattern.condition(words, F.col("epos"), same=lambda i, j: F.get("_terms", F.lit(i)) == F.get("_terms", F.lit(j)))
            score = local_score(base.local, base.pattern, words, F.col("epos"), F.col("conf"))
            part = joined.where(ok).select("qid", "entity", "doc", "epos", score.alias("mscore")).where(F.col("mscore") > 0)
            out = part if out is None else out.unionByName(part)
    if out is None:
        types = ctx.type_postings().select("entity", "doc", F.col("pos").alias("epos"), F.lit(0).cast("bigint").alias("mscore"))
        return queries.select("qid").crossJoin(types).limit(0)  # no query at all
    return barred(ctx, base, out)


def search_batch(ctx: Engine, queries: DataFrame, plan: str = "document_keyed", k: int | None = None, base: Query | None = None) -> DataFrame:
    """(qid, entity, score, n_tuples, n_docs[, rank]): the ranked answers of every query."""
    base = base or Query((), "")
    return rank(fold(batch_matches(ctx, queries, plan, base), base.agg, base.unit, ("qid", "entity")), k, ("qid",))
