"""Accuracy and frequency experiments."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek import metrics
from ctxseek.functions.pattern import Query
from ctxseek.functions.scoring import fold
from ctxseek.operators.ranking import page_search, positions, rank
from ctxseek.plans import mixed
from ctxseek.plans.batch import batch_matches
from ctxseek.plans.engine import Engine
from ctxseek.plans.search import POSTING_BYTES, dk_local


PERCENTS, NUMBERS = (10, 20, 40, 60, 80, 100), (1, 5, 10, 50, 100, 500)


def topk_curve(ctx: Engine, q: Query, percents: tuple[int, ...] = PERCENTS, numbers: tuple[int, ...] = (), top: int = 5) -> DataFrame:
    """(kind, cut, overlap): the share of the full top answers that remains if only so many percent of the pages found,
    or so many of them, are read, the best first."""
    found = page_search(ctx, q.terms)
    total = found.agg(F.count("*").alias("_n"))
    ranked = positions(found).withColumnRenamed("position", "_r").crossJoin(F.broadcast(total))  # one row
    rows = [("percent", p) for p in percents] + [("number", n) for n in numbers]
    cuts = ctx.spark.range(1).select(F.explode(F.array(*(F.struct(F.lit(k).alias("kind"), F.lit(c).alias("cut")) for k, c in rows))).alias("x")).select("x.kind", "x.cut")
    most = F.when(F.col("kind") == "percent", F.ceil(F.col("_n") * F.col("cut") / 100)).otherwise(F.col("cut"))
    # pages meet the matches once each, and only those with a match are copied for the dozen cuts
    hits = dk_local(ctx, q).join(ranked.select("doc", "_r", "_n"), "doc").join(F.broadcast(cuts), F.col("_r") <= most)
    best = rank(fold(hits, q.agg, q.unit, ("kind", "cut", "entity")), top, ("kind", "cut")).select("kind", "cut", "entity")
    full = rank(fold(dk_local(ctx, q), q.agg, q.unit), top).select("entity")
    n = full.agg(F.count("*").alias("_full"))
    same = best.join(full, "entity").groupBy("kind", "cut").agg(F.count("*").alias("_same"))
    return cuts.join(same, ["kind", "cut"], "left").crossJoin(n).select("kind", "cut", F.round(F.coalesce("_same", F.lit(0)) / F.greatest("_full", F.lit(1)), 6).alias("overlap"))


def point_queries(ctx: Engine, queries: DataFrame, n: int = 5) -> list:
    """The queries of a set with the most matches, by number and then by id."""
    per = batch_matches(ctx, queries).groupBy("qid").agg(F.count("*").alias("n"))
    return queries.join(per, "qid").orderBy(F.desc("n"), "qid").limit(n).select("qid", "terms", "etype").collect()


def topk_curves(ctx: Engine, queries: DataFrame, n: int = 5) -> DataFrame:
    """(qid, kind, cut, overlap): the curves of a few point queries, by percentage and by number of pages."""
    out = None
    for r in point_queries(ctx, queries, n):
        one = topk_curve(ctx, Query(tuple(r["terms"]), r["etype"]), PERCENTS, NUMBERS).select(F.lit(r["qid"]).cast("bigint").alias("qid"), "kind", "cut", "overlap")
        out = one if out is None else out.unionByName(one)
    return out


def convergence_point(curve: DataFrame, by: tuple[str, ...] = ("kind",)) -> DataFrame:
    """(keys, cut): the smallest cut from which on the curve stays at one; null if it never does."""
    w = Window.partitionBy(*by).orderBy("cut").rowsBetween(0, Window.unboundedFollowing)
    return curve.withColumn("_m", F.min("overlap").over(w)).groupBy(*by).agg(F.min(F.when(F.col("_m") >= 1.0, F.col("cut"))).alias("cut"))


def frequency_comparison(ctx: Engine) -> DataFrame:
    """(etype, n, words_above): each type's frequency and how many words are more frequent."""
    words = ctx.term_postings().groupBy("term").agg(F.count("*").alias("c"))
    types = ctx.type_postings().groupBy("etype").agg(F.count("*").alias("n"))
    above = words.join(F.broadcast(types), F.col("c") > F.col("n")).groupBy("etype").agg(F.count("*").alias("words_above"))  # a row for each type
    return types.join(above, "etype", "left").select("etype", "n", F.coalesce("words_above", F.lit(0)).alias("words_above"))


def keyword_selectivity(ctx: Engine, etypes: tuple[str, ...], terms: tuple[str, ...], half: int = 100) -> DataFrame:
    """(etype, term, alone, same_doc, in_context): occurrences of a type, and those with a word around."""
    things = ctx.type_postings().where(F.col("etype").isin(*etypes))
    alone = things.groupBy("etype").agg(F.count("*").alias("alone"))
    docs = ctx.term_postings().where(F.col("term").isin(*terms)).select("term", "doc").distinct()
    same = things.join(docs, "doc").groupBy("etype", "term").agg(F.count("*").alias("same_doc"))
    near = ctx.context_postings(half, list(etypes)).where(F.col("term").isin(*terms) & (F.abs(F.col("pos") - F.col("epos")) <= half))
    inside = near.select("etype", "term", "doc", "epos").distinct().groupBy("etype", "term").agg(F.count("*").alias("in_context"))
    grid = alone.crossJoin(ctx.spark.range(1).select(F.explode(F.array(*(F.lit(t) for t in terms))).alias("term")))  # types by words
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).alias(c)
    return grid.join(same, ["etype", "term"], "left").join(inside, ["etype", "term"], "left").select("etype", "term", "alone", zero("same_doc"), zero("in_context"))


def known_item_eval(queries: DataFrame, answers: DataFrame, k: int = 5) -> DataFrame:
    """(n, found, hit_at_k, mrr): how well known answers are ranked; answers are (qid, entity, score), all of them.

    A known answer's rank is one more than the number of answers before it, by score and then by name."""
    known = queries.select("qid", F.col("truth").alias("entity")).join(answers.select("qid", "entity", "score"), ["qid", "entity"])
    asked = known.select("qid", F.col("entity").alias("_t"), F.col("score").alias("_s"))
    before = (F.col("score") > F.col("_s")) | ((F.col("score") == F.col("_s")) & (F.col("entity") < F.col("_t")))
    ranks = answers.join(asked, "qid").groupBy("qid").agg((F.count_if(before) + 1).alias("rank"))
    return queries.select("qid").join(ranks, "qid", "left").agg(
        F.count("*").alias("n"), F.count("rank").alias("found"), F.count_if(F.col("rank") <= k).alias("hit_at_k"),
        F.round(F.avg(F.coalesce(1 / F.col("rank"), F.lit(0.0))), 6).alias("mrr"),
    )


def same_rows(a: DataFrame, b: DataFrame) -> bool:
    """Whether two frames hold the same rows, repeats counted."""
    b = b.select(*a.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def context_coverage(ctx: Engine, q: Query, halves: tuple[int, ...] = (5, 10, 15, 19)) -> DataFrame:
    """(half_window, kept, total): matches that context lists of each half-window would still give."""
    m = len(q.terms)
    base = ctx.type_list(q.etype)
    out = base
    for i, t in enumerate(q.terms):
        out = out.join(ctx.postings(t).select("doc", F.col("pos").alias(f"p{i}")), "doc")
    words = [F.col(f"p{i}") for i in range(m)]
    out = out.where(q.pattern.condition(words, F.col("epos"), q.terms))
    far = out.select(F.greatest(*(F.abs(w - F.col("epos")) for w in words), F.lit(0)).alias("far"))
    kept = [F.count_if(F.col("far") <= h).alias(f"h{h}") for h in halves]
    one = far.agg(F.count("*").alias("total"), *kept)
    cells = F.array(*(F.struct(F.lit(h).alias("half_window"), F.col(f"h{h}").alias("kept")) for h in halves))
    return one.select("total", F.explode(cells).alias("c")).select("c.half_window", "c.kept", "total")


def scheme_summary(ctx: Engine, q: Query) -> DataFrame:
    """(plan, join, aggregation, read_rank): the schemes set side by side. What is read most is slow, least faster; where the matches
    of one thing lie on several nodes, folding is central."""
    local = metrics.plan_costs(ctx, q).where("metric = 'local_total'").select("plan", "value")
    spread = metrics.fold_spread(ctx, q)
    r = F.row_number().over(Window.orderBy("value", "plan"))  # a row for each plan
    last = F.count("*").over(Window.partitionBy())
    ranked = local.select("plan", r.alias("read_rank"), last.alias("_n")).join(spread, "plan")
    speed = F.when(F.col("read_rank") == 1, "faster").when(F.col("read_rank") == F.col("_n"), "slow").otherwise("fast")
    return ranked.select("plan", speed.alias("join"), F.when(F.col("nodes") > 1, "central").otherwise("distributed").alias("aggregation"), "read_rank")


def claims(ctx: Engine, queries: DataFrame, costs: DataFrame | None = None) -> DataFrame:
    """(claim, holds): what is said of the plans, tested on the summed costs of a query set, each plan's from its own matches.

    h1: the entity-keyed plan reads least and the page scan most; h2: page scan and document-keyed ship the
    same, the entity-keyed plan no more; h3: the type lists add little to the word lists; h5: what the entity-keyed plan reads varies less
    over the queries than what the page scan reads; h6: sending word lists everywhere takes more bytes than folding locally saves.
    """
    costs = metrics.batch_costs(ctx, queries) if costs is None else costs
    total = costs.groupBy("plan", "metric").agg(F.sum("value").alias("v"), F.stddev_samp("value").alias("sd"))
    of = lambda metric, what: F.max(F.when(F.col("metric") == metric, F.col(what)))
    one = total.groupBy(F.lit(1).alias("_")).pivot("plan", list(metrics.PLANS)).agg(of("rows_read", "v").alias("read"), of("ship_bytes", "v").alias("ship"), of("rows_read", "sd").alias("spread"))
    lists = ctx.type_postings().agg(F.count("*").alias("types")).crossJoin(ctx.term_postings().agg(F.count("*").alias("terms")))
    c = F.col
    kinds = {
        "h1": (c("entity_keyed_read") <= c("document_keyed_read")) & (c("document_keyed_read") <= c("page_scan_read")),
        "h2": (c("page_scan_ship") == c("document_keyed_ship")) & (c("entity_keyed_ship") <= c("document_keyed_ship")),
        "h3": c("types") < 0.1 * c("terms"),
        "h5": c("entity_keyed_spread") < c("page_scan_spread"),
        "h6": POSTING_BYTES * (c("term_broadcast_read") - c("document_keyed_read")) > c("document_keyed_ship") - c("term_broadcast_ship"),
    }
    cells = F.array(*(F.struct(F.lit(n).alias("claim"), x.alias("holds")) for n, x in kinds.items()))
    return one.crossJoin(lists).select(F.explode(cells).alias("k")).select("k.claim", "k.holds")  # single rows


def index_claims(ctx: Engine) -> DataFrame:
    """(claim, holds): h4: with a frequent type the entity-keyed layout is larger than the word lists, with rare ones smaller;
    h8: a mixed layout for both applications is smaller than context lists for all types."""
    rows = lambda app, layout, name: mixed.layout_sizes(ctx, app).where(F.col("layout") == layout).select(F.col("percent").alias(name))
    one = rows(1, "entity_keyed", "a").crossJoin(rows(2, "entity_keyed", "b")).crossJoin(rows(None, "entity_keyed", "c")).crossJoin(rows(None, "mixed", "d"))  # single rows
    kinds = {"h4": (F.col("a") > 100) & (F.col("b") < 100), "h8": F.col("d") < F.col("c")}
    return one.select(F.explode(F.array(*(F.struct(F.lit(n).alias("claim"), x.alias("holds")) for n, x in kinds.items()))).alias("k")).select("k.claim", "k.holds")
