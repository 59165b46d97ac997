"""What a plan reads, ships and folds, by logical node; and what Spark measured for it."""

from __future__ import annotations

import json
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.functions.pattern import Query
from ctxseek.operators import index
from ctxseek.operators.index import doc_node, entity_node
from ctxseek.operators.relational import small
from ctxseek.plans.engine import Engine
from ctxseek.plans.batch import batch_matches
from ctxseek.plans.search import matches, ps_candidates

PLANS = ("page_scan", "document_keyed", "term_broadcast", "entity_keyed")
METRICS = ("local_total", "local_max", "ship_total", "ship_max", "global_rows")


def _terms(ctx: Engine, q: Query) -> DataFrame:
    return ctx.term_postings().where(F.col("term").isin(*q.terms))


def local_loads(ctx: Engine, q: Query) -> DataFrame:
    """(plan, node, rows): posting rows, or tokens of scanned documents, that each logical node reads."""
    p = ctx.nodes
    by_doc = _terms(ctx, q).select(doc_node(F.col("doc"), p).alias("node"))
    things = ctx.type_list(q.etype)
    docs = ps_candidates(ctx, q)
    scanned = ctx.store.join(docs, "doc", "left_semi").select(doc_node(F.col("doc"), p).alias("node"), F.size("tokens").alias("rows"))
    count = lambda df: df.groupBy("node").agg(F.count("*").alias("rows"))
    ps = count(by_doc).unionByName(scanned.groupBy("node").agg(F.sum("rows").alias("rows")))
    dk = count(by_doc.unionByName(things.select(doc_node(F.col("doc"), p).alias("node"))))
    nodes = ctx.spark.range(p).select(F.col("id").alias("node"))
    sent = nodes.crossJoin(_terms(ctx, q).agg(F.count("*").alias("rows")))  # p rows by one
    tb = sent.unionByName(count(things.select(entity_node(F.col("entity"), p).alias("node"))))
    ctxs = None
    for t in q.terms:
        one = ctx.context_list(q.etype, t).select(entity_node(F.col("entity"), p).alias("node"))
        ctxs = one if ctxs is None else ctxs.unionByName(one)
    ek = count(ctxs)
    out = None
    for plan, df in zip(PLANS, (ps, dk, tb, ek)):
        part = df.groupBy("node").agg(F.sum("rows").cast("bigint").alias("rows")).select(F.lit(plan).alias("plan"), "node", "rows")
        out = part if out is None else out.unionByName(part)
    return out


#: How each plan's local nodes are parted: by document, where every match has to go on, or by thing, where they can be folded.
PARTED = {"page_scan": "doc", "document_keyed": "doc", "term_broadcast": "entity", "entity_keyed": "entity"}


def _node(plan: str, p: int):
    return doc_node(F.col("doc"), p) if PARTED[plan] == "doc" else entity_node(F.col("entity"), p)


def shipped(ctx: Engine, q: Query, k: int | None = None) -> DataFrame:
    """(plan, node, rows, bytes): what each node sends on, from each plan's own matches. Without folding a row for each match goes;
    with it, one for each thing, or with k no more than k from a node. A row has its thing's letters and eight bytes."""
    size, out = F.length("entity") + 8, None
    for plan in PLANS:
        found = matches(ctx, q, plan).withColumn("node", _node(plan, ctx.nodes))
        if PARTED[plan] == "entity":
            found = found.groupBy("node", "entity").agg(F.sum("mscore").alias("score"))
            if k is not None:
                w = Window.partitionBy("node").orderBy(F.desc("score"), F.asc("entity"))
                found = found.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= k)
        part = found.groupBy("node").agg(F.count("*").alias("rows"), F.sum(size).cast("bigint").alias("bytes")).select(F.lit(plan).alias("plan"), "node", "rows", "bytes")
        out = part if out is None else out.unionByName(part)
    return out


def fold_spread(ctx: Engine, q: Query) -> DataFrame:
    """(plan, nodes): on how many local nodes the matches of one thing lie at most."""
    out = None
    for plan in PLANS:
        found = matches(ctx, q, plan).select("entity", _node(plan, ctx.nodes).alias("node")).distinct()
        part = found.groupBy("entity").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0)).alias("nodes")).select(F.lit(plan).alias("plan"), "nodes")
        out = part if out is None else out.unionByName(part)
    return out


def plan_costs(ctx: Engine, q: Query) -> DataFrame:
    """(plan, metric, value): local total and worst node in rows read, shipped total and worst node in bytes,
    and the rows that the global node takes."""
    local = local_loads(ctx, q).groupBy("plan").agg(F.sum("rows").alias("local_total"), F.max("rows").alias("local_max"))
    sent = shipped(ctx, q).groupBy("plan").agg(F.sum("bytes").alias("ship_total"), F.max("bytes").alias("ship_max"), F.sum("rows").alias("global_rows"))
    wide = local.join(sent, "plan", "left")
    cells = F.array(*(F.struct(F.lit(m).alias("metric"), F.coalesce(F.col(m), F.lit(0)).cast("bigint").alias("value")) for m in METRICS))
    return wide.select("plan", F.explode(cells).alias("c")).select("plan", "c.metric", "c.value")


def summarise(costs: DataFrame, by: tuple[str, ...] = ("plan", "metric"), stat: str = "median") -> DataFrame:
    """A figure for each group over a query set: median, mean, stddev or max of ``value``."""
    kinds = {"median": F.percentile("value", F.lit(0.5)), "mean": F.avg("value"), "stddev": F.stddev_samp("value"), "max": F.max("value").cast("double")}
    return costs.groupBy(*by).agg(F.round(kinds[stat], 6).alias("value"))


def speedup(costs: DataFrame, against: str = "page_scan") -> DataFrame:
    """(plan, metric, mean, times): each plan's mean, and how many times the compared plan's it saves."""
    mean = costs.groupBy("plan", "metric").agg(F.avg("value").alias("mean"))
    base = mean.where(F.col("plan") == against).select("metric", F.col("mean").alias("_base"))
    return mean.join(base, "metric").select("plan", "metric", F.round("mean", 6).alias("mean"), F.round(F.col("_base") / F.nullif("mean", F.lit(0.0)), 6).alias("times"))


def stored_bytes(spark, table: str) -> int:
    """Bytes of a stored list, from the file system that holds it."""
    place = spark.sql(f"DESCRIBE FORMATTED {table}").where("col_name = 'Location'").first()["data_type"]
    path = spark._jvm.org.apache.hadoop.fs.Path(place)
    return path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(path).getLength()


def batch_costs(ctx: Engine, queries: DataFrame, base: Query | None = None) -> DataFrame:
    """(qid, plan, metric, value): rows read and shipped for every query of a set, each plan's from its own matches.

    The page scan's reading counts the tokens of every document that holds all words.
    """
    slots = small(queries.select("qid", "etype", F.size(F.array_distinct("terms")).alias("_m"), F.explode(F.array_distinct("terms")).alias("term")))
    # words are counted once in each document, before they meet the queries that ask for them
    counted = ctx.term_postings().join(small(slots.select("term").distinct()), "term", "left_semi").groupBy("doc", "term").agg(F.count("*").alias("n"))
    hits = counted.join(slots, "term").groupBy("qid", "_m", "doc", "term").agg(F.sum("n").alias("n"))
    lists = hits.groupBy("qid").agg(F.sum("n").alias("terms"))
    holding = hits.groupBy("qid", "_m", "doc").agg(F.count("*").alias("w")).where(F.col("w") == F.col("_m"))
    scanned = holding.join(ctx.store.select("doc", F.size("tokens").alias("len")), "doc").groupBy("qid").agg(F.sum("len").alias("scanned"))
    types = ctx.type_postings().groupBy("etype").agg(F.count("*").alias("things"))
    asked = [r[0] for r in queries.select("etype").distinct().collect()]  # no more than there are types
    widest = max((ctx.half_window(t) for t in asked), default=index.HALF_WINDOW)
    around = ctx.context_postings(widest, asked).join(slots, ["etype", "term"]).groupBy("qid").agg(F.count("*").alias("around"))
    row = queries.select("qid", "etype").join(lists, "qid", "left").join(scanned, "qid", "left").join(types, "etype", "left").join(around, "qid", "left")
    size = F.length("entity") + 8
    for plan in PLANS:
        found = batch_matches(ctx, queries, plan, base)
        if PARTED[plan] == "entity":
            found = found.select("qid", "entity").distinct()
        sent = found.groupBy("qid").agg(F.count("*").alias(f"{plan}_rows"), F.sum(size).alias(f"{plan}_bytes"))
        row = row.join(sent, "qid", "left")
    t = F.col("terms")
    read = {"page_scan": t + F.col("scanned"), "document_keyed": t + F.col("things"), "term_broadcast": t * ctx.nodes + F.col("things"), "entity_keyed": F.col("around")}
    cell = lambda plan, metric, v: F.struct(F.lit(plan).alias("plan"), F.lit(metric).alias("metric"), v.cast("bigint").alias("value"))
    cells = [cell(p, m, v) for p in PLANS for m, v in (("rows_read", read[p]), ("ship_bytes", F.col(f"{p}_bytes")), ("global_rows", F.col(f"{p}_rows")))]
    return row.na.fill(0).select("qid", F.explode(F.array(*cells)).alias("c")).select("qid", "c.plan", "c.metric", "c.value")


def skew(df: DataFrame, node) -> DataFrame:
    """(nodes, most, mean, ratio): how evenly rows lie over nodes."""
    per = df.groupBy(node.alias("node")).agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("nodes"), F.max("n").alias("most"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.max("n") / F.avg("n"), 6).alias("ratio"))


def measure(df: DataFrame) -> float:
    """Seconds that a plan takes, its result thrown away."""
    t = time.time()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - t


def from_event_log(lines) -> dict[str, dict[str, float]]:
    """For each job group of an event log: seconds of local tasks in all and of the slowest, bytes that they ship in all and at most from
    one, and seconds of the tasks that take what was shipped. Jobs without a group are under the empty name."""
    group_of: dict[int, str] = {}
    out: dict[str, dict[str, float]] = {}
    for line in lines:
        e = json.loads(line)
        if e.get("Event") == "SparkListenerJobStart":
            for stage in e.get("Stage IDs", ()):
                group_of[stage] = (e.get("Properties") or {}).get("spark.jobGroup.id") or ""
        elif e.get("Event") == "SparkListenerTaskEnd" and e.get("Task Metrics"):
            m, seen = e["Task Metrics"], out.setdefault(group_of.get(e.get("Stage ID"), ""), dict.fromkeys(TIMES, 0.0))
            run, sent = m.get("Executor Run Time", 0) / 1000, m.get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
            read = m.get("Shuffle Read Metrics", {})
            if read.get("Remote Bytes Read", 0) + read.get("Local Bytes Read", 0):
                seen["global_s"] += run
            else:
                seen["local_total_s"] += run
                seen["local_max_s"] = max(seen["local_max_s"], run)
            seen["ship_total_bytes"] += sent
            seen["ship_max_bytes"] = max(seen["ship_max_bytes"], sent)
    return out


TIMES = ("local_total_s", "local_max_s", "ship_total_bytes", "ship_max_bytes", "global_s")


def index_bytes(ctx: Engine) -> dict[str, int]:
    """Bytes of an engine's stored tables: documents with their token arrays, word lists, type lists, context lists, lengths."""
    ctx.store_contexts()
    kinds = ("store", "terms", "types", "lengths", *(("contexts",) if ctx.contexts else ()))
    return {k: stored_bytes(ctx.spark, f"{ctx.prefix}_{k}") for k in kinds}
