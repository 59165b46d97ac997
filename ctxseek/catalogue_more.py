"""Registered queries of measures, experiments, workloads, the relational surface, streaming and SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek import evaluate, metrics, sqlfront, workloads
from ctxseek import reference_sql as ref
from ctxseek.catalogue import QE, Q, T, _docs, _events, _lists, add
from ctxseek.functions import udfs
from ctxseek.functions.pattern import parse_query
from ctxseek.operators import extract, index, ranking, relational
from ctxseek.plans import search as plans
from ctxseek.plans.engine import documents_engine
from ctxseek.sources import corpus, tables
from ctxseek.sources.corpus import load
from ctxseek.sources.tables import scratch
from ctxseek.streaming import streams


# --- measures --------------------------------------------------------------------------------------
QI = parse_query("ow20(of the #insult)")
_HIT = f"hit AS ({ref.match_sql(QI)})"
_NODE = ref.node_sql("entity", 15)
_HOLD = "hold AS (SELECT doc FROM tok WHERE term IN ('of', 'the') GROUP BY doc HAVING count(DISTINCT term) = 2)"
_LOADS = f"""{_HOLD}, ctx AS ({ref.context_sql(100, ("insult",))}), loads AS (
SELECT 'page_scan' AS plan, doc % 15 AS node, count(*) AS rows FROM tok WHERE term IN ('of', 'the') GROUP BY 2
UNION ALL SELECT 'page_scan', doc % 15, count(*) FROM tok WHERE doc IN (SELECT doc FROM hold) GROUP BY 2
UNION ALL SELECT 'document_keyed', doc % 15, count(*) FROM tok WHERE term IN ('of', 'the') GROUP BY 2
UNION ALL SELECT 'document_keyed', doc % 15, count(*) FROM men WHERE etype = 'insult' GROUP BY 2
UNION ALL SELECT 'term_broadcast', range, (SELECT count(*) FROM tok WHERE term IN ('of', 'the')) FROM range(15)
UNION ALL SELECT 'term_broadcast', {_NODE}, count(*) FROM men WHERE etype = 'insult' GROUP BY 2
UNION ALL SELECT 'entity_keyed', {_NODE}, count(*) FROM ctx WHERE term IN ('of', 'the') GROUP BY 2),
local_ AS (SELECT plan, node, CAST(sum(rows) AS BIGINT) AS rows FROM loads GROUP BY plan, node)"""
_SHIPS = f"""raw_ AS (SELECT doc % 15 AS node, count(*) AS rows, CAST(sum(len(entity) + 8) AS BIGINT) AS bytes FROM hit GROUP BY 1),
grp AS (SELECT {_NODE} AS node, count(*) AS rows, CAST(sum(len(entity) + 8) AS BIGINT) AS bytes FROM (SELECT DISTINCT entity FROM hit) GROUP BY 1),
ships AS (SELECT 'page_scan' AS plan, * FROM raw_ UNION ALL SELECT 'document_keyed', * FROM raw_ UNION ALL SELECT 'term_broadcast', * FROM grp UNION ALL SELECT 'entity_keyed', * FROM grp)"""
_COSTS = f"""{T}, {_HIT}, {_LOADS}, {_SHIPS}, wide AS (SELECT plan, CAST(sum(rows) AS BIGINT) AS local_total, max(rows) AS local_max FROM local_ GROUP BY plan),
sent AS (SELECT plan, CAST(sum(bytes) AS BIGINT) AS ship_total, max(bytes) AS ship_max, CAST(sum(rows) AS BIGINT) AS global_rows FROM ships GROUP BY plan)"""
_ctx = _lists
add("c1_c2_local_loads", f"{T}, {_LOADS} SELECT plan, node, rows FROM local_")(lambda s, d: metrics.local_loads(_ctx(s, d), QI))
add("c3_c4_shipped", f"{T}, {_HIT}, {_SHIPS} SELECT plan, node, rows, bytes FROM ships")(lambda s, d: metrics.shipped(_ctx(s, d), QI))
add("c5_plan_costs", f"{_COSTS}, j AS (SELECT * FROM wide LEFT JOIN sent USING (plan)) " + " UNION ALL ".join(f"SELECT plan, '{m}' AS metric, coalesce({m}, 0) AS value FROM j" for m in metrics.METRICS))(
    lambda s, d: metrics.plan_costs(_ctx(s, d), QI))
add("a6_pivot_costs", f"{_COSTS} SELECT plan, coalesce(local_total, 0) AS local_total, coalesce(local_max, 0) AS local_max, coalesce(ship_total, 0) AS ship_total, coalesce(ship_max, 0) AS ship_max, coalesce(global_rows, 0) AS global_rows FROM wide LEFT JOIN sent USING (plan)")(
    lambda s, d: relational.pivot_metrics(metrics.plan_costs(_ctx(s, d), QI), metrics.METRICS))
add("e8_scheme_summary", f"""{_COSTS}, spread AS (SELECT 'doc' AS by_, max(n) AS nodes FROM (SELECT count(DISTINCT doc % 15) AS n FROM hit GROUP BY entity) UNION ALL SELECT 'entity', max(n) FROM (SELECT count(DISTINCT {_NODE}) AS n FROM hit GROUP BY entity)),
r AS (SELECT plan, CAST(row_number() OVER (ORDER BY local_total, plan) AS INTEGER) AS read_rank, count(*) OVER () AS n, CASE WHEN plan IN ('page_scan', 'document_keyed') THEN 'doc' ELSE 'entity' END AS by_ FROM wide)
SELECT plan, CASE WHEN read_rank = 1 THEN 'faster' WHEN read_rank = n THEN 'slow' ELSE 'fast' END AS "join", CASE WHEN nodes > 1 THEN 'central' ELSE 'distributed' END AS aggregation, read_rank FROM r JOIN spread USING (by_)""")(
    lambda s, d: evaluate.scheme_summary(_ctx(s, d), QI))
add("c4_top_k_shipping", f"""{T}, {_HIT}, g AS (SELECT entity, sum(mscore) AS score FROM hit GROUP BY entity), r AS (SELECT entity, {_NODE} AS node, row_number() OVER (PARTITION BY {_NODE} ORDER BY score DESC, entity) AS r FROM g)
SELECT node, count(*) AS rows FROM r WHERE r <= 1 GROUP BY node""")(
    lambda s, d: metrics.shipped(_ctx(s, d), QI, 1).where("plan = 'entity_keyed'").select("node", "rows"))
add("e5_balance_doc", f"WITH {ref.TOK}, n AS (SELECT count(*) AS c FROM tok GROUP BY doc % 15) SELECT count(*) AS nodes, max(c) AS most, round(avg(c), 6) AS mean, round(max(c) / avg(c), 6) AS ratio FROM n")(
    lambda s, d: metrics.skew(_docs(s, d).term_postings(), index.doc_node(F.col("doc"), 15)))
add("e5_balance_entity", f"{T}, n AS (SELECT count(*) AS c FROM men GROUP BY {_NODE}) SELECT count(*) AS nodes, max(c) AS most, round(avg(c), 6) AS mean, round(max(c) / avg(c), 6) AS ratio FROM n")(
    lambda s, d: metrics.skew(_docs(s, d).type_postings(), index.entity_node(F.col("entity"), 15)))

# --- experiments -----------------------------------------------------------------------------------
_CUTS = "cut AS (SELECT 'percent' AS kind, unnest([10, 20, 40, 60, 80, 100]) AS cut UNION ALL SELECT 'number', unnest([1, 5, 10, 50, 100, 500]))"


def _curves(asked: str) -> str:
    """SQL of the curves of some queries: w has qid, terms and etype, asked selects the ids."""
    return f"""hit AS MATERIALIZED (SELECT w.qid, e.entity, e.doc FROM w JOIN men e ON e.etype = w.etype JOIN tok a ON a.doc = e.doc AND a.term = w.terms[1] JOIN tok b ON b.doc = e.doc AND b.term = w.terms[len(w.terms)]
WHERE a.pos < e.pos AND e.pos - a.pos <= 19 AND a.pos < b.pos AND b.pos < e.pos), five AS ({asked}),
sl AS (SELECT DISTINCT qid, unnest(terms) AS term FROM w WHERE qid IN (SELECT qid FROM five)), m AS (SELECT qid, count(*) AS m FROM sl GROUP BY qid),
tf AS (SELECT qid, doc, sum(c) AS score FROM (SELECT qid, doc, term, count(*) AS c FROM sl JOIN tok USING (term) GROUP BY qid, doc, term) JOIN m USING (qid) GROUP BY qid, doc, m HAVING count(*) = m),
rk AS (SELECT qid, doc, row_number() OVER (PARTITION BY qid ORDER BY score DESC, doc) AS r, count(*) OVER (PARTITION BY qid) AS n FROM tf), {_CUTS},
sc AS (SELECT qid, kind, cut, entity, count(*) AS score FROM hit JOIN rk USING (qid, doc) JOIN cut ON r <= CASE kind WHEN 'percent' THEN ceil(n * cut / 100) ELSE cut END GROUP BY qid, kind, cut, entity),
best AS (SELECT qid, kind, cut, entity FROM (SELECT *, row_number() OVER (PARTITION BY qid, kind, cut ORDER BY score DESC, entity) AS i FROM sc) WHERE i <= 5),
full_ AS (SELECT qid, entity FROM (SELECT qid, entity, row_number() OVER (PARTITION BY qid ORDER BY count(*) DESC, entity) AS i FROM hit WHERE qid IN (SELECT qid FROM five) GROUP BY qid, entity) WHERE i <= 5),
curve AS (SELECT qid, kind, cut, round((SELECT count(*) FROM best b JOIN full_ f ON f.qid = b.qid AND f.entity = b.entity WHERE b.qid = five.qid AND b.kind = cut.kind AND b.cut = cut.cut) / greatest((SELECT count(*) FROM full_ f WHERE f.qid = five.qid), 1), 6) AS overlap FROM five, cut)"""


_POINTS = """SELECT min(CASE WHEN m >= 1 THEN cut END) AS cut, {keys} FROM (SELECT *, min(overlap) OVER (PARTITION BY qid, kind ORDER BY cut ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS m FROM curve) GROUP BY {keys}"""
_ONE = f"{T}, w AS (SELECT 1 AS qid, ['of', 'the'] AS terms, 'suffixnoun' AS etype), {_curves('SELECT 1 AS qid')}"
add("e1_topk_curve", f"{_ONE} SELECT kind, cut, overlap FROM curve")(lambda s, d: evaluate.topk_curve(_docs(s, d), Q, numbers=evaluate.NUMBERS))
add("e2_convergence", f"{_ONE} {_POINTS.format(keys='kind')}")(lambda s, d: evaluate.convergence_point(evaluate.topk_curve(_docs(s, d), Q, numbers=evaluate.NUMBERS)))
add("e3_frequency", f"{T}, w AS (SELECT count(*) AS c FROM tok GROUP BY term), y AS (SELECT etype, count(*) AS n FROM men GROUP BY etype) SELECT etype, n, (SELECT count(*) FROM w WHERE c > n) AS words_above FROM y")(
    lambda s, d: evaluate.frequency_comparison(_docs(s, d)))
_SELECT_TYPES, _SELECT_TERMS = ("email", "phone", "card", "ipaddr", "insult"), ("in", "than", "zu")
add("e4_selectivity", f"""{T}, g AS (SELECT etype, alone, term FROM (SELECT etype, count(*) AS alone FROM men WHERE etype IN {_SELECT_TYPES} GROUP BY etype), (SELECT unnest({list(_SELECT_TERMS)}) AS term))
SELECT etype, term, alone, (SELECT count(*) FROM men m WHERE m.etype = g.etype AND m.doc IN (SELECT doc FROM tok t WHERE t.term = g.term)) AS same_doc,
(SELECT count(*) FROM (SELECT DISTINCT m.doc, m.pos FROM men m JOIN tok t ON t.doc = m.doc AND t.term = g.term AND abs(t.pos - m.pos) BETWEEN 1 AND 100 WHERE m.etype = g.etype)) AS in_context FROM g""")(
    lambda s, d: evaluate.keyword_selectivity(_docs(s, d), _SELECT_TYPES, _SELECT_TERMS))
add("e9_context_coverage", f"{T}, f AS (SELECT greatest(abs(p0 - epos), abs(p1 - epos)) AS far FROM ({ref.match_sql(Q)})) SELECT h AS half_window, (SELECT count(*) FROM f WHERE far <= h) AS kept, (SELECT count(*) FROM f) AS total FROM (SELECT unnest([5, 10, 15, 19]) AS h)")(
    lambda s, d: evaluate.context_coverage(_docs(s, d), Q))


@add("e7_plan_agreement", "SELECT * FROM (VALUES ('page_scan', 0), ('document_packed', 0), ('term_broadcast', 0), ('entity_keyed', 0), ('entity_packed', 0)) AS t(plan, differing)")
def _agreement(s, d):
    ctx = _ctx(s, d)
    names = ("page_scan", "document_packed", "term_broadcast", "entity_keyed", "entity_packed")
    one = plans.dk_local(ctx, QI).select(F.xxhash64("entity", "doc", "epos", "mscore").alias("h"))
    out = None
    for n in names:
        other = plans.matches(ctx, QI, n).select(F.xxhash64("entity", "doc", "epos", "mscore").alias("h"))
        diff = one.exceptAll(other).unionAll(other.exceptAll(one)).agg(F.count("*").cast("int").alias("differing")).select(F.lit(n).alias("plan"), "differing")
        out = diff if out is None else out.unionByName(diff)
    return out


# --- workloads -------------------------------------------------------------------------------------
_W1A = "p AS (SELECT a.term || ' ' || b.term AS t, a.term AS x, b.term AS y, count(*) AS c FROM tok a JOIN tok b ON a.doc = b.doc AND b.pos = a.pos + 1 GROUP BY 1, 2, 3), w AS (SELECT row_number() OVER (ORDER BY c DESC, t) AS qid, [x, y] AS terms, 'phone' AS etype, CAST(NULL AS VARCHAR) AS truth FROM (SELECT * FROM p ORDER BY c DESC, t LIMIT 30))"
_FREQ = "f AS (SELECT term, count(*) AS c FROM tok GROUP BY term)"
_W1B = f"{_FREQ}, w AS (SELECT row_number() OVER (ORDER BY c DESC, term) AS qid, [term] AS terms, 'suffixnoun' AS etype, CAST(NULL AS VARCHAR) AS truth FROM f ORDER BY c DESC, term LIMIT 20)"
_W2A = f"{_FREQ}, n AS (SELECT DISTINCT m.entity, t.term FROM men m JOIN tok t ON t.doc = m.doc AND t.pos BETWEEN m.pos - 19 AND m.pos - 1 WHERE m.etype = 'email'), b AS (SELECT entity, term, row_number() OVER (PARTITION BY entity ORDER BY c, term) AS i FROM n JOIN f USING (term)), w AS (SELECT row_number() OVER (ORDER BY entity) AS qid, [term] AS terms, 'email' AS etype, entity AS truth FROM b WHERE i = 1 ORDER BY entity LIMIT 88)"
_W2B = f"{_FREQ}, w AS (SELECT r - 40 AS qid, [term] AS terms, 'card' AS etype, CAST(NULL AS VARCHAR) AS truth FROM (SELECT term, row_number() OVER (ORDER BY c DESC, term) AS r FROM f) WHERE r BETWEEN 41 AND 78)"
_WORK = {"1a": (_W1A, workloads.workload_1a), "1b": (_W1B, workloads.workload_1b), "2a": (_W2A, workloads.workload_2a), "2b": (_W2B, workloads.workload_2b)}
_RUN = """hit AS (SELECT w.qid, e.entity, e.doc FROM w JOIN men e ON e.etype = w.etype JOIN tok a ON a.doc = e.doc AND a.term = w.terms[1] JOIN tok b ON b.doc = e.doc AND b.term = w.terms[len(w.terms)]
WHERE a.pos < e.pos AND e.pos - a.pos <= 19 AND ((len(w.terms) = 1 AND a.pos = b.pos) OR (len(w.terms) = 2 AND a.pos < b.pos AND b.pos < e.pos))),
ans AS (SELECT qid, entity, count(*) AS score, count(*) AS n_tuples, count(DISTINCT doc) AS n_docs FROM hit GROUP BY qid, entity)"""
_ASKED: dict[tuple, object] = {}


def _asked(s, d, name):
    """A query set, made from the stored documents and written once in a session."""
    key = (s.sparkContext.applicationId, d, name)
    if key not in _ASKED:
        ctx, path = _lists(s, d), scratch(s, "asked")
        _WORK[name][1](ctx.store, words=ctx.word_counts()).coalesce(1).write.parquet(path)
        tables.release(s)
        _ASKED[key] = s.read.parquet(path)
    return _ASKED[key]


for _name, (_w, _fn) in _WORK.items():
    add(f"workload_{_name}", f"{T}, {_w} SELECT qid, array_to_string(terms, ' ') AS terms, etype, truth FROM w")(
        lambda s, d, n=_name: _asked(s, d, n).select("qid", F.array_join("terms", " ").alias("terms"), "etype", "truth"))
    for _plan in ("page_scan", "document_keyed", "term_broadcast", "entity_keyed", "auto"):
        add(f"run_{_name}_{_plan}", f"{T}, {_w}, {_RUN} SELECT * FROM ans")(lambda s, d, n=_name, p=_plan: workloads.run_workload(_lists(s, d), _asked(s, d, n), p))
    add(f"run_{_name}_top5", f"{T}, {_w}, {_RUN} SELECT * FROM (SELECT *, CAST(row_number() OVER (PARTITION BY qid ORDER BY score DESC, entity) AS INTEGER) AS rank FROM ans) WHERE rank <= 5")(
        lambda s, d, n=_name: workloads.run_workload(_lists(s, d), _asked(s, d, n), k=5))
    _cost = f"""{T}, {_w}, {_RUN}, slot AS (SELECT DISTINCT qid, etype, unnest(terms) AS term FROM w), m AS (SELECT qid, count(*) AS m FROM slot GROUP BY qid),
hits AS (SELECT qid, doc, term, count(*) AS n FROM slot JOIN tok USING (term) GROUP BY qid, doc, term), hold AS (SELECT qid, doc FROM hits JOIN m USING (qid) GROUP BY qid, doc, m HAVING count(*) = m),
len_ AS (SELECT doc, count(*) AS len FROM tok GROUP BY doc), sc AS (SELECT qid, sum(len) AS scanned FROM hold JOIN len_ USING (doc) GROUP BY qid), te AS (SELECT qid, sum(n) AS terms FROM hits GROUP BY qid),
ty AS (SELECT etype, count(*) AS things FROM men GROUP BY etype), ct AS ({ref.context_sql(100, ({'1a': 'phone', '1b': 'suffixnoun', '2a': 'email', '2b': 'card'}[_name],))}), ar AS (SELECT qid, count(*) AS around FROM ct JOIN slot USING (etype, term) GROUP BY qid),
se AS (SELECT qid, sum(n_tuples) AS matches, count(*) AS groups, sum((len(entity) + 8) * n_tuples) AS raw_bytes, sum(len(entity) + 8) AS bytes FROM ans GROUP BY qid),
r AS (SELECT w.qid, coalesce(terms_, 0) AS t, coalesce(scanned, 0) AS scanned, coalesce(things, 0) AS things, coalesce(around, 0) AS around, coalesce(matches, 0) AS matches, coalesce(groups, 0) AS groups, coalesce(raw_bytes, 0) AS raw_bytes, coalesce(bytes, 0) AS bytes
FROM w LEFT JOIN (SELECT qid, terms AS terms_ FROM te) USING (qid) LEFT JOIN sc USING (qid) LEFT JOIN ty USING (etype) LEFT JOIN ar USING (qid) LEFT JOIN se USING (qid)),
costs AS (SELECT qid, unnest(['page_scan', 'page_scan', 'page_scan', 'document_keyed', 'document_keyed', 'document_keyed', 'term_broadcast', 'term_broadcast', 'term_broadcast', 'entity_keyed', 'entity_keyed', 'entity_keyed']) AS plan,
unnest(['rows_read', 'ship_bytes', 'global_rows', 'rows_read', 'ship_bytes', 'global_rows', 'rows_read', 'ship_bytes', 'global_rows', 'rows_read', 'ship_bytes', 'global_rows']) AS metric,
unnest([t + scanned, raw_bytes, matches, t + things, raw_bytes, matches, t * 15 + things, bytes, groups, around, bytes, groups]) AS value FROM r)"""
    for _kind, _stat, _sql in (("c6_median", "median", "median"), ("c7_mean", "mean", "avg"), ("h5_spread", "stddev", "stddev_samp")):
        add(f"{_kind}_{_name}", f"{_cost} SELECT plan, metric, round({_sql}(CAST(value AS DOUBLE)), 6) AS value FROM costs GROUP BY plan, metric")(
            lambda s, d, n=_name, stat=_stat: metrics.summarise(_costs_of(s, d, n), stat=stat))
    add(f"c7_speedup_{_name}", f"""{_cost}, mn AS (SELECT plan, metric, avg(CAST(value AS DOUBLE)) AS mean FROM costs GROUP BY plan, metric)
SELECT a.plan, a.metric, round(a.mean, 6) AS mean, round(b.mean / nullif(a.mean, 0), 6) AS times FROM mn a JOIN mn b ON b.metric = a.metric AND b.plan = 'page_scan'""")(
        lambda s, d, n=_name: metrics.speedup(_costs_of(s, d, n)))
    add(f"h_claims_{_name}", f"""{_cost}, sm AS (SELECT plan, metric, sum(value) AS v, stddev_samp(CAST(value AS DOUBLE)) AS sd FROM costs GROUP BY plan, metric),
one AS (SELECT plan, max(CASE WHEN metric = 'rows_read' THEN v END) AS read_, max(CASE WHEN metric = 'ship_bytes' THEN v END) AS ship, max(CASE WHEN metric = 'rows_read' THEN sd END) AS spread FROM sm GROUP BY plan)
SELECT unnest(['h1', 'h2', 'h3', 'h5', 'h6']) AS claim, unnest([ek.read_ <= dk.read_ AND dk.read_ <= ps.read_, ps.ship = dk.ship AND ek.ship <= dk.ship, (SELECT count(*) FROM men) < 0.1 * (SELECT count(*) FROM tok), ek.spread < ps.spread,
16 * (tb.read_ - dk.read_) > dk.ship - tb.ship]) AS holds FROM one ps, one dk, one tb, one ek WHERE ps.plan = 'page_scan' AND dk.plan = 'document_keyed' AND tb.plan = 'term_broadcast' AND ek.plan = 'entity_keyed'""")(
        lambda s, d, n=_name: evaluate.claims(_lists(s, d), None, _costs_of(s, d, n)))


_COST_TABLES: dict[tuple, object] = {}


def _costs_of(s, d, name):
    """The costs of a query set by every plan, written once in a session."""
    key = (s.sparkContext.applicationId, d, name)
    if key not in _COST_TABLES:
        ctx, path = _lists(s, d), scratch(s, "costs")
        metrics.batch_costs(ctx, _asked(s, d, name)).write.parquet(path)
        tables.release(s)
        _COST_TABLES[key] = s.read.parquet(path)
    return _COST_TABLES[key]


@add("e6_known_items", f"{T}, {_W2A}, {_RUN}, rk AS (SELECT qid, entity, row_number() OVER (PARTITION BY qid ORDER BY score DESC, entity) AS rank FROM ans) SELECT count(*) AS n, count(rank) AS found, count(*) FILTER (rank <= 5) AS hit_at_k, round(avg(coalesce(1.0 / rank, 0)), 6) AS mrr FROM w LEFT JOIN rk ON rk.qid = w.qid AND rk.entity = w.truth")
def _known(s, d):
    ctx = _docs(s, d)
    w = workloads.workload_2a(ctx.store)
    return evaluate.known_item_eval(w, workloads.run_workload(ctx, w))


_EV = f"WITH {ref.EVENTS}, kinds AS (SELECT DISTINCT term FROM tok), w AS (SELECT row_number() OVER (ORDER BY len(terms) DESC, array_to_string(terms, ' ')) AS qid, terms, 'k' AS etype FROM (SELECT [a.term, b.term] AS terms FROM kinds a, kinds b UNION ALL SELECT [term] FROM kinds))"
add("run_1a_events", f"{_EV}, {_RUN} SELECT * FROM ans")(lambda s, d: workloads.run_workload(_events(s, d), workloads.workload_1a_events(tokens=_events(s, d).term_postings())))

# --- sources and sinks -----------------------------------------------------------------------------
add("o1_load", "SELECT r_regionkey, r_name FROM region")(lambda s, d: load(s, d, "region").select("r_regionkey", "r_name"))


def _round_trip(fmt: str, table: str, sql: str, columns: list[str]):
    @add(f"o2_{fmt}", sql)
    def _(s, d):
        path = scratch(s, fmt)
        df = load(s, d, table).select(*columns)
        if fmt == "text":
            df = df.select(F.concat_ws("|", *columns).alias("value"))
        tables.write_any(df, path, fmt)
        return tables.read_any(s, path, fmt, df.schema)


for _f in ("parquet", "orc", "json", "csv"):
    _round_trip(_f, "nation", "SELECT n_nationkey, n_name, n_regionkey FROM nation", ["n_nationkey", "n_name", "n_regionkey"])
_round_trip("text", "region", "SELECT r_regionkey || '|' || r_name AS value FROM region", ["r_regionkey", "r_name"])


@add("o3_partitioned", "SELECT doc_id, source, lang FROM documents WHERE lang = 'de'")
def _partitioned(s, d):
    path = scratch(s, "lang")
    tables.write_partitioned(load(s, d, "documents").select("doc_id", "source", "lang"), path, ["lang"])
    return s.read.parquet(path).where("lang = 'de'")


@add("o4_bucketed", ref.answers_sql(QI))
def _bucketed(s, d):
    prefix = f"ctxseek_{uuid.uuid4().hex}"
    return plans.search(_ctx(s, d).save(prefix, {"insult": 100}, 5), QI, "entity_keyed")


@add("o5_catalog", "SELECT 'docs_terms' AS name, 'term' AS kind, 15 AS nodes UNION ALL SELECT 'docs_contexts', 'context', 15")
def _catalog(s, d):
    c = tables.Catalog(s, scratch(s, "catalog"))
    c.register("docs_terms", "term", "docs_terms", None, 15)
    c.register("docs_contexts", "context", "docs_contexts", 100, 15)
    return c.entries().select("name", "kind", "nodes")


add("o8_html", f"""SELECT page_id, split_part(split_part(split_part(split_part(url, '://', 2), '/', 1), '?', 1), '#', 1) AS host FROM pages""")(
    lambda s, d: corpus.from_pages(s, d).select(F.col("doc").alias("page_id"), "host"))

# --- filters, joins, folds, windows, sets ----------------------------------------------------------
add("f1_list", f"WITH {ref.TOK} SELECT doc, pos FROM tok WHERE term = 'zu'")(lambda s, d: relational.select_list(_docs(s, d).term_postings(), "term", "zu", ["doc", "pos"]))
add("f6_having", "SELECT source, count(*) AS n FROM documents GROUP BY source HAVING count(*) > 3")(lambda s, d: load(s, d, "documents").groupBy("source").agg(F.count("*").alias("n")).where("n > 3"))
add("f7_predicates", "SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand LIKE '%1%' AND regexp_matches(p_name, '^[a-m]') AND p_type IS NOT DISTINCT FROM p_type")(
    lambda s, d: load(s, d, "part").where(F.col("p_size").between(5, 20) & F.col("p_brand").like("%1%") & F.col("p_name").rlike("^[a-m]") & F.col("p_type").eqNullSafe(F.col("p_type"))).select("p_partkey", "p_size"))
add("f8_derived", "SELECT DISTINCT CAST(floor(o_totalprice / 10000) AS BIGINT) AS band, o_orderstatus AS status FROM orders")(
    lambda s, d: load(s, d, "orders").select(F.floor(F.col("o_totalprice") / 10000).alias("band"), F.col("o_orderstatus").alias("status")).dropDuplicates())
add("j6_semi", f"WITH {ref.TOK} SELECT DISTINCT doc FROM tok WHERE term = 'of' AND doc IN (SELECT doc FROM tok WHERE term = 'zu')")(
    lambda s, d: relational.semi_docs([_docs(s, d).postings("of"), _docs(s, d).postings("zu")]))
add("j7_without", f"WITH {ref.TOK} SELECT doc, pos FROM tok WHERE term = 'of' AND doc NOT IN (SELECT doc FROM tok WHERE term = 'zu')")(
    lambda s, d: relational.without_term(_docs(s, d).postings("of"), _docs(s, d).postings("zu")))
add("j8_band", f"WITH {ref.TOK} SELECT a.doc, a.pos AS a_pos, b.pos AS b_pos FROM tok a JOIN tok b ON a.doc = b.doc AND abs(a.pos - b.pos) <= 15 WHERE a.term = 'with' AND b.term = 'from'")(
    lambda s, d: relational.band_join(_docs(s, d).postings("with"), _docs(s, d).postings("from"), 15))
add("j9_asof", f"{T} SELECT m.doc, m.pos, (SELECT max(t.pos) FROM tok t WHERE t.doc = m.doc AND t.term = 'the' AND t.pos < m.pos) AS before FROM men m WHERE m.etype = 'insult'")(
    lambda s, d: relational.asof_left(_docs(s, d).type_postings().where("etype = 'insult'"), _docs(s, d).postings("the")))
add("j10_interval", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'error' AND b.event_type = 'click' AND a.ts BETWEEN b.ts AND b.ts + INTERVAL 1 HOUR")(
    lambda s, d: relational.interval_join(
        load(s, d, "events").where("event_type = 'error'").select("user_id", F.col("event_id").alias("a_id"), "ts"),
        load(s, d, "events").where("event_type = 'click'").select("user_id", F.col("event_id").alias("b_id"), F.col("ts").alias("lo"), (F.col("ts") + F.expr("interval 1 hour")).alias("hi")),
        "user_id", "ts", "lo", "hi").select("a_id", "b_id"))
add("j11_cross", "SELECT a.r_name AS a, b.r_name AS b FROM region a, region b WHERE a.r_regionkey < b.r_regionkey")(
    lambda s, d: load(s, d, "region").select(F.col("r_name").alias("a"), F.col("r_regionkey").alias("x")).crossJoin(load(s, d, "region").select(F.col("r_name").alias("b"), F.col("r_regionkey").alias("y"))).where("x < y").select("a", "b"))
add("j12_zero_fill", f"{T}, hit AS ({ref.match_sql(QI)}) SELECT e.entity, coalesce((SELECT count(*) FROM hit h WHERE h.entity = e.entity), 0) AS score FROM (SELECT DISTINCT entity FROM men WHERE etype = 'insult') e")(
    lambda s, d: relational.zero_fill(_docs(s, d).type_list("insult"), plans.search(_docs(s, d), QI, "document_keyed")))
add("j13_star", "SELECT r_name, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")(
    lambda s, d: relational.star_join({t: load(s, d, t) for t in ("lineitem", "orders", "customer", "part", "supplier", "nation", "region")}).groupBy("r_name").agg(F.count("*").alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("bigint")).alias("cents")))
_J14 = f"{T} SELECT e.entity, count(*) AS score FROM men e JOIN tok k ON k.doc = e.doc AND k.term = 'the' AND k.pos < e.pos AND e.pos - k.pos <= 19 WHERE e.etype = 'insult' GROUP BY e.entity"
add("j14_cogroup", _J14)(lambda s, d: udfs.cogroup_merge(_docs(s, d).postings("the"), _docs(s, d).type_list("insult")))
add("j5_shuffle_hash", _J14)(
    lambda s, d: _docs(s, d).postings("the").join(_docs(s, d).type_list("insult").hint("shuffle_hash"), "doc").where("pos < epos AND epos - pos <= 19").groupBy("entity").agg(F.count("*").alias("score")))
add("a1_salted_fold", f"{T}, hit AS ({ref.match_sql(Q)}) SELECT entity, CAST(sum(mscore) AS BIGINT) AS score FROM hit GROUP BY entity")(lambda s, d: relational.salted_fold(plans.dk_local(_docs(s, d), Q), "entity", F.sum("mscore")))
add("a4_distinct", f"{T} SELECT etype, count(DISTINCT entity) AS entities, count(DISTINCT doc) AS docs FROM men GROUP BY etype")(
    lambda s, d: _docs(s, d).type_postings().groupBy("etype").agg(F.countDistinct("entity").alias("entities"), F.countDistinct("doc").alias("docs")))
_LEN = lambda: [F.count("*").alias("n"), F.sum("n_chars").alias("chars")]
add("a5_rollup", "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, grouping_id(lang, source) AS gid FROM documents GROUP BY ROLLUP (lang, source)")(lambda s, d: relational.grouping(load(s, d, "documents"), "rollup", ["lang", "source"], _LEN()))
add("a5_cube", "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, grouping_id(lang, source) AS gid FROM documents GROUP BY CUBE (lang, source)")(lambda s, d: relational.grouping(load(s, d, "documents"), "cube", ["lang", "source"], _LEN()))
add("a7_statistics", "SELECT lang, round(median(n_chars), 6) AS med, round(stddev_samp(n_chars), 4) AS sd, round(avg(n_chars), 6) AS mean FROM documents GROUP BY lang")(
    lambda s, d: load(s, d, "documents").groupBy("lang").agg(F.round(F.percentile("n_chars", F.lit(0.5)), 6).alias("med"), F.round(F.stddev_samp("n_chars"), 4).alias("sd"), F.round(F.avg("n_chars"), 6).alias("mean")))
add("a8_conditional", "SELECT event_type, count(*) FILTER (value > 50) AS high, arg_max(event_id, (ts, event_id)) AS latest FROM events GROUP BY event_type")(
    lambda s, d: load(s, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.max_by("event_id", F.struct("ts", "event_id")).alias("latest")))
_W = lambda: Window.partitionBy("o_orderpriority").orderBy("o_orderdate", "o_orderkey")
add("w1_ranks", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey)")(
    lambda s, d: load(s, d, "orders").select("o_orderkey", *(f.over(_W()).cast("bigint").alias(a) for f, a in ((F.row_number(), "rn"), (F.rank(), "rk"), (F.dense_rank(), "dr"), (F.ntile(4), "nt")))))
add("w2_lead_lag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(
    lambda s, d: load(s, d, "events").select("event_id", F.lag("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("before"), F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("after")))
add("w4_sliding_rows", f"{T} SELECT doc, pos, count(*) OVER (PARTITION BY doc ORDER BY pos ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING) AS near FROM men WHERE etype = 'suffixadv'")(
    lambda s, d: _docs(s, d).type_postings().where("etype = 'suffixadv'").select("doc", "pos", F.count("*").over(Window.partitionBy("doc").orderBy("pos").rowsBetween(-3, 3)).alias("near")))
add("w5_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda s, d: load(s, d, "events").withColumn("sec", F.col("ts").cast("timestamp").cast("double")).select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("sec").rangeBetween(-86400, 0)).alias("n")))
add("w6_values", "SELECT o_orderkey, first_value(o_orderkey) OVER w AS f, nth_value(o_orderkey, 2) OVER w AS second, max(o_orderkey) OVER w AS top FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")(
    lambda s, d: load(s, d, "orders").select("o_orderkey", *(f.over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)).alias(a) for f, a in ((F.first("o_orderkey"), "f"), (F.nth_value("o_orderkey", 2), "second"), (F.max("o_orderkey"), "top")))))
add("t3_top_per_group", "SELECT l_orderkey, l_partkey FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, l_partkey, l_suppkey) AS r FROM lineitem) WHERE r <= 2")(
    lambda s, d: relational.top_k(load(s, d, "lineitem"), [F.desc("l_extendedprice"), "l_partkey", "l_suppkey"], 2, ["l_orderkey"]).select("l_orderkey", "l_partkey"))
add("t5_page", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10 OFFSET 20")(lambda s, d: load(s, d, "documents").select("doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").offset(20).limit(10))
add("t2_sorted_within", "SELECT doc, count(*) AS n FROM (SELECT doc_id AS doc FROM documents) GROUP BY doc")(lambda s, d: load(s, d, "documents").select(F.col("doc_id").alias("doc")).sortWithinPartitions("doc").groupBy("doc").agg(F.count("*").alias("n")))
add("u2_intersect", f"WITH {ref.TOK} SELECT doc FROM tok WHERE term = 'of' INTERSECT SELECT doc FROM tok WHERE term = 'with'")(lambda s, d: _docs(s, d).postings("of").select("doc").intersect(_docs(s, d).postings("with").select("doc")))
add("u3_except", f"WITH {ref.TOK} SELECT doc FROM tok WHERE term = 'of' EXCEPT SELECT doc FROM tok WHERE term = 'with'")(lambda s, d: _docs(s, d).postings("of").select("doc").exceptAll(_docs(s, d).postings("with").select("doc")).distinct().join(_docs(s, d).postings("with").select("doc").distinct(), "doc", "left_anti"))


@add("u4_partition", "SELECT 'doc' AS parted, true AS whole UNION ALL SELECT 'entity', true")
def _whole(s, d):
    lists = _lists(s, d).type_postings().select("etype", "doc", "pos", "entity")
    nodes = {"doc": index.doc_node(F.col("doc"), 3), "entity": index.entity_node(F.col("entity"), 3)}
    rows = [(by, relational.is_partition([lists.where(node == i) for i in range(3)], lists)) for by, node in nodes.items()]
    return s.createDataFrame(rows, "parted string, whole boolean")




# --- functions by family ---------------------------------------------------------------------------
_c = F.col
add("fn_string", "SELECT n_nationkey, lower(n_name) AS l, substr(n_name, 1, 3) AS s, length(n_name) AS n, replace(n_name, 'A', '*') AS r, levenshtein(n_name, 'CHINA') AS d, instr(n_name, 'AN') AS i, translate(n_name, 'AEI', 'aei') AS t FROM nation")(
    lambda s, d: load(s, d, "nation").select("n_nationkey", F.lower("n_name").alias("l"), F.substring("n_name", 1, 3).alias("s"), F.length("n_name").cast("bigint").alias("n"), F.replace("n_name", F.lit("A"), F.lit("*")).alias("r"), F.levenshtein("n_name", F.lit("CHINA")).cast("bigint").alias("d"), F.instr("n_name", "AN").cast("bigint").alias("i"), F.translate("n_name", "AEI", "aei").alias("t")))
add("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")(
    lambda s, d: load(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("bigint").alias("y"), F.month("o_orderdate").cast("bigint").alias("m"), F.datediff(_c("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), F.date_format(F.trunc(_c("o_orderdate").cast("date"), "month"), "yyyy-MM-dd").alias("month")))
add("fn_math", "SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, round(ln(1 + p_size), 6) AS l, round(sqrt(p_size), 6) AS q, p_partkey % 7 AS m, greatest(p_size, 10) AS g, least(p_size, 10) AS s FROM part")(
    lambda s, d: load(s, d, "part").select("p_partkey", F.floor("p_retailprice").alias("f"), F.round(F.log1p("p_size"), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("q"), F.pmod("p_partkey", F.lit(7)).alias("m"), F.greatest("p_size", F.lit(10)).alias("g"), F.least("p_size", F.lit(10)).alias("s")))
add("fn_array", "SELECT p_partkey, len(w) AS n, array_to_string(list_transform(w, lambda x: upper(x)), ' ') AS u, list_contains(w, 'red') AS has, len(list_filter(w, lambda x: len(x) > 4)) AS long, array_to_string(list_sort(list_distinct(w)), ' ') AS sorted FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)")(
    lambda s, d: load(s, d, "part").select("p_partkey", F.split("p_name", " ").alias("w")).select("p_partkey", F.size("w").cast("bigint").alias("n"), F.array_join(F.transform("w", lambda x: F.upper(x)), " ").alias("u"), F.array_contains("w", "red").alias("has"), F.size(F.filter("w", lambda x: F.length(x) > 4)).cast("bigint").alias("long"), F.array_join(F.array_sort(F.array_distinct("w")), " ").alias("sorted")))
add("fn_map", "SELECT source, count(DISTINCT lang) AS keys, string_agg(DISTINCT lang, ',' ORDER BY lang) AS names FROM documents GROUP BY source")(
    lambda s, d: load(s, d, "documents").groupBy("source", "lang").count().groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "count"))).alias("m")).select("source", F.size("m").cast("bigint").alias("keys"), F.array_join(F.array_sort(F.map_keys(F.transform_values("m", lambda k, v: v + 1))), ",").alias("names")))
add("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(
    lambda s, d: load(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
add("fn_url", "SELECT page_id, split_part(url, '://', 1) AS protocol FROM pages")(lambda s, d: load(s, d, "pages").select("page_id", F.expr("parse_url(url, 'PROTOCOL')").alias("protocol")))
add("fn_hash", "SELECT n_nationkey, md5(n_name) AS m, sha256(n_name) AS s FROM nation")(lambda s, d: load(s, d, "nation").select("n_nationkey", F.md5("n_name").alias("m"), F.sha2("n_name", 256).alias("s")))
add("fn_vector", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 3) AS norm2 FROM embeddings")(
    lambda s, d: load(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.zip_with("embedding", "embedding", lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda a, x: a + x), 3).alias("norm2")))
add("fn_struct_null", "SELECT e.event_id, coalesce(nullif(e.event_type, 'view'), 'seen') AS kind, CASE WHEN value > 50 THEN 'high' ELSE 'low' END AS level FROM events e")(
    lambda s, d: load(s, d, "events").select(F.struct("event_id", "event_type", "value").alias("x")).select("x.event_id", F.coalesce(F.nullif(_c("x.event_type"), F.lit("view")), F.lit("seen")).alias("kind"), F.when(_c("x.value") > 50, "high").otherwise("low").alias("level")))

# --- user functions and SQL ------------------------------------------------------------------------
add("v1_udtf", "SELECT benchmark.item_id, len(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS n FROM benchmark")(
    lambda s, d: (udfs.register_udtfs(s), load(s, d, "benchmark").createOrReplaceTempView("ctxseek_items"), s.sql("SELECT item_id, count(*) AS n FROM ctxseek_items, LATERAL tokenise(text) GROUP BY item_id"))[-1])


@add("v2_pandas_score", f"{T} SELECT e.entity, e.doc, e.pos AS epos, round(avg(exp(-abs(e.pos - t.pos) / 10.0)), 6) AS score FROM men e JOIN tok t ON t.doc = e.doc AND t.term = 'the' AND t.pos BETWEEN e.pos - 19 AND e.pos + 19 WHERE e.etype = 'insult' GROUP BY 1, 2, 3")
def _pandas_score(s, d):
    ctx = _docs(s, d)
    packed = index.build_context_packed(index.build_context_postings(ctx.store, ["insult"], 19)).where("term = 'the'")
    return packed.select("entity", "doc", "epos", udfs.gap_score()(F.col("positions"), F.col("epos")).alias("score"))


add("v3_pandas_fold", f"{T}, hit AS ({ref.match_sql(QI.using(local='proximity'))}), r AS (SELECT entity, mscore, row_number() OVER (PARTITION BY entity ORDER BY mscore) AS i, count(*) OVER (PARTITION BY entity) AS n FROM hit) SELECT entity, round(avg(mscore), 6) AS score FROM r WHERE i > CAST(floor(n * 0.1) AS BIGINT) AND i <= n - CAST(floor(n * 0.1) AS BIGINT) GROUP BY entity")(lambda s, d: plans.dk_local(_docs(s, d), QI.using(local="proximity")).groupBy("entity").agg(udfs.trimmed_mean()(F.col("mscore").cast("double")).alias("score")))
add("v4_document_loop", f"{T}, hit AS ({ref.match_sql(QI)}) SELECT entity, count(*) AS score FROM hit GROUP BY entity")(lambda s, d: udfs.matcher_pandas(_docs(s, d).store, QI.terms, QI.etype, QI.pattern))
add("v5_search_language", ref.answers_sql(Q.using(unit="occurrence"), k=5))(lambda s, d: sqlfront.search_sql(_docs(s, d), "SEARCH ow20(of the #suffixnoun) FOLD sum BY occurrence USING document_keyed TOP 5"))


@add("v6_plain_sql", f"{T}, hit AS ({ref.match_sql(QI)}) SELECT entity, count(*) AS score FROM hit GROUP BY entity")
def _plain_sql(s, d):
    sqlfront.register_views(_docs(s, d), "ctxseek_")
    return s.sql("""SELECT e.entity, count(*) AS score FROM ctxseek_type_postings e JOIN ctxseek_term_postings a ON a.doc = e.doc JOIN ctxseek_term_postings b ON b.doc = e.doc
        WHERE e.etype = 'insult' AND a.term = 'of' AND b.term = 'the' AND a.pos < b.pos AND b.pos < e.pos AND e.pos - a.pos <= 19 GROUP BY e.entity""")


# --- further members of the families ----------------------------------------------------------------
add("h_claims_index", "SELECT * FROM (VALUES ('h4', true), ('h8', true)) AS t(claim, holds)")(lambda s, d: evaluate.index_claims(_docs(s, d)))
add("h9_top_k_ships_less", f"""{T}, {_HIT}, g AS (SELECT entity, {_NODE} AS node, sum(mscore) AS score FROM hit GROUP BY entity), r AS (SELECT entity, row_number() OVER (PARTITION BY node ORDER BY score DESC, entity) AS r FROM g)
SELECT (SELECT CAST(sum(len(entity) + 8) AS BIGINT) FROM r WHERE r <= 1) AS of_one, (SELECT CAST(sum(len(entity) + 8) AS BIGINT) FROM r) AS of_all, true AS holds""")(
    lambda s, d: _top_k_claim(_ctx(s, d)))
add("i10_stored_bytes")(lambda s, d: s.createDataFrame([(k, v) for k, v in metrics.index_bytes(_lists(s, d)).items()], "list string, bytes bigint"))


def _top_k_claim(ctx):
    total = lambda k, name: metrics.shipped(ctx, QI, k).where("plan = 'entity_keyed'").agg(F.sum("bytes").alias(name))
    return total(1, "of_one").crossJoin(total(None, "of_all")).withColumn("holds", F.col("of_one") <= F.col("of_all"))  # single rows


# the five queries for one rare type that have the most answers
_FIVE = f"{T}, {_W1A}, {_curves('SELECT qid FROM hit GROUP BY qid ORDER BY count(*) DESC, qid LIMIT 5')}"
add("e1_topk_curves", f"{_FIVE} SELECT qid, kind, cut, overlap FROM curve")(lambda s, d: evaluate.topk_curves(_lists(s, d), _asked(s, d, "1a")))
add("e2_convergence_points", f"{_FIVE} {_POINTS.format(keys='qid, kind')}")(
    lambda s, d: evaluate.convergence_point(evaluate.topk_curves(_lists(s, d), _asked(s, d, "1a")), ("qid", "kind")))


@add("m2_page_scan_percent", ref.answers_sql(Q, extra="e.doc IN (SELECT doc FROM (SELECT doc, row_number() OVER (ORDER BY score DESC, doc) AS r, count(*) OVER () AS n FROM (SELECT doc, count(*) AS score FROM tok WHERE term IN ('of', 'the') GROUP BY doc HAVING count(DISTINCT term) = 2)) WHERE r <= ceil(n * 40 / 100))"))
def _percent(s, d):
    ctx = _docs(s, d)
    return plans.search(ctx, Q, "page_scan", docs=ranking.best_pages(ctx, Q.terms, top_percent=40))


@add("m5_cached", ref.answers_sql(Q))
def _cached(s, d):
    return plans.search(_docs(s, d).cache(Q.terms, (Q.etype,)), Q, "document_keyed")


@add("u1_union_of_nodes", f"{T}, hit AS ({ref.match_sql(Q)}) SELECT entity, count(*) AS score FROM hit GROUP BY entity")
def _nodes(s, d):
    found = plans.dk_local(_docs(s, d), Q).withColumn("node", index.entity_node(F.col("entity"), 3))
    return relational.union_all([found.where(F.col("node") == i).groupBy("entity").agg(F.count("*").alias("score")) for i in range(3)])


add("u3_except_all", f"WITH {ref.TOK} SELECT doc FROM tok WHERE term = 'of' EXCEPT ALL SELECT doc FROM tok WHERE term = 'with'")(lambda s, d: _docs(s, d).postings("of").select("doc").exceptAll(_docs(s, d).postings("with").select("doc")))
add("u3_intersect_all", f"WITH {ref.TOK} SELECT doc FROM tok WHERE term = 'of' INTERSECT ALL SELECT doc FROM tok WHERE term = 'with'")(lambda s, d: _docs(s, d).postings("of").select("doc").intersectAll(_docs(s, d).postings("with").select("doc")))
add("j12_full_outer", f"WITH {ref.TOK}, a AS (SELECT doc, count(*) AS n FROM tok WHERE term = 'from' GROUP BY doc), b AS (SELECT doc, count(*) AS m FROM tok WHERE term = 'by' GROUP BY doc) SELECT coalesce(a.doc, b.doc) AS doc, n, m FROM a FULL JOIN b ON a.doc = b.doc")(
    lambda s, d: _docs(s, d).postings("from").groupBy("doc").agg(F.count("*").alias("n")).join(_docs(s, d).postings("by").groupBy("doc").agg(F.count("*").alias("m")), "doc", "full"))
add("f8_sample")(lambda s, d: load(s, d, "orders").sample(0.1, seed=7).select("o_orderkey"))
add("fn_array_more", "SELECT p_partkey, list_contains(w, 'red') OR list_contains(w, 'blue') AS any_colour, list_position(w, 'widget') AS at, array_to_string(list_slice(w, 1, 2), '+') AS first_two, len(list_intersect(w, ['red', 'widget'])) > 0 AS overlaps, CAST(list_sum(list_transform(w, lambda x: len(x))) AS BIGINT) AS letters FROM (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part)")(
    lambda s, d: load(s, d, "part").select("p_partkey", F.split("p_name", " ").alias("w")).select("p_partkey", F.exists("w", lambda x: x.isin("red", "blue")).alias("any_colour"), F.nullif(F.array_position("w", "widget").cast("int"), F.lit(0)).alias("at"), F.array_join(F.slice("w", 1, 2), "+").alias("first_two"), F.arrays_overlap("w", F.array(F.lit("red"), F.lit("widget"))).alias("overlaps"), F.aggregate("w", F.lit(0).cast("bigint"), lambda a, x: a + F.length(x)).alias("letters")))
add("fn_date_more", "SELECT o_orderkey, strftime(CAST(o_orderdate AS DATE) + INTERVAL 3 MONTH, '%Y-%m-%d') AS later, CAST(epoch(o_orderdate) AS BIGINT) AS sec, dayofweek(o_orderdate) + 1 AS dow, quarter(o_orderdate) AS q FROM orders")(
    lambda s, d: load(s, d, "orders").select("o_orderkey", F.date_format(F.add_months(_c("o_orderdate").cast("date"), 3), "yyyy-MM-dd").alias("later"), F.unix_timestamp(_c("o_orderdate").cast("timestamp")).alias("sec"), F.dayofweek("o_orderdate").cast("bigint").alias("dow"), F.quarter("o_orderdate").cast("bigint").alias("q")))
add("fn_json_more", "SELECT event_id, '{\"id\":' || event_id || ',\"k\":' || json_extract_string(props, '$.k') || '}' AS j FROM events")(
    lambda s, d: load(s, d, "events").select("event_id", F.to_json(F.struct(_c("event_id").alias("id"), F.get_json_object("props", "$.k").cast("bigint").alias("k"))).alias("j")))
add("fn_convert", "SELECT doc_id, TRY_CAST(substr(source, 4) AS BIGINT) AS n, TRY_CAST(lang AS BIGINT) AS none, CAST(n_chars AS VARCHAR) AS s FROM documents")(
    lambda s, d: load(s, d, "documents").select("doc_id", F.substring("source", 4, 9).try_cast("bigint").alias("n"), _c("lang").try_cast("bigint").alias("none"), _c("n_chars").cast("string").alias("s")))
add("fn_string_more", "SELECT p_partkey, regexp_extract(p_name, '^([a-z]+)', 1) AS first, regexp_replace(p_name, '[aeiou]', '_', 'g') AS v, concat_ws('|', p_brand, p_type) AS j, trim('  ' || p_name || ' ') AS t, list_sort(regexp_extract_all(p_name, '[a-z]+'))[1] AS least FROM part")(
    lambda s, d: load(s, d, "part").select("p_partkey", F.regexp_extract("p_name", "^([a-z]+)", 1).alias("first"), F.regexp_replace("p_name", "[aeiou]", "_").alias("v"), F.concat_ws("|", "p_brand", "p_type").alias("j"), F.trim(F.concat(F.lit("  "), _c("p_name"), F.lit(" "))).alias("t"), F.get(F.array_sort(F.regexp_extract_all("p_name", F.lit("[a-z]+"), F.lit(0))), 0).alias("least")))

# --- streaming -------------------------------------------------------------------------------------
def _stream(s, d, table):
    return streams.table_stream(s, d, table, load(s, d, table).schema)


def _written(s, df, mode):
    """A stream's result, written to the shared folder and read again."""
    run = streams.run_complete if mode == "complete" else streams.run_available
    return run(df, scratch(s, "stream"), scratch(s, "stream-state"))


add("z1_stream_index", f"{T} SELECT etype, doc, pos, entity, conf FROM men")(lambda s, d: _written(s, streams.index_stream(_stream(s, d, "documents"))["types"], "append"))
add("z1_stream_terms", f"WITH {ref.TOK} SELECT term, doc, pos FROM tok")(lambda s, d: _written(s, streams.index_stream(_stream(s, d, "documents"))["terms"], "append"))
add("z1_stream_contexts", f"{T}, c AS ({ref.context_sql(100)}) SELECT etype, count(*) AS n, count(DISTINCT term) AS terms, CAST(sum(pos) AS BIGINT) AS total FROM c GROUP BY etype")(
    lambda s, d: _written(s, streams.list_totals(streams.index_stream(_stream(s, d, "documents"))["contexts"]), "complete").groupBy("etype").agg(F.sum("n").alias("n"), F.count("*").alias("terms"), F.sum("total").alias("total")))
add("z2_standing", f"{T} SELECT entity, count(*) AS n FROM men WHERE etype = 'suffixnoun' GROUP BY entity")(lambda s, d: _written(s, streams.standing_counts(_stream(s, d, "documents"), "suffixnoun"), "complete"))
add("z3_tumbling", "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")(
    lambda s, d: _written(s, streams.event_windows(_stream(s, d, "events")), "complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n"))
_STAMP = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)
add("z3_sliding", "SELECT strftime(time_bucket(INTERVAL 12 HOUR, ts) - to_hours(12 * i), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events, range(2) t(i) GROUP BY 1, 2")(
    lambda s, d: _written(s, streams.event_windows(_stream(s, d, "events"), "sliding"), "complete").select(_STAMP("start"), "event_type", "n"))
add("z3_session", """WITH a AS (SELECT event_type, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts, event_id)),
b AS (SELECT event_type, ts, sum(new) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM a) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM b GROUP BY event_type, g""")(
    lambda s, d: _written(s, streams.event_windows(_stream(s, d, "events"), "session"), "complete").select(_STAMP("start"), "event_type", "n"))
add("z4_watermark", "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2, time_bucket(INTERVAL 1 DAY, ts) HAVING time_bucket(INTERVAL 1 DAY, ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")(
    lambda s, d: _written(s, streams.event_windows(_stream(s, d, "events")), "append").select(_STAMP("start"), "event_type", "n"))
add("z5_stream_static", "SELECT e.user_id, c.c_mktsegment, count(*) AS n FROM events e JOIN customer c ON c.c_custkey = e.user_id GROUP BY 1, 2")(
    lambda s, d: _written(s, streams.enrich(_stream(s, d, "events"), load(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id").groupBy("user_id", "c_mktsegment").agg(F.count("*").alias("n")), "complete"))
add("z5_stream_stream", "SELECT a.user_id, a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'error' AND b.event_type = 'click' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")(
    lambda s, d: _written(s, streams.interval_pairs(_stream(s, d, "events").where("event_type = 'error'"), _stream(s, d, "events").where("event_type = 'click'")), "append"))
add("z6_dedup", "SELECT DISTINCT event_id, event_type FROM events")(lambda s, d: _written(s, streams.dedup_stream(_stream(s, d, "events")), "append").select("event_id", "event_type"))
add("z7_stream_match", f"WITH {ref.EVENTS}, hit AS ({ref.match_sql(QE)}) SELECT doc AS user_id, entity, count(*) AS n FROM hit GROUP BY 1, 2")(
    lambda s, d: _written(s, streams.stream_match(_stream(s, d, "events"), QE.terms), "append"))


@add("z8_upsert", f"{T} SELECT entity, CAST(count(*) AS BIGINT) AS n FROM men WHERE etype = 'insult' GROUP BY entity")
def _upsert(s, d):
    path = scratch(s, "answers")
    found = streams.index_stream(_stream(s, d, "documents"))["types"].where("etype = 'insult'").select("entity", F.lit(1).cast("bigint").alias("n"))
    w = found.writeStream.foreachBatch(lambda batch, i: streams.upsert_answers(batch, i, path)).option("checkpointLocation", scratch(s, "upsert")).trigger(availableNow=True)
    w.start().awaitTermination()
    return streams.read_answers(s, path, found.schema)
