"""Every registered query of the search engine, with the SQL that it is held against."""

from __future__ import annotations

import uuid

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek import evaluate, metrics, workloads
from ctxseek import reference_sql as ref
from ctxseek.functions import scoring
from ctxseek.functions.pattern import Pattern, Query, parse_query
from ctxseek.operators import extract, index, ranking, relational
from ctxseek.plans import aggjoin, batch, mixed
from ctxseek.plans import search as plans
from ctxseek.plans.engine import Engine, documents_engine, stored_documents
from ctxseek.sources import corpus, tables
from ctxseek.sources.corpus import load

QUERIES: dict[str, Callable] = {}
SQL: dict[str, str] = {}
#: The query of most examples: things in -tion and the like after "of the", within 20 words, in order.
Q = parse_query("ow20(of the #suffixnoun)")
RARE = ("email", "phone", "card", "ipaddr", "secret", "insult")


def add(name: str, sql: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if sql is not None:
            SQL[name] = sql
        return fn

    return keep


def _docs(spark, sf_dir) -> Engine:
    return documents_engine(spark, sf_dir)


#: Types with context lists in the stored engine, and those whose lists are made from the stored documents when asked for, since they
#: take some seven times the documents' bytes; with their half-window.
LISTED = {"phone": 100, "email": 100, "card": 100, "insult": 100}
DERIVED = {"suffixnoun": 100}


def _lists(spark, sf_dir) -> Engine:
    """The stored lists, written once in a session."""
    return stored_documents(spark, sf_dir, LISTED, derived=DERIVED)


def _pages(spark, sf_dir) -> Engine:
    return Engine(extract.with_mentions(corpus.from_pages(spark, sf_dir)), contexts={"suffixnoun": 100})


def _turns(spark, sf_dir) -> Engine:
    return Engine(extract.with_mentions(corpus.from_conversations(spark, sf_dir)), contexts={"suffixnoun": 100})


def _events(spark, sf_dir) -> Engine:
    return Engine(corpus.from_events(spark, sf_dir), contexts={"k": 100})


def _basket(spark, sf_dir) -> Engine:
    return Engine(tokens=corpus.basket_lists(spark, sf_dir)[0], mentions=corpus.basket_lists(spark, sf_dir)[1])


def _drop_id(df: DataFrame) -> DataFrame:
    return df.select("etype", "doc", "pos", "entity", "conf")


# --- corpus and extraction -------------------------------------------------------------------------
T = ref.base()
add("x1_tokens", f"WITH {ref.TOK} SELECT doc, pos, term FROM tok")(lambda s, d: corpus.tokens_of(corpus.from_documents(s, d)))
add("x1_tokens_pages", f"""WITH tok AS (SELECT doc, unnest(l) AS term FROM (SELECT page_id AS doc, regexp_extract_all(lower(regexp_replace(html, '{corpus.MARKUP}', ' ', 'g')), '{corpus.TOKEN}') AS l FROM pages))
SELECT doc, count(*) AS n, count(DISTINCT term) AS terms FROM tok GROUP BY doc""")(
    lambda s, d: corpus.tokens_of(corpus.from_pages(s, d)).groupBy("doc").agg(F.count("*").alias("n"), F.countDistinct("term").alias("terms")))
add("x1_tokens_turns", f"""WITH tok AS (SELECT doc, unnest(l) AS term, CAST(unnest(range(len(l))) AS INTEGER) AS pos FROM (SELECT conv_id * 1000 + turn AS doc, regexp_extract_all(lower(text), '{corpus.TOKEN}') AS l FROM conversations)) SELECT doc, pos, term FROM tok""")(
    lambda s, d: corpus.tokens_of(corpus.from_conversations(s, d)))
add("x1_conversations_whole", f"""WITH j AS (SELECT conv_id AS doc, string_agg(coalesce(text, ''), chr(10) ORDER BY turn, role, text) AS t FROM conversations GROUP BY conv_id)
SELECT doc, CAST(len(regexp_extract_all(lower(t), '{corpus.TOKEN}')) AS INTEGER) AS n FROM j""")(
    lambda s, d: corpus.from_conversations(s, d, whole=True).select("doc", F.size("tokens").alias("n")))
add("x1_tokens_events", f"WITH {ref.EVENTS} SELECT doc, pos, term FROM tok")(lambda s, d: corpus.tokens_of(corpus.from_events(s, d)))
add("x1_tokens_baskets", f"WITH {ref.BASKET} SELECT doc, pos, term FROM tok")(lambda s, d: corpus.basket_lists(s, d)[0])
add("x2_doc_store", f"{T} SELECT d.doc_id AS doc, (SELECT CAST(count(*) AS INTEGER) FROM tok t WHERE t.doc = d.doc_id) AS n_tokens, (SELECT CAST(count(*) AS INTEGER) FROM men m WHERE m.doc = d.doc_id) AS n_mentions FROM documents d")(
    lambda s, d: _docs(s, d).store.select("doc", F.size("tokens").alias("n_tokens"), F.size("mentions").alias("n_mentions")))
add("x3_rules", f"{T} SELECT etype, doc, pos, entity, conf FROM men WHERE etype <> 'insult'")(lambda s, d: extract.extract_rules(corpus.tokens_of(corpus.from_documents(s, d))))


@add("x4_dictionary", f"{T} SELECT etype, doc, pos, entity, conf FROM men WHERE etype = 'insult'")
def _dictionary(s, d):
    rows = ", ".join(f"('insult', '{w}', '{w}')" for w in extract.INSULTS)
    return extract.extract_dictionary(corpus.tokens_of(corpus.from_documents(s, d)), s.sql(f"SELECT * FROM VALUES {rows} AS t(etype, term, entity)"))


_ARR = "arr AS (SELECT doc, list(term ORDER BY pos) AS l FROM tok GROUP BY doc)"
_LICENSES = " UNION ALL ".join(f"SELECT '{k}' AS entity, string_split('{v}', ' ') AS w" for k, v in extract.LICENSES.items())
add("x5_phrases_license", f"WITH {ref.TOK}, {_ARR}, p AS ({_LICENSES}) SELECT 'license' AS etype, t.doc, t.pos, p.entity, CAST(1.0 AS DOUBLE) AS conf FROM p JOIN tok t ON t.term = p.w[1] JOIN arr a ON a.doc = t.doc WHERE list_slice(a.l, t.pos + 1, t.pos + len(p.w)) = p.w")(
    lambda s, d: extract.extract_phrases(corpus.from_documents(s, d), extract.license_phrases(s)))
add("x5_phrases_passage", f"WITH {ref.TOK}, {_ARR}, p AS (SELECT CAST(item_id AS VARCHAR) AS entity, regexp_extract_all(lower(text), '{corpus.TOKEN}') AS w FROM benchmark) SELECT 'passage' AS etype, t.doc, t.pos, p.entity, CAST(1.0 AS DOUBLE) AS conf FROM p JOIN tok t ON t.term = p.w[1] JOIN arr a ON a.doc = t.doc WHERE list_slice(a.l, t.pos + 1, t.pos + len(p.w)) = p.w")(
    lambda s, d: extract.extract_phrases(corpus.from_documents(s, d), extract.passage_phrases(load(s, d, "benchmark"))))
add("x6_trigram_counts", f"""WITH {ref.TOK}, w AS (SELECT lang AS label, '^' || term || '$' AS p FROM tok JOIN documents ON doc_id = doc WHERE regexp_full_match(term, '\\p{{L}}+')),
g AS (SELECT label, substr(p, CAST(i AS BIGINT), 3) AS gram FROM (SELECT label, p, unnest(range(1, len(p) - 1)) AS i FROM w)) SELECT label, gram, count(*) AS n FROM g GROUP BY label, gram""")(
    lambda s, d: extract.trigram_counts(corpus.from_documents(s, d)))
add("x6_straywords", f"""WITH {ref.TOK}, w AS (SELECT lang AS label, '^' || term || '$' AS p FROM tok JOIN documents ON doc_id = doc WHERE regexp_full_match(term, '\\p{{L}}+')),
g AS (SELECT label, gram, count(*) AS n FROM (SELECT label, substr(p, CAST(i AS BIGINT), 3) AS gram FROM (SELECT label, p, unnest(range(1, len(p) - 1)) AS i FROM w)) GROUP BY label, gram),
t AS (SELECT label, sum(n) AS total FROM g GROUP BY label), v AS (SELECT DISTINCT term FROM tok WHERE regexp_full_match(term, '\\p{{L}}{{4,}}')),
x AS (SELECT term, substr('^' || term || '$', CAST(i AS BIGINT), 3) AS gram FROM (SELECT term, unnest(range(1, len(term) + 1)) AS i FROM v)),
sc AS (SELECT term, t.label, round(sum(ln((coalesce(n, 0) + 1) / (total + 20000))), 6) AS score FROM x CROSS JOIN t LEFT JOIN g ON g.label = t.label AND g.gram = x.gram GROUP BY term, t.label),
b AS (SELECT term, arg_max(label, (score, label)) AS best, max(score) AS most FROM sc GROUP BY term), c AS (SELECT term, round(1 / sum(exp(score - most)), 6) AS conf FROM sc JOIN b USING (term) GROUP BY term)
SELECT 'strayword' AS etype, tok.doc, tok.pos, tok.term AS entity, conf FROM tok JOIN documents ON doc_id = doc JOIN b USING (term) JOIN c USING (term) JOIN sc ON sc.term = tok.term AND sc.label = lang WHERE best <> lang AND most - score >= 6.0""")(lambda s, d: extract.extract_classifier(corpus.from_documents(s, d)))
add("x7_mentions", f"{T} SELECT etype, doc, pos, entity, conf FROM men")(lambda s, d: _drop_id(extract.build_mentions(index.build_type_postings(_docs(s, d).store))))
add("x8_type_stats", f"""{T}, per AS (SELECT etype, entity, count(*) AS n FROM men GROUP BY etype, entity)
SELECT etype, CAST(sum(n) AS BIGINT) AS n, (SELECT count(DISTINCT doc) FROM men m WHERE m.etype = per.etype) AS docs, count(*) AS instances, round(max(n) / sum(n), 6) AS top_share FROM per GROUP BY etype""")(
    lambda s, d: extract.type_stats(_docs(s, d).type_postings()))
add("x9_dedup_exact", "SELECT min(doc_id) AS doc_id FROM documents GROUP BY coalesce(text, '')")(lambda s, d: extract.dedup_exact(load(s, d, "documents")).select("doc_id"))

# --- lists -----------------------------------------------------------------------------------------
add("i1_term_postings", f"WITH {ref.TOK} SELECT term, count(*) AS n, count(DISTINCT doc) AS docs, min(pos) AS first, max(pos) AS last FROM tok GROUP BY term")(
    lambda s, d: _docs(s, d).term_postings().groupBy("term").agg(F.count("*").alias("n"), F.countDistinct("doc").alias("docs"), F.min("pos").alias("first"), F.max("pos").alias("last")))
add("i2_term_packed", f"WITH {ref.TOK} SELECT term, doc, string_agg(CAST(pos AS VARCHAR), ',' ORDER BY pos) AS positions FROM tok GROUP BY term, doc")(
    lambda s, d: index.build_term_packed(corpus.from_documents(s, d)).select("term", "doc", F.array_join(F.transform("positions", lambda p: p.cast("string")), ",").alias("positions")))
add("i3_type_postings", f"{T} SELECT etype, doc, pos, entity, conf FROM men")(lambda s, d: index.build_type_postings(_docs(s, d).store))
add("i4_context_postings", f"{T} {ref.context_sql(100, RARE)}")(
    lambda s, d: index.build_context_postings(_docs(s, d).store, list(RARE)).select("etype", "term", "doc", "epos", "entity", "pos"))
add("i4_context_totals", f"{T}, c AS ({ref.context_sql(20)}) SELECT etype, count(*) AS n, count(DISTINCT term) AS terms FROM c GROUP BY etype")(
    lambda s, d: index.build_context_postings(_docs(s, d).store, None, 20).groupBy("etype").agg(F.count("*").alias("n"), F.countDistinct("term").alias("terms")))
add("i5_context_packed", f"{T}, c AS ({ref.context_sql(100, RARE)}) SELECT etype, term, doc, epos, entity, string_agg(CAST(pos AS VARCHAR), ',' ORDER BY pos) AS positions FROM c GROUP BY etype, term, doc, epos, entity")(
    lambda s, d: index.build_context_packed(index.build_context_postings(_docs(s, d).store, list(RARE))).select("etype", "term", "doc", "epos", "entity", F.array_join(F.transform("positions", lambda p: p.cast("string")), ",").alias("positions")))
add("i6_doc_partition", f"WITH {ref.TOK} SELECT doc % 15 AS node, count(*) AS n FROM tok GROUP BY 1")(lambda s, d: index.sublist_layout(_docs(s, d).term_postings(), 15))
add("i7_entity_partition", f"{T}, c AS ({ref.context_sql(100, RARE)}) SELECT {ref.node_sql('entity', 15)} AS node, count(*) AS n FROM c GROUP BY 1")(
    lambda s, d: index.sublist_layout(index.build_context_postings(_docs(s, d).store, list(RARE)), 15, "entity"))
add("i4_context_terms", f"{T}, c AS ({ref.context_sql(100)}) SELECT etype, term, count(*) AS n FROM c GROUP BY etype, term")(
    lambda s, d: index.build_context_postings(_docs(s, d).store).groupBy("etype", "term").agg(F.count("*").alias("n")))
add("i5_context_packed_all", f"{T}, c AS ({ref.context_sql(100)}), g AS (SELECT etype, count(*) AS n, sum(pos) AS p FROM c GROUP BY etype, term, doc, epos, entity) SELECT etype, count(*) AS postings, CAST(sum(n) AS BIGINT) AS positions, CAST(sum(p) AS BIGINT) AS total FROM g GROUP BY etype")(
    lambda s, d: index.build_context_packed(index.build_context_postings(_docs(s, d).store)).groupBy("etype").agg(
        F.count("*").alias("postings"), F.sum(F.size("positions")).alias("positions"), F.sum(F.aggregate("positions", F.lit(0).cast("bigint"), lambda a, x: a + x)).alias("total")))
add("i7_entity_partition_all", f"{T}, c AS ({ref.context_sql(100)}) SELECT {ref.node_sql('entity', 15)} AS node, count(*) AS n FROM c GROUP BY 1")(
    lambda s, d: index.sublist_layout(index.build_context_postings(_docs(s, d).store), 15, "entity"))
add("i8_type_by_entity", f"{T} SELECT {ref.node_sql('entity', 15)} AS node, count(*) AS n FROM men GROUP BY 1")(lambda s, d: index.sublist_layout(_docs(s, d).type_postings(), 15, "entity"))
add("i9_postings", f"WITH {ref.TOK} SELECT doc, pos FROM tok WHERE term = 'of'")(lambda s, d: _docs(s, d).postings("of"))
add("i9_context_list", f"{T}, c AS ({ref.context_sql(100, ('insult',))}) SELECT entity, doc, epos, pos FROM c WHERE term = 'the'")(
    lambda s, d: _docs(s, d).context_list("insult", "the").drop("conf"))


def _layout_sql(types: tuple[str, ...], mixed_types: tuple[str, ...]) -> str:
    some = ", ".join(f"'{t}'" for t in types)
    few = ", ".join(f"'{t}'" for t in mixed_types)
    return f"""{T}, len_ AS (SELECT doc, count(*) AS n FROM tok GROUP BY doc),
est AS (SELECT etype, sum(least(pos, 100) + least(n - 1 - pos, 100)) AS r FROM men JOIN len_ USING (doc) WHERE etype IN ({some}) GROUP BY etype),
a AS (SELECT (SELECT count(*) FROM tok) AS t, (SELECT count(*) FROM men WHERE etype IN ({some})) AS y, (SELECT count(*) FROM men WHERE etype IN ({some}) AND etype NOT IN ({few})) AS rest,
  (SELECT coalesce(sum(r), 0) FROM est) AS c, (SELECT coalesce(sum(r), 0) FROM est WHERE etype IN ({few})) AS cm),
l AS (SELECT 'page_scan' AS layout, t AS rows, t FROM a UNION ALL SELECT 'document_keyed', t + y, t FROM a UNION ALL SELECT 'entity_keyed', c, t FROM a UNION ALL SELECT 'mixed', t + rest + cm, t FROM a)
SELECT layout, CAST(rows AS BIGINT) AS rows, round(100 * rows / t, 4) AS percent FROM l"""


APP1, APP2 = mixed.APPLICATIONS[1], mixed.APPLICATIONS[2]
add("i10_sizes_app1", _layout_sql(APP1, APP2))(lambda s, d: mixed.layout_sizes(_docs(s, d), 1))
add("i10_sizes_app2", _layout_sql(APP2, APP2))(lambda s, d: mixed.layout_sizes(_docs(s, d), 2))
add("i10_sizes_both", _layout_sql(tuple(dict.fromkeys(APP1 + APP2)), APP2))(lambda s, d: mixed.layout_sizes(_docs(s, d)))


@add("i10_index_sizes", f"{T}, a AS (SELECT 'terms' AS index, (SELECT count(*) FROM tok) AS rows UNION ALL SELECT 'types', (SELECT count(*) FROM men)) SELECT index, rows, round(100 * rows / (SELECT count(*) FROM tok), 4) AS percent FROM a")
def _sizes(s, d):
    ctx = _docs(s, d)
    return tables.index_sizes({"terms": ctx.term_postings(), "types": ctx.type_postings()})


add("i11_estimate", f"{T}, len_ AS (SELECT doc, count(*) AS n FROM tok GROUP BY doc) SELECT etype, CAST(sum(least(pos, 100) + least(n - 1 - pos, 100)) AS BIGINT) AS rows FROM men JOIN len_ USING (doc) GROUP BY etype")(
    lambda s, d: index.estimate_context_size(_docs(s, d).store))


@add("i12_encoding", f"WITH {ref.TOK}, p AS (SELECT term, doc, max(pos) AS last, count(*) AS n FROM tok WHERE term = 'the' GROUP BY term, doc) SELECT doc, CAST(last AS INTEGER) AS gap_sum, CAST(n AS INTEGER) AS n, true AS same FROM p")
def _encoding(s, d):
    packed = index.build_term_packed(corpus.from_documents(s, d)).where(F.col("term") == "the")
    gaps = packed.withColumn("gaps", index.encode_positions(F.col("positions")))
    return gaps.select("doc", F.aggregate("gaps", F.lit(0), lambda a, x: a + x).alias("gap_sum"), F.size("gaps").alias("n"), (index.decode_positions(F.col("gaps")) == F.col("positions")).alias("same"))


add("i13_sublists", f"WITH {ref.TOK} SELECT doc % 10 AS node, count(*) AS n FROM tok WHERE term = 'the' GROUP BY 1")(lambda s, d: index.sublist_layout(_docs(s, d).postings("the"), 10))


@add("i14_append", f"""{T}, c AS ({ref.context_sql(19, ('insult',))}) SELECT 'types' AS list, etype AS name, count(*) AS n FROM men GROUP BY etype
UNION ALL SELECT 'terms', term, count(*) FROM tok WHERE term IN ('of', 'the') GROUP BY term UNION ALL SELECT 'contexts', etype, count(*) FROM c GROUP BY etype""")
def _append(s, d):
    store, prefix, kinds = _docs(s, d).store, f"ctxseek_{uuid.uuid4().hex}", {"insult": 19}
    Engine(store.where(F.col("doc") % 2 == 0), contexts=kinds, nodes=4).save(prefix).append(prefix, store.where(F.col("doc") % 2 == 1))
    ctx = Engine.open(s, prefix, kinds, 4)
    words = ctx.lengths(("of", "the"))
    n = F.count("*").alias("n")
    lists = ctx.type_postings().groupBy(F.lit("types").alias("list"), F.col("etype").alias("name")).agg(n)
    lists = lists.unionByName(ctx.context_postings().groupBy(F.lit("contexts").alias("list"), F.col("etype").alias("name")).agg(n))
    return lists.unionByName(s.createDataFrame([("terms", t, k) for t, k in words.items()], "list string, name string, n bigint"))


# --- patterns, scores, folds, ranking --------------------------------------------------------------
def _search(name: str, q: Query, plan: str = "document_keyed", source: str | None = None, engine=_docs, k: int | None = None, sql: bool = True, **options):
    add(name, ref.answers_sql(q, source, k) if sql else None)(lambda s, d: plans.search(engine(s, d), q, plan, k, **options))


_search("p1_parsed", parse_query('ow20("of the" #suffixnoun -stupid)'))
_search("p2_ordered_10", parse_query("ow10(of the #suffixnoun)"))
_search("p2_ordered_repeated", parse_query("ow20(the the #insult)"))
_search("p3_unordered", parse_query("uw20(of the #suffixadv)"))
_search("p3_unordered_repeated", parse_query("uw10(the the #insult)"))
_search("p4_document", parse_query("doc(of #email)"))
_search("p5_phrase", parse_query('ow20("of the" #suffixnoun)'))
_search("p6_entity_first", parse_query("ow20(#insult of the)"))
_search("p6_entity_middle", parse_query("ow20(of #suffixnoun the)"))
_search("p2_inclusive", Query(("of", "the"), "suffixnoun", Pattern(span_rule="inclusive")))


@add("p7_reach", "SELECT * FROM (VALUES ('ow20', 19), ('uw10', 9), ('ow101', 100), ('doc', NULL)) AS t(pattern, reach)")
def _reach(s, d):
    kinds = {"ow20": Pattern(), "uw10": Pattern(False, 10), "ow101": Pattern(True, 101), "doc": Pattern(False, None)}
    rows = ", ".join(f"('{n}', {'CAST(NULL AS INT)' if p.reach() is None else p.reach()})" for n, p in kinds.items())
    return s.sql(f"SELECT * FROM VALUES {rows} AS t(pattern, reach)")


_search("s1_hit", Q)
_search("s2_proximity", Q.using(local="proximity"))
_search("s3_confidence", Q.using(local="hit_conf"))


@add("s4_custom", ref.answers_sql(Q).replace("CAST(1 AS BIGINT) AS mscore", "CAST(20 - (e.pos - k0.pos) AS BIGINT) AS mscore"))
def _custom(s, d):
    scoring.register_local("closeness", lambda span, conf: (F.lit(20) - span).cast("bigint"))
    return plans.search(_docs(s, d), Q.using(local="closeness"), "document_keyed")


_search("g1_sum_occurrence", Q.using(unit="occurrence"))
_search("g2_max", Q.using(local="proximity", agg="max"))
_search("g2_count", Q.using(agg="count", unit="occurrence"))
_search("g2_docs", Q.using(agg="docs"))
_search("g3_noisy_or", Q.using(local="proximity", agg="noisy_or"))
_search("g3_avg", Q.using(local="proximity", agg="avg"))
_search("g4_lift", Q.using(agg="lift"))
_search("g5_top_r", Q.using(local="proximity", agg="top_r"))
_search("r1_rank_all", Q)
_search("r2_top_k", Q, k=10)


@add("r3_support", f"{T}, hit AS ({ref.match_sql(Q)}), ans AS (SELECT entity, count(*) AS score, count(*) AS n_tuples, count(DISTINCT doc) AS n_docs FROM hit GROUP BY entity), best AS (SELECT entity, min(doc) AS support_doc FROM hit GROUP BY entity) SELECT * FROM ans JOIN best USING (entity)")
def _support(s, d):
    ctx = _docs(s, d)
    found = plans.dk_local(ctx, Q)
    return ranking.with_support(found, scoring.fold(found))


add("r4_threshold", ref.answers_sql(Q, having=" HAVING sum(mscore) >= 20"))(lambda s, d: plans.search(_docs(s, d), Q, "document_keyed", min_score=20))


@add("r5_evidence", f"{T}, hit AS (SELECT DISTINCT doc, epos FROM ({ref.match_sql(Q)}) WHERE entity = 'attion') SELECT h.doc, h.epos, string_agg(t.term, ' ' ORDER BY t.pos) AS snippet FROM hit h JOIN tok t ON t.doc = h.doc AND t.pos BETWEEN h.epos - 10 AND h.epos + 10 GROUP BY h.doc, h.epos")
def _evidence(s, d):
    ctx = _docs(s, d)
    return ranking.evidence(ctx, plans.dk_local(ctx, Q), "attion")


# --- plans -----------------------------------------------------------------------------------------
_search("m1_page_scan", Q, "page_scan")
_TF = "(SELECT doc, count(*) AS score FROM tok WHERE term IN ('of', 'the') GROUP BY doc HAVING count(DISTINCT term) = 2)"


@add("m2_page_scan_top", ref.answers_sql(Q, extra=f"e.doc IN (SELECT doc FROM {_TF} ORDER BY score DESC, doc LIMIT 50)"))
def _top_pages(s, d):
    ctx = _docs(s, d)
    return plans.search(ctx, Q, "page_scan", docs=ranking.best_pages(ctx, Q.terms, top_k=50))


add("m3_page_search_tf", f"WITH {ref.TOK} SELECT doc, score FROM {_TF}")(lambda s, d: ranking.page_search(_docs(s, d), Q.terms))
add("m3_page_search_bm25", f"""WITH {ref.TOK}, n AS (SELECT d.doc_id AS doc, (SELECT count(*) FROM tok t WHERE t.doc = d.doc_id) AS n FROM documents d), a AS (SELECT count(*) AS docs, avg(n) AS mean FROM n),
tf AS (SELECT doc, term, count(*) AS tf FROM tok WHERE term IN ('of', 'the') GROUP BY doc, term), df AS (SELECT term, count(*) AS df FROM tf GROUP BY term)
SELECT doc, round(sum(ln(1 + (docs - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (1 - 0.75 + 0.75 * n / mean))), 6) AS score FROM tf JOIN n USING (doc) JOIN df USING (term), a GROUP BY doc HAVING count(*) = 2""")(
    lambda s, d: ranking.page_search(_docs(s, d), Q.terms, "bm25"))
add("m4_document_keyed_local", f"{T} SELECT entity, doc, epos, mscore FROM ({ref.match_sql(Q)})")(lambda s, d: plans.dk_local(_docs(s, d), Q))
_search("m5_document_keyed", Q)
_search("m6_document_packed", Q, "document_packed")
_search("m7_ship_matches", Q, ship="matches")
_search("m8_term_broadcast", Q, "term_broadcast")
add("m9_entity_keyed_local", f"{T} SELECT entity, doc, epos, mscore FROM ({ref.match_sql(Q)})")(lambda s, d: plans.ek_local(_docs(s, d), Q))
_search("m10_entity_keyed", Q, "entity_keyed")
_search("m10_entity_keyed_top", Q, "entity_keyed", k=10)
_search("m11_entity_keyed_single", parse_query("ow20(the #insult)"), "entity_keyed")


@add("m12_entity_packed", ref.answers_sql(parse_query("ow20(of the #insult)")))
def _entity_packed(s, d):
    q = parse_query("ow20(of the #insult)")
    return plans.search(_docs(s, d), q, "entity_packed")


@add("m13_lossy", ref.answers_sql(Q, extra="abs(k0.pos - e.pos) <= 10 AND abs(k1.pos - e.pos) <= 10"))
def _lossy(s, d):
    ctx = documents_engine(s, d, {"suffixnoun": 10})
    return plans.search(ctx, Q, "entity_keyed", lossy=True)


_search("m14_no_words", Query((), "suffixnoun"))
_search("m15_auto", Q, "auto", engine=lambda s, d: documents_engine(s, d, {"suffixnoun": 100}))


@add("m15_choices", "SELECT * FROM (VALUES ('insult', 'entity_keyed'), ('suffixnoun', 'document_keyed'), ('wide', 'document_keyed')) AS t(query, plan)")
def _choices(s, d):
    ctx = documents_engine(s, d, {"insult": 100})
    kinds = {"insult": parse_query("ow20(the #insult)"), "suffixnoun": Q, "wide": parse_query("ow200(the #insult)")}
    rows = ", ".join(f"('{n}', '{plans.choose(ctx, q).plan}')" for n, q in kinds.items())
    return s.sql(f"SELECT * FROM VALUES {rows} AS t(query, plan)")


_FREQ = "(VALUES ('email', 88), ('phone', 30), ('card', 38), ('suffixnoun', 20), ('insult', 10), ('ipaddr', 5), ('secret', 5)) AS f(etype, freq)"


@add("m16_advice", f"""{T}, len_ AS (SELECT doc, count(*) AS n FROM tok GROUP BY doc), c AS (SELECT etype, CAST(sum(least(pos, 100) + least(n - 1 - pos, 100)) AS BIGINT) AS cost, count(*) AS n FROM men JOIN len_ USING (doc) GROUP BY etype),
r AS (SELECT etype, CAST(freq AS BIGINT) AS freq, cost, freq * n AS benefit FROM c JOIN {_FREQ} USING (etype)), w AS (SELECT *, CAST(sum(cost) OVER (ORDER BY benefit / cost DESC, etype ROWS UNBOUNDED PRECEDING) AS BIGINT) AS spent FROM r)
SELECT etype, freq, cost, benefit, spent, spent <= 60000 AS chosen FROM w""")
def _advice(s, d):
    return mixed.advise(_docs(s, d).store, s.sql(f"SELECT * FROM {_FREQ}"), 60000)


_BATCH = "(VALUES (1, ['of', 'the'], 'suffixnoun'), (2, ['the'], 'insult'), (3, ['the', 'of'], 'card'), (4, ['and'], 'email')) AS q(qid, terms, etype)"
_BATCH_SQL = f"""{T}, q AS (SELECT CAST(qid AS BIGINT) AS qid, terms, etype FROM {_BATCH}),
hit AS (SELECT q.qid, e.entity, e.doc FROM q JOIN men e ON e.etype = q.etype JOIN tok a ON a.doc = e.doc AND a.term = q.terms[1] JOIN tok b ON b.doc = e.doc AND b.term = q.terms[len(q.terms)]
  WHERE a.pos < e.pos AND e.pos - a.pos <= 19 AND ((len(q.terms) = 1 AND a.pos = b.pos) OR (len(q.terms) = 2 AND a.pos < b.pos AND b.pos < e.pos)))
SELECT qid, entity, count(*) AS score, count(*) AS n_tuples, count(DISTINCT doc) AS n_docs FROM hit GROUP BY qid, entity"""


def _batch(s):
    rows = "(1, array('of', 'the'), 'suffixnoun'), (2, array('the'), 'insult'), (3, array('the', 'of'), 'card'), (4, array('and'), 'email')"
    return s.sql(f"SELECT CAST(qid AS BIGINT) AS qid, terms, etype FROM VALUES {rows} AS q(qid, terms, etype)")


add("m17_batch", _BATCH_SQL)(lambda s, d: batch.search_batch(_docs(s, d), _batch(s)))
add("m17_batch_entity_keyed", _BATCH_SQL)(lambda s, d: batch.search_batch(documents_engine(s, d, {"insult": 19}), _batch(s), "entity_keyed"))


@add("m18_aggregate_join", "SELECT n_name, count(*) AS orders, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM customer JOIN orders ON c_custkey = o_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name HAVING count(*) > 10")
def _aggregate_join(s, d):
    c, o, n = (load(s, d, t) for t in ("customer", "orders", "nation"))
    on = [F.col("c_custkey") == F.col("o_custkey"), F.col("c_nationkey") == F.col("n_nationkey")]
    cents = F.sum(F.round(F.col("o_totalprice") * 100).cast("bigint")).alias("cents")
    return aggjoin.aggregate_join([c, o, n], on, ["n_name"], [F.count("*").alias("orders"), cents], F.col("orders") > 10)


def _bank_stored(s, d, t):
    return aggjoin.bank_copartitioned(*aggjoin.bank_stored(s, d, f"ctxseek_{uuid.uuid4().hex}"), t)


for _n, _fn in (("m19_bank_late", aggjoin.bank_late), ("m20_bank_early", aggjoin.bank_early), ("m22_bank_copartitioned", _bank_stored)):
    for _t in (2_000_000, 3_000_000):
        add(f"{_n}_{_t // 1_000_000}m", f"SELECT c_custkey, c_name, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS total_cents FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1, 2 HAVING sum(CAST(round(o_totalprice * 100) AS BIGINT)) > {_t * 100}")(
            lambda s, d, fn=_fn, t=_t: fn(s, d, t))
add("m21_legality", "SELECT * FROM (VALUES ('bank', true), ('search', false)) AS t(query, may_push)")(
    lambda s, d: s.sql(f"SELECT * FROM VALUES ('bank', {aggjoin.can_push_aggregate(aggjoin.BANK)}), ('search', {aggjoin.can_push_aggregate(aggjoin.SEARCH)}) AS t(query, may_push)"))
add("m23_partition_by_join", f"{T} SELECT doc % 15 AS node, count(*) AS n FROM men GROUP BY 1")(lambda s, d: index.sublist_layout(_docs(s, d).type_postings(), 15, "doc"))
add("m23_partition_by_group", f"{T} SELECT {ref.node_sql('entity', 15)} AS node, count(*) AS n FROM men GROUP BY 1")(lambda s, d: index.sublist_layout(_docs(s, d).type_postings(), 15, "entity"))
_search("m24_one_global_node", Q, global_nodes=1)
_search("m25_min_confidence", Q.using(min_conf=0.5))
add("m26_sliced", ref.answers_sql(Q, extra="e.doc IN (SELECT doc_id FROM documents WHERE source = 'src1')"))(
    lambda s, d: plans.search(_docs(s, d), Q, "document_keyed", where=load(s, d, "documents").where("source = 'src1'").select(F.col("doc_id").alias("doc"))))
add("m26_sliced_quality", ref.answers_sql(Q, extra="e.doc IN (SELECT doc_id FROM labels WHERE quality = 1)"))(
    lambda s, d: plans.search(_docs(s, d), Q, "document_keyed", where=load(s, d, "labels").where("quality = 1").select(F.col("doc_id").alias("doc"))))
add("m27_pairs", f"""{T} SELECT a.entity AS first, b.entity AS second, count(*) AS score FROM men a JOIN men b ON a.doc = b.doc JOIN tok k ON k.doc = a.doc AND k.term = 'the'
WHERE a.etype = 'insult' AND b.etype = 'suffixnoun' AND a.pos <> b.pos AND k.pos <> a.pos AND k.pos <> b.pos AND greatest(a.pos, b.pos, k.pos) - least(a.pos, b.pos, k.pos) < 20 GROUP BY 1, 2""")(
    lambda s, d: plans.search_pairs(_docs(s, d), ("the",), ("insult", "suffixnoun")))
for _plan in ("page_scan", "document_keyed", "term_broadcast", "entity_keyed"):
    _search(f"m_stored_{_plan}", Q, _plan, engine=_lists)
_search("m10_stored_top", Q, "entity_keyed", engine=_lists, k=10)
for _plan in ("page_scan", "document_keyed", "entity_keyed"):
    _search(f"m_pages_{_plan}", Q, _plan, source=ref.PAGES, engine=_pages)
_search("m_turns_document_keyed", Q, source=ref.TURNS, engine=_turns)
_HOST = "split_part(split_part(split_part(split_part(url, '://', 2), '/', 1), '?', 1), '#', 1)"


@add("m26_pages_of_a_host", ref.answers_sql(Q, ref.PAGES, extra=f"e.doc IN (SELECT page_id FROM pages WHERE {_HOST} = (SELECT min({_HOST}) FROM pages))"))
def _host(s, d):
    ctx = _pages(s, d)
    first = ctx.store.agg(F.min("host").alias("host"))
    return plans.search(ctx, Q, "document_keyed", where=ctx.store.select("doc", "host").join(F.broadcast(first), "host"))  # one row


QE = parse_query("ow20(error click #k)")
_search("m5_events", QE, source=ref.EVENTS, engine=_events)
_search("m10_events", QE, "entity_keyed", source=ref.EVENTS, engine=_events)
_search("m1_events", QE, "page_scan", source=ref.EVENTS, engine=_events)
QB = Query(("red", "widget"), "supplier", Pattern(True, None, phrases=(2,)))
_search("m5_baskets", QB, source=ref.BASKET, engine=_basket)
_search("m10_baskets", Query(("red",), "supplier", Pattern(True, 6)), "entity_keyed", source=ref.BASKET, engine=_basket)
