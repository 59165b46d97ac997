"""All plans against a plain brute force on small random corpora, and what must always hold."""

import random
import re
from itertools import product

import pytest
from pyspark.sql import functions as F

from ctxseek.functions.pattern import Pattern, Query, parse_query
from ctxseek.functions.scoring import fold
from ctxseek.functions.udfs import matches_here
from ctxseek.operators import index
from ctxseek.plans import aggjoin, mixed
from ctxseek.plans.engine import Engine
from ctxseek.plans.batch import PLANS as BATCH_PLANS
from ctxseek.plans.batch import search_batch
from ctxseek.plans.search import ReachError, dk_local, ek_local, matches, search

SCHEMA = "doc bigint, tokens array<string>, mentions array<struct<etype:string,pos:int,entity:string,conf:double>>"


def corpus(seed):
    rnd = random.Random(seed)
    rows = []
    for d in range(12):
        tokens = [rnd.choice("aabbcde") for _ in range(rnd.choice([0, 1, 5, 30, 60]))]
        places = sorted(rnd.sample(range(len(tokens)), min(len(tokens), rnd.randint(0, 6))))
        rows.append((d, tokens, [(rnd.choice(["x", "y"]), p, f"e{rnd.randint(0, 3)}", 1.0) for p in places]))
    return rows


def brute(rows, q):
    out = {}
    for _, tokens, mentions in rows:
        lists = [[i for i, t in enumerate(tokens) if t == term] for term in q.terms]
        for etype, pos, entity, _ in mentions:
            if etype == q.etype:
                n = matches_here(q.pattern, lists, pos, q.terms)
                if q.unit == "occurrence":
                    n = min(n, 1)
                if n:
                    out[entity] = out.get(entity, 0) + n
    return out


CASES = [
    Query(("a", "b"), "x", Pattern(True, 5)), Query(("a", "a"), "x", Pattern(False, 8)), Query(("a",), "y", Pattern(True, 2)),
    Query(("a", "b", "c"), "x", Pattern(True, 20)), Query(("a", "b"), "x", Pattern(True, 12, slot=1)), Query(("a", "b"), "y", Pattern(True, 12, slot=0)),
    Query(("a", "b"), "x", Pattern(True, 10, phrases=(2,))), Query(("b", "a"), "x", Pattern(False, 6), unit="occurrence"), Query(("zz",), "x", Pattern(True, 5)), Query((), "x"),
]


@pytest.mark.parametrize("seed", [1, 2])
def test_plans_equal_brute_force(spark, seed):
    rows = corpus(seed)
    ctx = Engine(spark.createDataFrame(rows, SCHEMA), contexts={"x": 30, "y": 30})
    for q, plan in product(CASES, ("page_scan", "document_keyed", "document_packed", "entity_keyed")):
        got = {r["entity"]: r["score"] for r in search(ctx, q, plan).collect()}
        assert got == brute(rows, q), (q, plan)


def test_wider_windows_never_lose(spark):
    ctx = Engine(spark.createDataFrame(corpus(3), SCHEMA))
    before = {}
    for w in (3, 6, 20, 60):
        now = {r["entity"]: r["score"] for r in search(ctx, Query(("a", "b"), "x", Pattern(True, w)), "document_keyed").collect()}
        assert all(now.get(e, 0) >= n for e, n in before.items())
        before = now


def test_small_contexts_lose_only(spark):
    rows = corpus(4)
    q = Query(("a", "b"), "x", Pattern(True, 20))
    full = dk_local(Engine(spark.createDataFrame(rows, SCHEMA)), q).count()
    for half in (5, 18, 19, 40):
        ctx = Engine(spark.createDataFrame(rows, SCHEMA), contexts={"x": half})
        n = ek_local(ctx, q, lossy=True).count()
        assert n == full if half >= 19 else n <= full


def test_context_size_is_estimated_exactly(spark):
    store = spark.createDataFrame(corpus(5), SCHEMA)
    for half in (3, 10, 100):
        est = {r["etype"]: r["rows"] for r in index.estimate_context_size(store, half).collect()}
        real = {r["etype"]: r["count"] for r in index.build_context_postings(store, None, half).groupBy("etype").count().collect()}
        assert real == {e: n for e, n in est.items() if n}


def test_blocks_of_long_documents_change_nothing(spark):
    store = spark.createDataFrame(corpus(6), SCHEMA)
    key = lambda df: sorted(map(tuple, df.select("doc", "base", F.size("mentions").alias("n")).collect()))
    blocks = index.context_blocks(store, None, 4, 8)
    assert sum(n for *_, n in key(blocks)) == store.select(F.explode("mentions")).count()


def test_score_adds_up_over_parts(spark):
    store = spark.createDataFrame(corpus(7), SCHEMA)
    q = Query(("a",), "x", Pattern(True, 10))
    whole = fold(dk_local(Engine(store), q)).agg(F.sum("score")).first()[0]
    parts = [fold(dk_local(Engine(store.where(F.col("doc") % 3 == i)), q)).agg(F.sum("score")).first()[0] or 0 for i in range(3)]
    assert whole == sum(parts)


def test_barred_words_and_confidence(spark):
    rows = [(1, ["a", "e1", "z"], [("x", 1, "e1", 0.4)]), (2, ["a", "e1"], [("x", 1, "e1", 0.9)])]
    ctx = Engine(spark.createDataFrame(rows, SCHEMA), contexts={"x": 10})
    q = Query(("a",), "x", Pattern(True, 5))
    for plan in ("document_keyed", "entity_keyed", "page_scan", "term_broadcast"):
        assert [r["score"] for r in search(ctx, q, plan).collect()] == [2]
        assert [r["score"] for r in search(ctx, q.using(without=("z",)), plan).collect()] == [1]
        assert [r["score"] for r in search(ctx, q.using(min_conf=0.5), plan).collect()] == [1]


def test_batch_equals_single_queries(spark):
    rows = corpus(8)
    ctx = Engine(spark.createDataFrame(rows, SCHEMA), contexts={"x": 19, "y": 19})
    qs = [(1, ["a", "b"], "x"), (2, ["c"], "y"), (3, ["b", "b"], "x"), (4, [], "y")]
    frame = spark.createDataFrame(qs, "qid bigint, terms array<string>, etype string")
    want = {(i, e): n for i, terms, etype in qs for e, n in brute(rows, Query(tuple(terms), etype)).items()}
    for plan in BATCH_PLANS:
        got = {(r["qid"], r["entity"]): r["score"] for r in search_batch(ctx, frame, plan).collect()}
        assert got == want, plan


@pytest.mark.parametrize("seed", range(4))
def test_batch_equals_single_searches_of_random_patterns(spark, seed):
    """Repeated words, barred words, confidences and any order and window: a batch gives what its queries give one by one."""
    rnd = random.Random(seed)
    rows = [(d, tokens, [(t, p, e, rnd.choice([0.4, 1.0])) for t, p, e, _ in mentions]) for d, tokens, mentions in corpus(20 + seed)]
    ctx = Engine(spark.createDataFrame(rows, SCHEMA), contexts={"x": 60})
    base = Query((), "", Pattern(seed % 2 == 0, rnd.choice([6, 12, 30]) if seed else None), unit=rnd.choice(["tuple", "occurrence"]), without=("e",) if seed > 1 else (), min_conf=0.5 if seed == 3 else None)
    qs = [(i, [rnd.choice("aabc") for _ in range(rnd.choice([0, 1, 2, 2, 3]))], rnd.choice(["x", "y"])) for i in range(6)]
    frame = spark.createDataFrame(qs, "qid bigint, terms array<string>, etype string")
    want = {(i, r["entity"], r["score"], r["n_docs"]) for i, terms, etype in qs for r in search(ctx, base.using(terms=tuple(terms), etype=etype), "document_keyed").collect()}
    for plan in BATCH_PLANS:
        if plan == "entity_keyed" and base.pattern.reach() is None:
            with pytest.raises(ReachError):
                search_batch(ctx, frame, plan, base=base)
            continue
        assert {(r["qid"], r["entity"], r["score"], r["n_docs"]) for r in search_batch(ctx, frame, plan, base=base).collect()} == want, (plan, base)


def test_batch_refuses_what_it_cannot_answer(spark):
    ctx = Engine(spark.createDataFrame(corpus(8), SCHEMA), contexts={"x": 5})
    frame = spark.createDataFrame([(1, ["a"], "x")], "qid bigint, terms array<string>, etype string")
    with pytest.raises(ValueError):
        search_batch(ctx, frame, "no_plan")
    with pytest.raises(ReachError):
        search_batch(ctx, frame, "entity_keyed")
    stored = ctx.save("refuse", {"x": 30}, 2)
    other = spark.createDataFrame([(1, ["a"], "x"), (2, ["a"], "y")], "qid bigint, terms array<string>, etype string")
    with pytest.raises(ReachError):
        search_batch(stored, other, "entity_keyed")
    with pytest.raises(ReachError):
        search(stored, Query(("a",), "y", Pattern(True, 5)), "entity_keyed")
    both = [sorted(map(tuple, search_batch(stored, other, p).collect())) for p in ("auto", "document_keyed")]
    assert both[0] == both[1] and {r[0] for r in both[0]} == {1, 2}
    assert search_batch(ctx, frame.where("false")).count() == 0


def test_positions_equal_a_plain_sort(spark):
    from ctxseek.operators.ranking import positions

    rnd = random.Random(4)
    for scores in ([2.0] * 300 + [1.0] * 100 + [rnd.random() * 5 for _ in range(400)], [1.0] * 50, []):
        rows = [(i, s) for i, s in enumerate(scores)]
        got = {r["doc"]: r["position"] for r in positions(spark.createDataFrame(rows, "doc bigint, score double"), parts=8).collect()}
        want = {d: i + 1 for i, (d, _) in enumerate(sorted(rows, key=lambda r: (-r[1], r[0])))}
        assert got == want


def test_empty_corpus(spark):
    ctx = Engine(spark.createDataFrame([], SCHEMA), contexts={"x": 10})
    for plan in ("page_scan", "document_keyed", "document_packed", "entity_keyed"):
        assert matches(ctx, Query(("a",), "x", Pattern(True, 5)), plan).count() == 0


def test_parser():
    q = parse_query('uw10("new york" #city -paris)')
    assert q.terms == ("new", "york") and q.pattern.phrases == (2,) and q.without == ("paris",) and not q.pattern.ordered
    assert parse_query("ow20(#city of)").pattern.slot == 0
    for bad in ("ow20(of the)", "ow2(of the #x)", "ow20(#a #b)", "near(of #x)", "doc5(of #x)", "ow(of #x)"):
        with pytest.raises(ValueError):
            parse_query(bad)
    with pytest.raises(ValueError):
        parse_query("ow20(of #x)", {"y"})


def test_aggregates_below_joins(spark, data):
    assert aggjoin.can_push_aggregate(aggjoin.BANK) and not aggjoin.can_push_aggregate(aggjoin.SEARCH)
    rows = [sorted(map(tuple, f(spark, data, 2_000_000).collect())) for f in (aggjoin.bank_late, aggjoin.bank_early)]
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        stored = aggjoin.bank_copartitioned(*aggjoin.bank_stored(spark, data, "banktest", 3), 2_000_000)
        assert "Exchange" not in stored._jdf.queryExecution().executedPlan().toString()
        rows.append(sorted(map(tuple, stored.collect())))
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert rows[0] == rows[1] == rows[2] and rows[0]


def test_advice_stays_in_budget(spark):
    store = spark.createDataFrame(corpus(9), SCHEMA)
    freq = spark.createDataFrame([("x", 5), ("y", 1)], "etype string, freq int")
    for budget in (0, 200, 10**6):
        got = mixed.advise(store, freq, budget, 5).collect()
        assert sum(r["cost"] for r in got if r["chosen"]) <= budget


def test_stored_lists_take_no_multiple_of_the_documents(spark, data):
    """Context lists of the frequent type are made when asked for; answers stay those of the document-keyed plan."""
    import os

    from ctxseek import catalogue, metrics

    ctx = catalogue._lists(spark, data)
    assert metrics.index_bytes(ctx)["contexts"] < os.path.getsize(f"{data}/documents.parquet")
    got = [sorted(map(tuple, search(ctx, catalogue.Q, p).collect())) for p in ("entity_keyed", "document_keyed")]
    assert got[0] == got[1] and got[0]
    lists = {r["etype"] for r in ctx.context_postings().select("etype").distinct().collect()}
    assert lists == set(catalogue.LISTED) | set(catalogue.DERIVED)


@pytest.mark.parametrize("n", [1, 3, 30])
def test_frequent_pairs_are_those_of_all_pairs(spark, monkeypatch, n):
    import random
    from collections import Counter

    from ctxseek import workloads

    monkeypatch.setattr(workloads, "SEEDS", 4)
    rng = random.Random(5)
    docs = [[rng.choice("aaabbbccdefghij") for _ in range(rng.randrange(0, 40))] for _ in range(60)] + [["x", "y"] * 30, [], ["q"]]
    store = spark.createDataFrame(list(enumerate(docs)), "doc bigint, tokens array<string>")
    count = Counter(p for t in docs for p in zip(t, t[1:]))
    want = sorted(count, key=lambda p: (-count[p], " ".join(p)))[:n]
    assert [tuple(r["terms"]) for r in workloads.workload_1a(store, n).orderBy("qid").collect()] == want


def test_buckets_grow_with_the_documents_and_contexts_are_written_when_asked_for(spark, data, monkeypatch):
    from ctxseek import catalogue, workloads
    from ctxseek.plans.engine import stored_documents
    from ctxseek.sources import tables

    monkeypatch.setattr(tables, "BUCKET_BYTES", 32_000)
    ctx = stored_documents(spark, data, catalogue.LISTED, 5, catalogue.DERIVED)
    assert ctx.nodes == 5 and ctx.buckets > 5
    spec = spark.sql(f"DESCRIBE FORMATTED {ctx.prefix}_terms").where("col_name = 'Num Buckets'").first()["data_type"]
    assert int(spec) == ctx.buckets
    want = catalogue._lists(spark, data)
    sets = [fn(ctx.store, words=ctx.word_counts()).collect() for fn in (workloads.workload_1a, workloads.workload_1b, workloads.workload_2a, workloads.workload_2b)]
    assert sets == [q.collect() for q in workloads.workloads(want.store).values()]
    asked = workloads.workload_1a(ctx.store, words=ctx.word_counts()).localCheckpoint()
    runs = [sorted(map(tuple, workloads.run_workload(c, asked, p).collect())) for c, p in ((want, "document_keyed"), (ctx, "document_keyed"), (ctx, "page_scan"), (ctx, "term_broadcast"))]
    assert runs[0] and all(r == runs[0] for r in runs)
    assert not spark.catalog.tableExists(f"{ctx.prefix}_contexts") and set(ctx.pending) == set(catalogue.LISTED)
    assert sorted(map(tuple, workloads.run_workload(ctx, asked, "entity_keyed").collect())) == runs[0]
    assert {r["etype"] for r in spark.table(f"{ctx.prefix}_contexts").select("etype").distinct().collect()} == {"phone"}
    ctx.store_contexts()
    same = lambda c: sorted(map(tuple, c.context_postings(etypes=list(catalogue.LISTED)).select("etype", "term", "doc", "epos", "entity", "pos").collect()))
    assert same(ctx) == same(want) and not ctx.pending


def test_long_word_lists_are_cut_before_they_are_shuffled(spark, monkeypatch):
    """Where word lists are too long to be sent, only those of documents with a thing of the type are."""
    from ctxseek.plans import batch

    ctx = Engine(spark.createDataFrame(corpus(4), SCHEMA))
    asked = spark.createDataFrame([(1, ["a", "b"], "x"), (2, ["b", "b"], "y")], "qid bigint, terms array<string>, etype string")
    want = sorted(map(tuple, search_batch(ctx, asked, "document_keyed").collect()))
    monkeypatch.setattr(batch, "BROADCAST_BYTES", 0)
    got = search_batch(ctx, asked, "term_broadcast")
    assert sorted(map(tuple, got.collect())) == want and want
    assert "LeftSemi" in got._jdf.queryExecution().optimizedPlan().toString()


def test_costs_write_context_lists_of_their_own_type_only(spark, data):
    from ctxseek import catalogue, metrics, workloads
    from ctxseek.plans.engine import stored_documents

    ctx = stored_documents(spark, data, catalogue.LISTED, 6, catalogue.DERIVED)
    metrics.batch_costs(ctx, workloads.workload_2b(ctx.store, words=ctx.word_counts())).limit(0).collect()
    assert set(ctx.pending) == set(catalogue.LISTED) - {"card"}


def test_curves_write_no_context_lists(spark, data):
    from ctxseek import catalogue, evaluate, workloads
    from ctxseek.plans.engine import stored_documents

    ctx = stored_documents(spark, data, catalogue.LISTED, 7, catalogue.DERIVED)
    evaluate.topk_curves(ctx, workloads.workload_1a(ctx.store, words=ctx.word_counts()), 1).limit(0).collect()
    with pytest.raises(ReachError):
        ctx.half_window("secret")
    assert set(ctx.pending) == set(catalogue.LISTED) and not spark.catalog.tableExists(f"{ctx.prefix}_contexts")


def _plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def test_page_scans_copy_only_documents_with_a_thing(spark):
    """Words are looked up once in a document before queries meet them, and of the documents only those with a thing of the types are joined."""
    rows = corpus(11) + [(100 + i, list("ab" * 40), []) for i in range(5)] + [(200, list("ab" * 40), [("x", 3, "e1", 1.0), ("z", 4, "e2", 1.0)])]
    ctx = Engine(spark.createDataFrame(rows, SCHEMA))
    qs = [(1, ["a", "b"], "x"), (2, ["b", "a"], "y"), (3, ["b", "b"], "x")]
    asked = spark.createDataFrame(qs, "qid bigint, terms array<string>, etype string")
    found = search_batch(ctx, asked, "page_scan")
    want = {(i, e): n for i, terms, etype in qs for e, n in brute(rows, Query(tuple(terms), etype)).items()}
    assert {(r["qid"], r["entity"]): r["score"] for r in found.collect()} == want
    assert re.search(r"Aggregate \[doc#\d+L?, term#\d+\]", _plan(found)) and "etype IN (x,y)" in _plan(found)


def test_costs_count_words_once_in_a_document(spark, monkeypatch):
    from ctxseek import metrics

    ctx = Engine(spark.createDataFrame(corpus(12), SCHEMA), contexts={"x": 30})
    asked = spark.createDataFrame([(1, ["a", "b"], "x"), (2, ["a", "a"], "x"), (3, ["a"], "x")], "qid bigint, terms array<string>, etype string")
    costs = metrics.batch_costs(ctx, asked)
    read = {(r["qid"], r["plan"]): r["value"] for r in costs.where("metric = 'rows_read'").collect()}
    for qid, terms in ((1, "ab"), (2, "a"), (3, "a")):
        n = sum(t in terms for _, tokens, _ in corpus(12) for t in tokens)
        whole = sum(len(tokens) for _, tokens, _ in corpus(12) if set(terms) <= set(tokens))
        assert read[qid, "page_scan"] == n + whole
    monkeypatch.setattr(metrics, "PLANS", ("document_keyed", "entity_keyed"))  # without the page scan's own look-up
    assert re.search(r"Aggregate \[doc#\d+L?, term#\d+\]", _plan(metrics.batch_costs(ctx, asked)))


def test_curves_copy_only_pages_with_a_match(spark):
    """The cuts are joined to the matches, not to all pages found."""
    from ctxseek import evaluate

    ctx = Engine(spark.createDataFrame(corpus(13), SCHEMA))
    curve = evaluate.topk_curve(ctx, Query(("a", "b"), "x"), (50, 100), (1, 100))
    assert {(r["kind"], r["cut"]): r["overlap"] for r in curve.collect() if r["cut"] == 100} == {("percent", 100): 1.0, ("number", 100): 1.0}
    lines = _plan(curve).splitlines()
    depth = lambda line: re.search(r"[A-Za-z]", line).start()
    at = next(i for i, line in enumerate(lines) if "Join Inner" in line and "percent" in line)
    below = []
    for line in lines[at + 1 :]:
        if depth(line) <= depth(lines[at]):
            break
        below.append(line)
    assert any("epos" in line for line in below)
