import pytest
from pyspark.sql import functions as F

from ctxseek.functions.pattern import Pattern, Query, parse_query
from ctxseek.functions.udfs import matcher_pandas
from ctxseek.operators import index
from ctxseek.plans.engine import Engine
from ctxseek.plans.search import PLANS, ReachError, dk_local, ek_local, search
from tests import golden

Q1 = parse_query("ow20(amazon service #phone)")
ANSWER = [("p8", 2), ("p86", 1)]


def answers(df):
    return [(r["entity"], r["score"]) for r in df.collect()]


@pytest.mark.parametrize("plan", PLANS)
def test_every_plan_finds_the_printed_answer(spark, plan):
    assert answers(search(Engine(golden.store(spark), contexts={"phone": 100}), Q1, plan)) == ANSWER


@pytest.mark.parametrize("plan", ["document_keyed", "term_broadcast", "entity_keyed"])
def test_lists_given_as_rows(spark, plan):
    tokens, mentions = golden.lists(spark)
    assert answers(search(Engine(tokens=tokens, mentions=mentions), Q1, plan)) == ANSWER


def test_document_loop_agrees(spark):
    got = matcher_pandas(golden.store(spark), Q1.terms, "phone", Q1.pattern)
    assert sorted(answers(got)) == sorted(ANSWER)


def test_context_lists_as_printed(spark):
    ctx = Engine(golden.store(spark), contexts={"phone": 100})
    rows = lambda t: sorted((r["doc"], r["epos"], r["entity"], r["pos"]) for r in ctx.context_list("phone", t).collect())
    assert rows("amazon") == [(6, 23, "p8", 17), (9, 45, "p86", 34), (97, 50, "p8", 45)]
    assert rows("service") == [(6, 23, "p8", 18), (9, 45, "p86", 36), (97, 50, "p8", 47)]


def test_document_nodes(spark):
    tokens, mentions = golden.lists(spark)
    found = dk_local(Engine(tokens=tokens, mentions=mentions), Q1).withColumn("node", F.floor((F.col("doc") - 1) / 10) + 1)
    assert sorted((r["node"], r["entity"]) for r in found.collect()) == [(1, "p8"), (1, "p86"), (10, "p8")]


def test_entity_nodes(spark):
    tokens, mentions = golden.lists(spark)
    found = ek_local(Engine(tokens=tokens, mentions=mentions), Q1).withColumn("node", F.floor((F.substring("entity", 2, 9).cast("int") - 1) / 10) + 1)
    per = {(r["node"], r["entity"]): r["count"] for r in found.groupBy("node", "entity").count().collect()}
    assert per == {(1, "p8"): 2, (9, "p86"): 1}


def test_packed_lists_round_trip(spark):
    packed = index.build_term_packed(golden.store(spark)).where("term = 'amazon'")
    assert {r["doc"]: r["positions"] for r in packed.collect()} == {2: [12], 6: [17], 9: [34, 257], 56: [55], 64: [5], 97: [45]}


def test_reach_guard(spark):
    ctx = Engine(golden.store(spark), contexts={"phone": 5})
    with pytest.raises(ReachError):
        search(ctx, Q1, "entity_keyed")
    assert answers(search(ctx, Q1, "auto")) == ANSWER
    assert answers(search(ctx, Q1, "entity_keyed", lossy=True)) == [("p8", 1)]


def test_no_words_counts_the_type(spark):
    got = dict(answers(search(Engine(golden.store(spark), contexts={"phone": 100}), Query((), "phone"), "entity_keyed")))
    assert got == {"p8": 2, "p10": 1, "p86": 1}


def test_stored_lists_answer_without_exchange(spark):
    from ctxseek.plans.search import search as find

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        ctx = Engine(golden.store(spark)).save("golden", {"phone": 100}, 3)
        exchanges = lambda df: df._jdf.queryExecution().executedPlan().toString().count("Exchange")
        assert exchanges(dk_local(ctx, Q1)) == 0
        assert exchanges(ek_local(ctx, Q1)) == 0
        assert exchanges(find(ctx, Q1, "entity_keyed", 5)) == 0
        assert exchanges(find(ctx, Q1, "document_keyed", 5)) == 1
        assert "TakeOrderedAndProject" in find(ctx, Q1, "entity_keyed", 5)._jdf.queryExecution().executedPlan().toString()
        for plan in PLANS:
            assert answers(find(ctx, Q1, plan)) == ANSWER
        more = golden.store(spark).where("doc = 6").withColumn("doc", F.lit(206).cast("bigint"))
        ctx.append("golden", more)
        for plan in ("document_keyed", "entity_keyed", "page_scan"):
            again = Engine.open(spark, "golden", {"phone": 100}, 3)
            assert answers(find(again, Q1, plan)) == [("p8", 3), ("p86", 1)]
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.conf.unset("spark.sql.adaptive.enabled")


def test_window_rules():
    assert Pattern(True, 20).reach() == 19 and Pattern(True, 20, span_rule="inclusive").reach() == 20 and Pattern(True, None).reach() is None
