import json

import pytest
from pyspark.sql import functions as F

from ctxseek import metrics, sqlfront
from ctxseek.functions import scoring
from ctxseek.operators import extract, index, ranking, relational
from ctxseek.plans.engine import Engine, context_join
from ctxseek.sources import corpus, tables
from ctxseek.streaming import streams
from tests import golden


def test_tokens_of_structured_things(spark):
    text = 'Call +1 (212) 555-0100 or write A.b@mail.example.com, 10.0.0.1; it\'s "Straße" 4111111111111111'
    got = spark.createDataFrame([(1, text), (2, None), (3, "")], "doc_id bigint, text string")
    rows = {r["doc"]: r["tokens"] for r in corpus.from_text(got).collect()}
    assert rows[1] == ["call", "+1 (212) 555-0100", "or", "write", "a.b@mail.example.com", "10.0.0.1", "it", "s", "straße", "4111111111111111"]
    assert rows[2] == rows[3] == []


def test_phrases_at_document_edges(spark):
    store = spark.createDataFrame([(1, ["a", "b", "c"]), (2, ["c", "a", "b"]), (3, ["a"]), (4, ["a", "b", "a", "b"])], "doc bigint, tokens array<string>")
    p = spark.createDataFrame([("t", "ab", ["a", "b"]), ("t", "bc", ["b", "c"])], "etype string, entity string, words array<string>")
    got = sorted((r["doc"], r["pos"], r["entity"]) for r in extract.extract_phrases(store, p).collect())
    assert got == [(1, 0, "ab"), (1, 1, "bc"), (2, 1, "ab"), (4, 0, "ab"), (4, 2, "ab")]


def test_build_mentions_keeps_the_surest(spark):
    m = spark.createDataFrame([("x", 1, 0, "a", 0.5), ("x", 1, 0, "b", 0.9), ("y", 1, 0, "a", 0.1)], "etype string, doc bigint, pos int, entity string, conf double")
    got = sorted((r["etype"], r["entity"]) for r in extract.build_mentions(m, m).collect())
    assert got == [("x", "b"), ("y", "a")]


def test_position_gaps(spark):
    df = spark.createDataFrame([([3, 7, 8],), ([],)], "p array<int>").withColumn("g", index.encode_positions(F.col("p")))
    assert [r["g"] for r in df.collect()] == [[3, 4, 1], []]
    assert df.where(index.decode_positions(F.col("g")) != F.col("p")).count() == 0


def test_context_join_equals_array_build(spark):
    store = golden.store(spark)
    a = index.build_context_postings(store, None, 100)
    b = context_join(index.build_term_postings(store), index.build_type_postings(store), 100).select(*a.columns)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_folds(spark):
    m = spark.createDataFrame([("a", 1, 1, 500000), ("a", 1, 1, 250000), ("a", 2, 9, 1000000), ("b", 1, 3, 100000)], "entity string, doc bigint, epos int, mscore bigint")
    score = lambda **k: {r["entity"]: r["score"] for r in scoring.fold(m, **k).collect()}
    assert score() == {"a": 1750000, "b": 100000}
    assert score(unit="occurrence") == {"a": 1500000, "b": 100000}
    assert score(agg="docs") == {"a": 2, "b": 1} and score(agg="max")["a"] == 1000000 and score(agg="count")["a"] == 3
    assert score(agg="top_r")["b"] == 100000.0
    for bad in ({"agg": "none"}, {"unit": "page"}, {"agg": "lift"}):
        with pytest.raises(ValueError):
            scoring.fold(m, **bad)


def test_positions_of_ties(spark):
    df = spark.createDataFrame([(1, 5), (2, 9), (3, 5), (4, 1)], "doc bigint, score bigint")
    assert {r["doc"]: r["position"] for r in ranking.positions(df).collect()} == {2: 1, 1: 2, 3: 3, 4: 4}


def test_salted_fold(spark):
    df = spark.createDataFrame([("hot", i) for i in range(100)] + [("b", 1)], "entity string, mscore bigint")
    assert {r["entity"]: r["score"] for r in relational.salted_fold(df, "entity", F.sum("mscore")).collect()} == {"hot": 4950, "b": 1}


def test_partition_test(spark):
    df = spark.range(10)
    assert relational.is_partition([df.where("id < 4"), df.where("id >= 4")], df)
    assert not relational.is_partition([df.where("id < 5"), df.where("id >= 4")], df)


def test_catalog(spark, tmp_path):
    c = tables.Catalog(spark, str(tmp_path / "c"))
    c.register("a", "term", "a_table", None, 3)
    assert c.lookup("a")["nodes"] == 3 and c.lookup("b") is None
    with pytest.raises(ValueError):
        tables.read_any(spark, "x", "xml")


def test_corpus_data_source(spark, tmp_path):
    (tmp_path / "a.txt").write_text("one two")
    (tmp_path / "b.txt").write_text("three")
    tables.register_corpus_format(spark)
    got = spark.read.format("corpus").load(str(tmp_path)).collect()
    assert sorted(r["text"] for r in got) == ["one two", "three"]


def test_search_language(spark):
    ctx = Engine(golden.store(spark), contexts={"phone": 100})
    got = sqlfront.search_sql(ctx, "search ow20(amazon service #phone) using entity_keyed top 1", "found").collect()
    assert [(r["entity"], r["score"], r["rank"]) for r in got] == [("p8", 2, 1)]
    assert spark.sql("SELECT count(*) FROM found").first()[0] == 1
    for bad in ("FIND x", "SEARCH ow20(a #x) USING magic"):
        with pytest.raises(ValueError):
            sqlfront.search_sql(ctx, bad)


def test_evidence(spark):
    from ctxseek.functions.pattern import parse_query
    from ctxseek.plans.search import dk_local

    ctx = Engine(golden.store(spark))
    found = dk_local(ctx, parse_query("ow20(amazon service #phone)"))
    got = ranking.evidence(ctx, found, "p8", 6).collect()
    assert sorted(r["doc"] for r in got) == [6, 97] and all("amazon" in r["snippet"] and "p8" in r["snippet"] for r in got)


def test_event_log_figures():
    task = lambda stage, ms, sent, read: json.dumps({"Event": "SparkListenerTaskEnd", "Stage ID": stage, "Task Metrics": {"Executor Run Time": ms, "Shuffle Write Metrics": {"Shuffle Bytes Written": sent}, "Shuffle Read Metrics": {"Local Bytes Read": read}}})
    start = json.dumps({"Event": "SparkListenerJobStart", "Stage IDs": [1, 2], "Properties": {"spark.jobGroup.id": "a"}})
    got = metrics.from_event_log([start, task(1, 1000, 5, 0), task(1, 500, 7, 0), task(2, 250, 0, 12), task(3, 100, 0, 0), json.dumps({"Event": "other"})])
    assert got["a"] == {"local_total_s": 1.5, "local_max_s": 1.0, "ship_total_bytes": 12, "ship_max_bytes": 7, "global_s": 0.25}
    assert got[""]["local_total_s"] == 0.1


def test_upserts_of_a_batch_that_comes_again(spark, tmp_path):
    path = str(tmp_path / "answers")
    batch = lambda *rows: spark.createDataFrame(list(rows), "entity string, n bigint")
    now = lambda: {r["entity"]: r["n"] for r in streams.read_answers(spark, path).collect()}
    streams.upsert_answers(batch(("a", 1), ("a", 1), ("b", 5)), 0, path)
    for _ in range(2):
        streams.upsert_answers(batch(("a", 3)), 1, path)
        assert now() == {"a": 5, "b": 5}
    # a crash: files without a mark are passed over, and written anew
    batch(("a", 99)).write.parquet(f"{path}/{streams.VERSION}2")
    (tmp_path / "answers" / f"{streams.VERSION}2" / "_SUCCESS").unlink()
    assert now() == {"a": 5, "b": 5}
    streams.upsert_answers(batch(("b", 1)), 2, path)
    assert now() == {"a": 5, "b": 6}
    for i in range(3, 7):
        streams.upsert_answers(batch(("b", 1)), i, path)
    assert now() == {"a": 5, "b": 10} and streams.versions(spark, path) == [4, 5, 6]


def test_list_lengths_and_bytes(spark):
    ctx = Engine(golden.store(spark)).save("lengths", {"phone": 100}, 2)
    assert ctx.lengths(("amazon", "service", "nowhere")) == {"amazon": 7, "service": 7, "nowhere": 0}
    assert ctx.stored_lengths(("amazon",)) == {} and all(v > 0 for v in metrics.index_bytes(ctx).values())


def test_stray_words_and_phrases_by_brute_force(spark, data):
    """Phrases of any length, with a first word that most of them share."""
    from ctxseek.operators.extract import extract_phrases

    store = spark.createDataFrame([(1, "the a b c the a b d the".split()), (2, ["the"]), (3, [])], "doc bigint, tokens array<string>")
    entries = [("p", e, e.split()) for e in ("the", "the a", "the a b c the", "the a b d", "c the a b d the", "x", "b c")] + [("p", "none", [])]
    got = sorted((r["doc"], r["pos"], r["entity"]) for r in extract_phrases(store, spark.createDataFrame(entries, "etype string, entity string, words array<string>")).collect())
    want = sorted((r["doc"], i, e) for r in store.collect() for _, e, w in entries if w for i in range(len(r["tokens"])) if r["tokens"][i : i + len(w)] == w)
    assert got == want


def test_late_rows_are_dropped(spark, tmp_path):
    schema = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
    batch = lambda *rows: spark.createDataFrame(list(rows), "event_id bigint, ts string, user_id bigint, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    src, out, chk = (str(tmp_path / n) for n in ("in", "out", "chk"))
    for rows in ([(1, "2024-01-01 10:00:00", 1, "a", 1.0, "{}")], [(2, "2024-01-05 10:00:00", 1, "a", 1.0, "{}")], [(3, "2024-01-01 11:00:00", 1, "a", 1.0, "{}")], [(4, "2024-01-09 10:00:00", 1, "a", 1.0, "{}")]):
        batch(*rows).coalesce(1).write.mode("append").parquet(src)
        streams.run_available(streams.event_windows(streams.stream_table(spark, src, spark.read.schema(schema).parquet(src).schema)), out, chk)
    got = {str(r["start"])[:10]: r["n"] for r in spark.read.parquet(out).collect()}
    assert got["2024-01-01"] == 1  # the row of 11:00 came after its window had closed


@pytest.mark.parametrize("name", ["z1_stream_index", "z1_stream_terms", "z1_stream_contexts", "z2_standing", "z8_upsert"])
def test_streams_read_tables_that_are_folders(spark, data, duck, tmp_path, name):
    from ctxseek import catalogue, catalogue_more  # noqa: F401

    spark.read.parquet(f"{data}/documents.parquet").repartition(3, "doc_id").write.parquet(str(tmp_path / "documents.parquet"))
    df = catalogue.QUERIES[name](spark, str(tmp_path))
    want = duck.execute(f"SELECT {', '.join(df.columns)} FROM ({catalogue.SQL[name]})").fetchall()
    assert want and sorted(map(str, map(tuple, df.collect()))) == sorted(map(str, want))


def test_no_batch_yet_is_no_answer(spark, tmp_path):
    (tmp_path / "t.parquet").mkdir()
    docs = streams.table_stream(spark, str(tmp_path), "t", "doc_id bigint, text string")
    got = streams.run_complete(streams.standing_counts(docs, "insult"), str(tmp_path / "out"), str(tmp_path / "state"))
    assert got.columns == ["entity", "n"] and got.count() == 0


def test_hints_pass_all_that_patterns_match(spark):
    words = ["a@b.c", "+1 (212) 555-0100", "10.0.0.1", "4" * 16, "4" * 15, 'token = "ab"', "nation", "nción", "xtion", "abtion\n", "slowly", "only", "Zeit", "klugheit", "", "of", "1" * 17]
    df = spark.createDataFrame([(w,) for w in words], "t string")
    for r in extract.RULES:
        assert df.where(F.col("t").rlike(r.pattern) & ~r.hint(F.col("t"))).count() == 0, r.etype
        assert df.where(F.col("t").rlike(r.pattern)).count() == df.where(r.matches(F.col("t"))).count() > 0, r.etype
