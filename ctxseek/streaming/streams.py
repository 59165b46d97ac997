"""Continuous indexing, standing queries, event windows and a stateful matcher.

Every stream here may be restarted from its checkpoint. Event times are cast to timestamps first,
since watermarks need them with a zone.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ctxseek.operators import index
from ctxseek.operators.extract import with_mentions
from ctxseek.sources.corpus import from_text


def stream_table(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None, glob: str | None = None) -> DataFrame:
    """A stream of the Parquet files that arrive in a folder."""
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    if glob:
        reader = reader.option("pathGlobFilter", glob)
    return reader.parquet(path)


def table_stream(spark: SparkSession, folder: str, name: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    """A stream of a table ``name``.parquet, which may be one file or a folder of files."""
    at = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/{name}.parquet")
    if at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isDirectory():
        return stream_table(spark, f"{folder}/{name}.parquet", schema, files_per_trigger)
    return stream_table(spark, folder, schema, files_per_trigger, f"{name}.parquet")


def run_available(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Process what has arrived into Parquet, stop, and read it."""
    df.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start(path).awaitTermination()
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run_complete(df: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Process what has arrived; a stream whose whole result is kept up to date is written as a version for each batch, the last is read."""
    w = df.writeStream.outputMode("complete").foreachBatch(lambda batch, i: batch.write.mode("overwrite").parquet(f"{path}/{VERSION}{i}"))
    w.option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return read_answers(df.sparkSession, path, df.schema)


#: Beginning of the folder that one batch's version of a table is in.
VERSION = "version="


def versions(spark: SparkSession, path: str) -> list[int]:
    """The numbers of the whole versions at a path, in order; a version counts once its writer has marked it."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return []
    names = [s.getPath() for s in fs.listStatus(at) if s.getPath().getName().startswith(VERSION)]
    done = [p for p in names if fs.exists(spark._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
    return sorted(int(p.getName()[len(VERSION) :]) for p in done)


def read_answers(spark: SparkSession, path: str, schema=None) -> DataFrame:
    """The last whole version of a table that a stream writes; with a schema, no rows while no batch has come."""
    done = versions(spark, path)
    if not done and schema is not None:
        return spark.createDataFrame([], schema)
    return spark.read.parquet(f"{path}/{VERSION}{done[-1]}")


def index_stream(docs: DataFrame, key: str = "doc_id", text: str = "text") -> dict[str, DataFrame]:
    """Term, type and context postings of a stream of documents; narrow, so they append like the batch build."""
    store = with_mentions(from_text(docs, key, text))
    return {"terms": index.build_term_postings(store), "types": index.build_type_postings(store), "contexts": index.build_context_postings(store)}


def standing_counts(docs: DataFrame, etype: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(entity, n): occurrences of a type's things, kept up to date as documents arrive."""
    types = index_stream(docs, key, text)["types"]
    return types.where(F.col("etype") == etype).groupBy("entity").agg(F.count("*").alias("n"))


def list_totals(contexts: DataFrame) -> DataFrame:
    """(etype, term, n, total): length of every context list and sum of its positions, kept up to date. The state has a row for each
    list; the postings themselves, far more than the text, are not stored."""
    return contexts.groupBy("etype", "term").agg(F.count("*").alias("n"), F.sum("pos").alias("total"))


def timed(events: DataFrame, lateness: str = "1 hour") -> DataFrame:
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)


def event_windows(events: DataFrame, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", gap: str = "2 hours", lateness: str = "1 hour") -> DataFrame:
    """(start, end, event_type, n, total): counts by tumbling, sliding or session windows."""
    t = timed(events, lateness)
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    return t.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "event_type", "n", "total")


def enrich(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """A stream joined with a table."""
    return events.join(static, key)


def interval_pairs(left: DataFrame, right: DataFrame, within: str = "10 minutes", lateness: str = "1 hour") -> DataFrame:
    """(user_id, left_id, right_id): events of two streams by one user, the second soon after the first."""
    a = timed(left, lateness).select(F.col("user_id").alias("u1"), F.col("event_id").alias("left_id"), F.col("ts").alias("t1"))
    b = timed(right, lateness).select(F.col("user_id").alias("u2"), F.col("event_id").alias("right_id"), F.col("ts").alias("t2"))
    on = (F.col("u1") == F.col("u2")) & (F.col("t2") > F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr(f"interval {within}"))
    return a.join(b, on).select(F.col("u1").alias("user_id"), "left_id", "right_id")


def dedup_stream(events: DataFrame, key: str = "event_id", lateness: str = "1 hour") -> DataFrame:
    return timed(events, lateness).dropDuplicatesWithinWatermark([key])


def stream_match(events: DataFrame, words: tuple[str, ...], window: int = 20) -> DataFrame:
    """(user_id, entity, n): ordered matches of event types before each ``k``, as events come.

    The state of a user is the last ``window`` - 1 event types, nothing older can match. Events of one
    batch are taken in time order; late ones that arrive in a later batch come after it.
    """
    keep = window - 1

    def run(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        past = list(state.get[0]) if state.exists else []
        frame = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        out: dict[str, int] = {}
        for kind, k in zip(frame["event_type"], frame["k"]):
            counts = [1] + [0] * len(words)  # ordered choices of the words so far
            if k is not None and len(words) == 1:
                counts[1] = sum(p == words[0] for p in past)
            elif k is not None:
                for p in past:
                    for i in range(len(words), 0, -1):
                        if p == words[i - 1]:
                            counts[i] += counts[i - 1]
            if k is not None and counts[-1]:
                out[k] = out.get(k, 0) + counts[-1]
            past = (past + [kind])[-keep:]
        state.update((past,))
        yield pd.DataFrame({"user_id": [key[0]] * len(out), "entity": list(out), "n": list(out.values())})

    rows = events.select("user_id", "ts", "event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    return rows.groupBy("user_id").applyInPandasWithState(run, "user_id bigint, entity string, n bigint", "past array<string>", "append", GroupStateTimeout.NoTimeout)


def upsert_answers(batch: DataFrame, batch_id: int, path: str, keep: int = 3) -> None:
    """For foreachBatch: fold a batch's (entity, n) into the answer table at a path, as a new version named by the batch.

    A batch that comes again finds its version and changes nothing; a crash leaves a version without its mark, which readers pass over
    and the next try writes anew. The last ``keep`` versions stay.
    """
    spark = batch.sparkSession
    done = versions(spark, path)
    if batch_id in done:
        return
    new, before = batch.groupBy("entity").agg(F.sum("n").alias("n")), [v for v in done if v < batch_id]
    if before:
        new = spark.read.parquet(f"{path}/{VERSION}{before[-1]}").unionByName(new).groupBy("entity").agg(F.sum("n").alias("n"))
    new.write.mode("overwrite").parquet(f"{path}/{VERSION}{batch_id}")
    for old in [*before, batch_id][:-keep]:
        gone = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/{VERSION}{old}")
        gone.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(gone, True)
