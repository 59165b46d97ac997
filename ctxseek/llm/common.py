"""Shared parts of the training-data operators: Arrow row streams, scratch tables, table reading."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ctxseek.functions.shipping import ship_package
from ctxseek.sources.tables import scratch_root

#: Rows that one Arrow batch carries into a Python worker; bounds the worker's memory for long texts.
ROWS_PER_BATCH = 512
#: Bytes of strings and binaries after which an output batch is handed over.
FLUSH_BYTES = 4 << 20
#: Rows of two or three numbers each that are broadcast at most: some 12 MB.
FEW_ROWS = 500_000


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def stream_rows(
    df: DataFrame, columns: list, make: Callable[[], Callable[..., Iterable[tuple] | None]], schema: str | T.StructType
) -> DataFrame:
    """Run a per-row Python function over Arrow batches without any shuffle.

    ``make()`` is called once in each task and returns a function of the selected
    columns' values; the function yields zero or more output tuples. An attribute
    ``finish`` of the returned function, if any, is called at the end of the task
    and yields last tuples (a task's own sums). Output goes out in batches of
    bounded bytes, so one very long text never meets many others in memory.
    """
    spark = df.sparkSession
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > ROWS_PER_BATCH:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(ROWS_PER_BATCH))
    ship_package(spark)
    struct = schema if isinstance(schema, T.StructType) else T._parse_datatype_string(schema)
    arrow = to_arrow_schema(struct)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        rows: list[tuple] = []
        size = 0

        def pack() -> pa.RecordBatch:
            cells = list(zip(*rows))
            return pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(cells, arrow)], schema=arrow)

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                for out in step(*row) or ():
                    rows.append(out)
                    size += sum(len(v) for v in out if isinstance(v, (str, bytes)))
                if size > FLUSH_BYTES or len(rows) >= 4096:
                    yield pack()
                    rows, size = [], 0
        for out in getattr(step, "finish", tuple)():
            rows.append(out)
            if len(rows) >= 65536:
                yield pack()
                rows = []
        if rows:
            yield pack()

    # plain names, since mapInArrow looks its input columns up by name
    named = [(F.col(c) if isinstance(c, str) else c).alias(f"c{i}") for i, c in enumerate(columns)]
    return df.select(*named).mapInArrow(run, struct)


def whole_rows(df: DataFrame) -> list:
    """All columns of a frame by name, whatever characters the names hold."""
    return [F.col(f"`{c.replace('`', '``')}`") for c in df.columns]


def own_name(df: DataFrame, label: str) -> str:
    """A column name that the frame doesn't have."""
    name = f"_{label}"
    while name in df.columns:
        name = f"_{name}"
    return name


def type_of(df: DataFrame, column: str) -> str:
    return df.schema[column].dataType.simpleString()


def materialise(df: DataFrame, label: str) -> DataFrame:
    """Write a DataFrame to the shared scratch folder and read it back, which cuts its lineage."""
    path = f"{scratch_root(df.sparkSession)}/ctxseek-{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def few(df: DataFrame, rows: int = FEW_ROWS) -> DataFrame:
    """A written table of a few numbers a row, marked for broadcast if it has at most so many rows, else for a shuffle."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df.hint("shuffle_hash")


def forget(df: DataFrame) -> None:
    """Delete the table behind ``materialise``; nothing may read it afterwards."""
    path = getattr(df, "_scratch_path", None)
    if path:
        jvm = df.sparkSession._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        target.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def ascii_lower(column):
    return F.translate(column, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
