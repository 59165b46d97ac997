"""Stored lists: bucketed tables, their catalog, and plain readers and writers."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of a row group of a list: small enough that the statistics of a sorted list skip most of it, and the distinct words of
#: one that a Bloom filter is made for.
ROW_GROUP, GROUP_WORDS = 4 << 20, 50_000
#: Bytes of texts whose lists make one bucket: the sort of a bucket's rows then fits a task's memory, where a few buckets of a large corpus
#: would spill many times the texts' bytes to disk.
BUCKET_BYTES = 4 << 20
#: Stored lists are compressed with this codec, whose files are smaller than those of Spark's default.
CODEC = "zstd"
#: Fixed value: the formats that ``read_any`` and ``write_any`` know.
FORMATS = ("parquet", "orc", "json", "csv", "text")


def read_any(spark: SparkSession, path: str, fmt: str = "parquet", schema=None, **options) -> DataFrame:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}")
    reader = spark.read.format(fmt).options(**({"header": True} if fmt == "csv" else {}) | options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_any(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists", **options) -> None:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt!r}")
    df.write.format(fmt).options(**({"header": True} if fmt == "csv" else {}) | options).mode(mode).save(path)


def write_partitioned(df: DataFrame, path: str, columns: list[str], mode: str = "overwrite") -> None:
    """A folder for each value of the columns, so that filters on them skip folders."""
    df.write.partitionBy(*columns).mode(mode).parquet(path)


def _list_writer(df: DataFrame, parts: tuple[str, ...] = ()):
    """A writer of sorted lists: small row groups, a Bloom filter on the words of word lists, a folder for each value of ``parts``.

    Context lists are parted by type and sorted by word, so that the statistics of their row groups are enough."""
    w = df.write.option("compression", CODEC)
    w = w.option("parquet.block.size", ROW_GROUP) if "tokens" not in df.columns else w
    if "term" in df.columns and not parts:
        w = w.option("parquet.bloom.filter.enabled#term", "true").option("parquet.bloom.filter.expected.ndv#term", str(GROUP_WORDS))
    return w.partitionBy(*parts) if parts else w


def write_doc_partitioned(df: DataFrame, table: str, p: int, order=("term", "doc", "pos"), dealt: bool = False, parts: tuple[str, ...] = (), mode: str = "overwrite") -> None:
    """Buckets by document: exactly one file for each and each value of ``parts``, in list order.

    dealt: the frame comes from a table with the same buckets and is not dealt out again.
    """
    _list_writer(df if dealt else df.repartition(p, "doc"), parts).bucketBy(p, "doc").sortBy(*order).mode(mode).saveAsTable(table)


def write_entity_partitioned(df: DataFrame, table: str, p: int, order=("term", "doc", "epos", "pos"), mode: str = "overwrite") -> None:
    """A folder for each type and buckets by thing: a thing's postings share a bucket, so joins and folds need no exchange."""
    _list_writer(df.repartition(p, "entity"), ("etype",)).bucketBy(p, "entity").sortBy(*order).mode(mode).saveAsTable(table)


def buckets_for(df: DataFrame, least: int) -> int:
    """How many buckets the lists of a corpus get, from the bytes of its files; no fewer than ``least``."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(least, -(-size // BUCKET_BYTES))


def release(spark: SparkSession) -> None:
    """Have shuffle files deleted that nothing refers to; else they stay until the driver happens to collect its garbage."""
    gc.collect()
    spark._jvm.System.gc()


def write_bucketed(df: DataFrame, table: str, p: int, key: str, mode: str = "overwrite") -> None:
    """Any table in buckets of a key, sorted by it, for joins without an exchange."""
    df.repartition(p, key).write.bucketBy(p, key).sortBy(key).mode(mode).saveAsTable(table)


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the session names for intermediate tables; a temporary one only where the session is local and names none."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("a cluster needs spark.checkpoint.dir, a folder that all its machines share")
        root = tempfile.mkdtemp(prefix="ctxseek-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder."""
    return f"{scratch_root(spark)}/ctxseek-{label}-{uuid.uuid4().hex}"


CATALOG = T.StructType(
    [T.StructField(n, t) for n, t in (("name", T.StringType()), ("kind", T.StringType()), ("location", T.StringType()), ("half_window", T.IntegerType()), ("nodes", T.IntegerType()), ("version", T.StringType()))]
)


class Catalog:
    """What is built, where, with which window and how many nodes; a small appended Parquet table."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def register(self, name: str, kind: str, location: str, half_window: int | None = None, nodes: int | None = None, version: str = "1") -> None:
        row = self.spark.createDataFrame([(name, kind, location, half_window, nodes, version)], CATALOG)
        row.write.mode("append").parquet(self.path)

    def entries(self) -> DataFrame:
        return self.spark.read.schema(CATALOG).parquet(self.path)

    def lookup(self, name: str):
        """The entry of a name, or None."""
        return self.entries().where(F.col("name") == name).first()


def index_sizes(sizes: dict[str, DataFrame]) -> DataFrame:
    """(index, rows, percent): rows of each list and their share of the first one's."""
    names = list(sizes)
    counted = None
    for i, n in enumerate(names):
        one = sizes[n].agg(F.count("*").alias("rows")).select(F.lit(n).alias("index"), F.lit(i).alias("_i"), "rows")
        counted = one if counted is None else counted.unionByName(one)
    base = counted.where("_i = 0").select(F.col("rows").alias("_base"))
    return counted.crossJoin(F.broadcast(base)).select("index", "rows", F.round(100 * F.col("rows") / F.col("_base"), 4).alias("percent"))


def read_texts(spark: SparkSession, path: str) -> DataFrame:
    """(doc, path, text): whole text files of a folder in any store that Spark reads."""
    files = spark.read.text(path, wholetext=True).select(F.input_file_name().alias("path"), F.col("value").alias("text"))
    return files.select(F.xxhash64("path").alias("doc"), "path", "text")


def register_corpus_format(spark: SparkSession) -> None:
    """A data source ``corpus``: text files of a folder as (doc, path, text), one partition for each file.

    For folders that every executor can open; ``read_texts`` reaches any store."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.folder = options["path"]

        def partitions(self):
            import os

            return [InputPartition((i, os.path.join(self.folder, n))) for i, n in enumerate(sorted(os.listdir(self.folder)))]

        def read(self, partition):
            i, path = partition.value
            with open(path, encoding="utf-8", errors="replace") as f:
                yield i, path, f.read()

    class Corpus(DataSource):
        @classmethod
        def name(cls):
            return "corpus"

        def schema(self):
            return "doc bigint, path string, text string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Corpus)
