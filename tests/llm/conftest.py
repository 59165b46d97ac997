import pytest

#: Texts that every operator must stand: nulls, empties, ties, repeats, no blanks, other scripts, controls.
EDGES = [
    (1, None), (2, ""), (3, " \n\t "), (None, "null id text"), (None, None), (4, "same same same"), (4, "same same same"), (5, "x" * 70000), (6, "ab1 " * 20000),
    (7, "naïve Straße 日本語 🙂 \u00a0 end"), (8, "It's they're I'll 123abc  \n\n  !!??"), (9, "\x00\x1f\x7f\u2028odd"), (10, "a"), (11, "same same same"),
]


@pytest.fixture(scope="session")
def edges(spark):
    return spark.createDataFrame(EDGES, "doc_id bigint, text string")


@pytest.fixture(scope="session")
def wide(edges):
    """The same with columns whose names operators use themselves."""
    from pyspark.sql import functions as F

    out = edges.withColumn("lang", F.lit("en")).withColumn("source", F.lit("s")).withColumn("n_chars", F.length("text").cast("bigint"))
    for c in ("fp", "blob", "spans", "score", "_n", "_own", "_spans", "_blob", "_stay", "variant", "label", "toxic", "quality", "a.b"):
        out = out.withColumn(c, F.lit(7))
    return out


@pytest.fixture(scope="session")
def empty(edges):
    return edges.where("false")
