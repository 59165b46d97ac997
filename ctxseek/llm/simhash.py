"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two 64-bit fingerprints that differ in at most ``radius`` bits lie in balls of half that
radius around a common value. Each distinct fingerprint therefore emits every variant within
half the radius; equal variants meet in one shuffle, neighbours within a variant are verified
by their bit count, and connected components follow from the links.

A variant gathers at most as many fingerprints as its own ball holds (65 for one bit), since
fingerprints are made distinct first: copies never meet in a task, however many there are.

Near copies whose texts share four fifths of their five-word shingles lie farther apart than a ball
reaches; ``representatives`` therefore adds the links of ``similar`` to those of the balls.

Defined cases: null and wordless texts have fingerprint zero and are linked like any other;
repeated rows give one row each; a null id takes part, and a component of null ids only has
a null component; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.llm import similar
from ctxseek.llm.common import few, forget, materialise, own_name, read, stream_rows, type_of, whole_rows

SEED = 42
#: Words in a shingle and bits that linked fingerprints may differ in.
SHINGLE, RADIUS = 3, 2
#: Shingles whose bits are counted at once; bounds the memory of one long text.
BLOCK = 255


def fingerprint(text: str | None, size: int = SHINGLE) -> int:
    """The SimHash of a text: a bit is one if it is set in over half of the shingle hashes."""
    return _fingerprint(similar.words_of(text), size)


def _fingerprint(words: list[bytes], size: int = SHINGLE) -> int:
    if not words:
        return 0
    size = min(size, len(words))
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(b" ".join(s), SEED) for s in zip(*(words[i:] for i in range(size)))], dtype="<u8")
    counts = np.zeros(64, dtype=np.int64)
    for i in range(0, len(hashes), BLOCK):  # as many as a byte can count
        bits = np.unpackbits(hashes[i : i + BLOCK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        counts += np.add.reduce(bits, axis=0, dtype=np.uint8)
    return int(np.packbits(2 * counts > len(hashes), bitorder="little").view("<u8")[0])


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = SHINGLE) -> DataFrame:
    """(key, fp): the fingerprint as a signed 64-bit integer, one row for each row of documents."""

    def make():
        return lambda k, t: [(k, _signed(fingerprint(t, size)))]

    return stream_rows(docs, [F.col(key), F.col(text)], make, f"{key} {type_of(docs, key)}, fp bigint")


def marks_of(docs: DataFrame, text: str = "text") -> list:
    """What a row is known by: the hashes of its text and of all of itself."""
    return [F.xxhash64(F.coalesce(F.col(text), F.lit(""))), F.xxhash64(*whole_rows(docs))]


def sketched(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = SHINGLE) -> DataFrame:
    """(key, fp, bands, sig, text_mark, row_mark): fingerprints with what ``similar`` needs; a wordless text has no bands."""

    def make():
        def step(k, t, *marks):
            words = similar.words_of(t)
            least = similar.sketch(similar.shingle_hashes(words)) if words else None
            yield k, _signed(_fingerprint(words, size)), similar.bands(least) if words else None, similar.signature(least) if words else None, *marks

        return step

    schema = f"{key} {type_of(docs, key)}, fp bigint, bands array<bigint>, sig array<bigint>, text_mark bigint, row_mark bigint"
    return stream_rows(docs, [F.col(key), F.col(text), *marks_of(docs, text)], make, schema)


def _masks(bits: int) -> list[int]:
    """All 64-bit values with at most so many bits set, as signed integers."""
    values = [sum(1 << b for b in chosen) for n in range(bits + 1) for chosen in combinations(range(64), n)]
    return [v - (1 << 64) if v >> 63 else v for v in values]


def links(fps: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(a, b): pairs of distinct fingerprints that connect whatever lies within the radius.

    Within one variant's group every neighbour in sorted order is verified and emitted; for an
    even radius all of a group lie within the radius of each other, so the chain connects them.
    """
    if radius % 2:
        raise ValueError("ball hashing needs an even radius")
    masks = F.array(*(F.lit(m).cast("bigint") for m in _masks(radius // 2)))
    balls = fps.select("fp").distinct().select("fp", F.explode(masks).alias("_m")).select(F.col("fp").bitwiseXOR(F.col("_m")).alias("variant"), "fp")
    w = Window.partitionBy("variant").orderBy("fp")
    met = balls.select("fp", F.lag("fp").over(w).alias("_before")).where(F.col("_before").isNotNull())
    near = met.where(F.bit_count(F.col("fp").bitwiseXOR(F.col("_before"))) <= radius)
    return near.select(F.col("_before").alias("a"), F.col("fp").alias("b")).distinct()


def components(edges: DataFrame, rounds: int = 64) -> DataFrame:
    """(node, root): the smallest node that each node of the links reaches.

    Labels spread along the links, whose number at a node is bounded by the ball, and then jump
    to the label of their label, so that long chains close in few rounds. Every round is a
    written table. Sums run before each shuffle; no link or label comes to the driver.
    """
    both = materialise(edges.union(edges.select("b", "a")).toDF("node", "other").distinct(), "links")
    labels = materialise(both.groupBy("node").agg(F.min("other").alias("m")).select("node", F.least("node", "m").alias("root")), "labels")
    for _ in range(rounds):
        heard = both.join(labels.select(F.col("node").alias("other"), "root"), "other").groupBy("node").agg(F.min("root").alias("heard"))
        stepped = labels.join(heard, "node").select("node", F.col("root").alias("was"), F.least("root", "heard").alias("root"))
        jump = stepped.select(F.col("node").alias("root"), F.col("root").alias("far"))
        # a label that many nodes share is one row on the right; Spark splits the left side where it is uneven
        closed = stepped.join(jump, "root", "left").select("node", "was", F.least("root", F.coalesce("far", "root")).alias("root"))
        new = materialise(closed, "labels")
        moved = not new.where(F.col("was") != F.col("root")).isEmpty()
        forget(labels)
        labels = new
        if not moved:
            break
    else:
        raise RuntimeError("components did not settle; allow more rounds")
    forget(both)
    return labels.select("node", "root")


def similar_roots(own: DataFrame, docs: DataFrame, text: str = "text", radius: int = RADIUS) -> DataFrame:
    """(node, root) of texts that balls link or that are alike; ``own`` is that of ``sketched``, written, and text marks are nodes."""
    per = own.groupBy("text_mark").agg(F.min(F.struct("fp", "bands", "sig")).alias("s"))
    nodes = materialise(per.select(F.col("text_mark").alias("node"), "s.*"), "sketches")
    heads = materialise(nodes.groupBy("fp").agg(F.min("node").alias("head")), "heads")  # one text for each fingerprint
    same = nodes.join(heads, "fp").where(F.col("node") != F.col("head")).select(F.col("head").alias("a"), F.col("node").alias("b"))
    head = lambda at: heads.select(F.col("fp").alias(at), F.col("head").alias(f"_{at}"))
    balls = links(own, radius).join(head("a"), "a").join(head("b"), "b").select(F.col("_a").alias("a"), F.col("_b").alias("b"))
    known = materialise(same.union(balls), "known")

    def shingled(wanted: DataFrame) -> DataFrame:
        chosen = materialise(wanted, "wanted")
        name = own_name(docs, "text_mark")
        texts = docs.withColumn(name, marks_of(docs, text)[0]).join(few(chosen.toDF(name)), name).select(F.col(name).alias("node"), F.col(f"`{text}`").alias("text"))

        def make():
            return lambda node, t: [(node, similar.shingle_hashes(similar.words_of(t)).astype("<u8").tobytes())]

        return stream_rows(texts, [F.col("node"), F.col("text")], make, "node bigint, hashes binary").dropDuplicates(["node"])

    roots = similar.components(nodes.where(F.col("bands").isNotNull()), known, components, shingled)
    for table in (nodes, heads):
        forget(table)
    return roots


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", size: int = SHINGLE, radius: int = RADIUS, alike: bool = False) -> DataFrame:
    """(key, fp, component_id): one row for each row of documents; ``alike`` adds the links of similar shingle sets."""
    own = materialise((sketched if alike else fingerprints)(docs, key, text, size), "fingerprints")
    roots, node = (similar_roots(own, docs, text, radius), "text_mark") if alike else (components(links(own, radius)), "fp")
    least = materialise(own.groupBy(node).agg(F.min(key).alias("least")), "least")
    placed = least.join(roots, least[node] == roots["node"], "left").select(node, "least", F.coalesce("root", node).alias("root"))
    smallest = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    found = placed.join(smallest, "root").select(node, "component_id")
    return own.join(found, node).select(key, "fp", "component_id")


def representatives(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents, one of each component: that of the smallest id, ties by text and row; a null id comes last.

    A row is known by the hashes of its text and of itself, so that neither null ids nor texts that share an
    id are taken for one. Repeated rows count as copies, so one of them stays. Only the marks of rows that go, and of rows that
    occur again, meet the documents.
    """
    own = materialise(sketched(docs, key, text), "fingerprints")
    roots = similar_roots(own, docs, text)
    least = own.groupBy("text_mark").agg(F.min(F.struct(F.col(key).isNull().alias("none"), F.col(key).alias("id"), "text_mark", "row_mark")).alias("first"))
    placed = least.join(roots, least["text_mark"] == roots["node"], "left").select("first", F.coalesce("root", "text_mark").alias("root"))
    stay = placed.groupBy("root").agg(F.min("first").alias("first")).select("first.text_mark", "first.row_mark", F.lit(True).alias("stays"))
    rows = own.groupBy("text_mark", "row_mark").agg(F.count("*").alias("n"))
    fates = rows.join(stay.hint("shuffle_hash"), ["text_mark", "row_mark"], "left").where(F.col("stays").isNull() | (F.col("n") > 1))
    fates = materialise(fates.select("text_mark", "row_mark", F.coalesce("stays", F.lit(False)).alias("stays")), "fates")
    names = [own_name(docs, c) for c in ("text_mark", "row_mark")]
    marked = docs.withColumns(dict(zip(names, marks_of(docs, text))))
    kept = marked.join(few(fates.select("text_mark", "row_mark").toDF(*names)), names, "left_anti").select(*whole_rows(docs))
    again = fates.where("stays").select("text_mark", "row_mark").toDF(*names)
    if again.isEmpty():
        return kept
    return kept.unionByName(marked.join(few(again), names, "left_semi").dropDuplicates(names).select(*whole_rows(docs)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(read(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
