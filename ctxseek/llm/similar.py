"""Links between texts that share four fifths of their five-word shingles.

Texts whose shingle sets have a Jaccard similarity near 0.8 differ in some ten of 64 fingerprint
bits, beyond any ball that can be emitted. Here each text also has a min-wise sketch. Its
values make bands, which are shuffled, and a signature of a few bits for each value. Members of a band
that are not of one component yet meet some centres of the band at a time, a pair in the first band only
that it shares; pairs whose signatures agree well enough are then decided by the shingles themselves.

Texts are distinct before they meet, a band's centres come from partial choices, and members join
them row by row, so no group is gathered in a task. Groups of copies are of one component after few centres;
only members that stay in different components are all compared.

Defined cases: a wordless text has no sketch and no link here; a text with fewer than five words has
its whole word sequence as one shingle; texts are told apart by the 64-bit hashes that name them.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.llm.common import forget, materialise, stream_rows

#: Words in a shingle and the similarity from which texts count as near copies.
SHINGLE, SIMILAR = 5, 0.8
#: Values in a sketch, bands, and values in a band: a pair at 0.8 meets with a chance of 0.998.
VALUES, BANDS, ROWS = 256, 20, 6
#: Bits of a value in the signature, the lowest of them, and standard errors that signatures may lie beyond what a pair at
#: the similarity is expected to differ by.
BITS, LOWEST, ERRORS = 4, 9, 3.0
#: Centres of a band in the first round, and in one round at most; there are as many rounds as it takes.
CENTRES, MORE, MOST_CENTRES = 1, 6, 512
SEED = 42
#: Shingle hashes that are permuted at once; bounds the memory of one long text.
BLOCK = 1 << 11

_drawn = np.random.default_rng(SEED).integers(1, 1 << 31, size=(2, VALUES), dtype=np.uint32)
_FACTOR, _SHIFT = _drawn[0] * np.uint32(2) + np.uint32(1), _drawn[1]
_PLANE = VALUES // 64
MET = ("band", "at", "node", "bands", "sig", "weight")


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingle_hashes(words: list[bytes], size: int = SHINGLE) -> np.ndarray:
    """The distinct hashes of a text's shingles, in order."""
    size = min(size, len(words))
    digest = xxhash.xxh64_intdigest
    seen = {digest(b" ".join(s), SEED) for s in zip(*(words[i:] for i in range(size)))} if size else ()
    return np.sort(np.fromiter(seen, dtype=np.uint64, count=len(seen)))


def sketch(hashes: np.ndarray) -> np.ndarray:
    """The least of all shingle hashes under each permutation of 32-bit numbers."""
    least = np.full(VALUES, np.iinfo(np.uint32).max, dtype=np.uint32)
    short = (hashes >> np.uint64(32)).astype(np.uint32)
    for i in range(0, len(short), BLOCK):
        block = short[i : i + BLOCK, None] * _FACTOR
        block += _SHIFT
        np.minimum(least, block.min(axis=0), out=least)
    return least


def bands(least: np.ndarray) -> list[int]:
    """One signed 64-bit key for each band of a sketch."""
    raw, width = least.astype("<u4").tobytes(), 4 * ROWS
    keys = (xxhash.xxh64_intdigest(raw[b * width : (b + 1) * width], b) for b in range(BANDS))
    return [k - (1 << 64) if k >> 63 else k for k in keys]


def signature(least: np.ndarray) -> list[int]:
    """``BITS`` bits of every value, as planes of signed 64-bit integers, one plane for each bit."""
    planes = [np.packbits((least >> np.uint32(LOWEST + i) & np.uint32(1)).astype(np.uint8), bitorder="little").view("<i8") for i in range(BITS)]
    return np.concatenate(planes).tolist()


def differing(a, b):
    """How many values of two signatures differ, as a Column."""
    total = F.lit(0)
    for i in range(_PLANE):
        parts = [F.get(a, F.lit(i + j * _PLANE)).bitwiseXOR(F.get(b, F.lit(i + j * _PLANE))) for j in range(BITS)]
        total = total + F.bit_count(reduce(lambda x, y: x.bitwiseOR(y), parts))
    return total


def first_shared(a, b):
    """The first place at which two arrays of bands agree, as a Column."""
    return F.coalesce(*(F.when(F.get(a, F.lit(i)) == F.get(b, F.lit(i)), F.lit(i)) for i in range(BANDS)))


def most_differing(similar: float = SIMILAR) -> int:
    """Differing values of signatures beyond which a pair at the similarity hardly ever lies."""
    p = (1 - 0.5**BITS) * (1 - similar)
    return math.ceil(VALUES * p + ERRORS * math.sqrt(VALUES * p * (1 - p)))


def alike(a: bytes, b: bytes, similar: float = SIMILAR) -> bool:
    """Whether two texts' packed shingle hashes have the similarity."""
    x, y = np.frombuffer(a, dtype="<u8"), np.frombuffer(b, dtype="<u8")
    if min(len(x), len(y)) < similar * max(len(x), len(y)) - 1e-9:
        return False
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both >= similar * (len(x) + len(y) - both) - 1e-9


def meetings(nodes: DataFrame) -> DataFrame:
    """(band, at, node, bands, sig, weight): the bands of two or more texts and their places; weight counts all that a text meets."""
    keyed = nodes.select("node", F.posexplode("bands").alias("at", "band"))
    sizes = keyed.groupBy("band").agg(F.count("*").alias("size")).where("size > 1")
    shared = materialise(keyed.join(sizes.hint("shuffle_hash"), "band"), "shared")
    weights = shared.groupBy("node").agg(F.sum("size").alias("weight")).join(nodes.select("node", "bands", "sig"), "node")
    met = materialise(shared.join(weights, "node").select(*MET), "meetings")
    forget(shared)
    return met


def verified(pairs: DataFrame, held: DataFrame, similar: float = SIMILAR) -> DataFrame:
    """Those pairs (a, b) whose shingle hashes, (node, hashes), have the similarity."""
    left = held.select(F.col("node").alias("a"), F.col("hashes").alias("ha"))
    right = held.select(F.col("node").alias("b"), F.col("hashes").alias("hb"))
    both = pairs.join(left.hint("shuffle_hash"), "a").join(right.hint("shuffle_hash"), "b")

    def verify():
        return lambda a, b, ha, hb: [(a, b)] if alike(ha, hb, similar) else []

    return stream_rows(both, [F.col(c) for c in ("a", "b", "ha", "hb")], verify, "a bigint, b bigint")


def components(nodes: DataFrame, known: DataFrame, close: Callable, shingled: Callable, similar: float = SIMILAR) -> DataFrame:
    """(node, root) over the known links (a, b) and those of texts that meet in a band and are alike.

    ``nodes`` has node, bands and sig; ``close`` turns links into (node, root); ``shingled`` gives (node, hashes) of
    some nodes' texts. A round compares some centres of each band with all its members of other components; then the
    centres leave the band. A band is done once its members are of one component or have all been centres, so that
    no two members in different components stay uncompared in the first band that they share. Rounds take ever more centres: the members that meet most,
    which link a group at once, and those of the band's smallest components, after which what is left is one.
    """
    met = meetings(nodes)
    if met.isEmpty():
        return close(known)
    left, roots, held, n, most = met.withColumn("root", F.col("node")), None, None, CENTRES, most_differing(similar)
    while True:
        place = lambda *order: F.row_number().over(Window.partitionBy("band").orderBy(*order, F.desc("weight"), "node"))
        first = lambda df, p: df.withColumn("place", p).where(F.col("place") <= n).select("band", "node", "bands", "sig", "root")
        chosen = first(left, place())
        if roots is not None:
            sizes = left.groupBy("band", "root").agg(F.count("*").alias("size"))
            chosen = chosen.union(first(left.join(sizes.hint("shuffle_hash"), ["band", "root"]), place("size"))).dropDuplicates(["band", "node"])
        centres = materialise(chosen.toDF("band", "centre", "their_bands", "their_sig", "theirs"), "centres")
        here = first_shared(F.col("bands"), F.col("their_bands")) == F.col("at")
        close_by = (F.col("root") != F.col("theirs")) & (differing(F.col("sig"), F.col("their_sig")) <= most) & here
        across = left.join(centres.hint("shuffle_hash"), "band").where(close_by)
        pairs = materialise(across.select(F.least("node", "centre").alias("a"), F.greatest("node", "centre").alias("b")).distinct(), "pairs")
        if held is None:
            held = materialise(shingled(left.select("node").distinct()), "shingles")
        near = materialise(verified(pairs, held, similar), "near")
        if roots is None:
            roots = close(known.union(near))
        elif not near.isEmpty():
            roots = close(roots.select(F.col("root").alias("a"), F.col("node").alias("b")).union(near))
        gone = centres.select("band", F.col("centre").alias("node"))
        rest = left.drop("root").join(gone.hint("shuffle_hash"), ["band", "node"], "left_anti")
        placed = rest.join(roots, "node", "left").select(*MET, F.coalesce("root", "node").alias("root"))
        mixed = placed.groupBy("band").agg(F.min("root").alias("low"), F.max("root").alias("high")).where("low < high").select("band")
        before, left = left, materialise(placed.join(mixed.hint("shuffle_hash"), "band", "left_semi"), "open")
        for table in (before, centres, pairs, near):
            forget(table)
        if left.isEmpty():
            break
        n = min(MORE * n, MOST_CENTRES)
    for table in (left, met, held):
        forget(table)
    return roots
