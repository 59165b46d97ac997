import random

import xxhash
from pyspark.sql import functions as F

from ctxseek.llm import similar, simhash
from ctxseek.llm.common import read


def plain(text):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words, w = [], ""
    for c in t + " ":
        if c in "\x20\x09\x0a\x0b\x0c\x0d":
            words += [w] if w else []
            w = ""
        else:
            w += c
    if not words:
        return 0
    s = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [" ".join(words)]
    h = [xxhash.xxh64_intdigest(x.encode(), 42) for x in s]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def shingle_set(text, size=5):
    words = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").encode().split()
    size = min(size, len(words))
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)} if words else set()


def jaccard(a, b):
    a, b = shingle_set(a), shingle_set(b)
    return len(a & b) / len(a | b) if a | b else 0.0


def sketch_of(text):
    return similar.sketch(similar.shingle_hashes(similar.words_of(text)))


def brute_near(texts):
    """component of each (id, text): links of two bits, and links of texts that meet in a band and are alike."""
    sets = {t: shingle_set(t) for _, t in texts}
    met = {}
    for t in sets:
        for k in set(similar.bands(sketch_of(t))) if sets[t] else ():
            met.setdefault(k, []).append(t)
    pairs = {(a, b) for ts in met.values() for i, a in enumerate(ts) for b in ts[:i]}
    near = {(plain(a), plain(b)) for a, b in pairs if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])}
    return brute([(k, plain(t)) for k, t in texts], near)


def brute(fps, near=()):
    """component of each (id, fp): smallest id within reach over links of two bits and given ones."""
    distinct = sorted(set(f for _, f in fps))
    root = {f: f for f in distinct}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, a in enumerate(distinct):
        for b in distinct[:i]:
            if bin(a ^ b).count("1") <= 2:
                root[find(a)] = find(b)
    for a, b in near:
        root[find(a)] = find(b)
    least = {}
    for k, f in fps:
        if k is not None:
            least[find(f)] = min(k, least.get(find(f), k))
    return sorted(((k, f, least.get(find(f))) for k, f in fps), key=str)


def test_fingerprints(spark, data, edges):
    docs = read(spark, data, "documents").select("doc_id", "text").unionByName(edges)
    for r in docs.collect():
        assert simhash.fingerprint(r["text"]) == plain(r["text"])


def test_hash_is_sparks_own(spark):
    r = spark.sql("SELECT xxhash64('a b c') AS h").first()["h"]
    assert r & (1 << 64) - 1 == xxhash.xxh64_intdigest(b"a b c", 42)


def test_query_equals_brute_force(spark, data):
    got = sorted(((r["doc_id"], int(r["fingerprint"], 16), r["component_id"]) for r in simhash.query(spark, data).collect()), key=str)
    want = brute([(r["doc_id"], plain(r["text"])) for r in read(spark, data, "documents").collect()])
    assert got == want


def test_chains_and_balls(spark):
    rnd = random.Random(5)
    fps = []
    for c in range(30):
        f = rnd.getrandbits(64)
        for _ in range(rnd.randint(1, 12)):
            fps.append((len(fps), f))
            for _ in range(rnd.choice([0, 1, 2, 2, 3])):
                f ^= 1 << rnd.randrange(64)
    signed = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for _, f in fps], "fp bigint")
    edges = simhash.links(signed)
    for r in edges.collect():
        assert bin((r["a"] ^ r["b"]) & (1 << 64) - 1).count("1") <= 2
    roots = {r["node"]: r["root"] for r in simhash.components(edges).collect()}
    groups = {}
    for k, f in fps:
        s = f - (1 << 64) if f >> 63 else f
        groups.setdefault(roots.get(s, s), []).append(k)
    want = {}
    for k, f, c in brute(fps):
        want.setdefault(c, []).append(k)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


def test_edges(spark, edges, wide, empty):
    got = simhash.near_duplicates(edges).collect()
    want = brute([(r["doc_id"], plain(r["text"])) for r in edges.collect()])
    assert sorted(((r["doc_id"], r["fp"] & (1 << 64) - 1, r["component_id"]) for r in got), key=str) == want
    assert simhash.near_duplicates(empty).count() == 0
    kept = simhash.representatives(wide)
    assert kept.columns == wide.columns
    ids = [r["doc_id"] for r in kept.select("doc_id").collect()]
    assert len(ids) == len(set(ids)) == len({c for *_, c in want})
    assert simhash.representatives(wide.where(F.lit(False))).count() == 0


def test_near_copies(spark, data):
    """Every pair of four fifths common shingles is linked, edits of a few words included, and nothing else is."""
    rnd = random.Random(3)
    vocabulary = [f"w{i}" for i in range(3000)]
    texts = []
    for _ in range(12):
        base = [rnd.choice(vocabulary) for _ in range(rnd.randint(80, 500))]
        texts.append(" ".join(base))
        for _ in range(4):
            copy = list(base)
            for _ in range(max(1, len(base) // 80)):
                copy[rnd.randrange(len(copy))] = rnd.choice(vocabulary)
            texts.append(" ".join(copy).upper())
    rows = [*enumerate(texts), *((r["doc_id"] + 1000, r["text"]) for r in read(spark, data, "documents").collect())]
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), alike=True).collect()}
    assert got == {k: c for k, _, c in brute_near(rows)}
    for i in range(0, len(texts), 5):
        for j in range(i + 1, i + 5):
            if jaccard(texts[i], texts[j]) >= 0.85:
                assert got[i] == got[j]
    sets = {k: shingle_set(t) for k, t in rows}
    bits = {k: plain(t) for k, t in rows}
    for k, c in got.items():
        if k != c and sets[k]:
            others = [o for o in got if o != k and got[o] == c]
            assert any(jaccard_of(sets[k], sets[o]) >= 0.8 or bin(bits[k] ^ bits[o]).count("1") <= 2 for o in others)


def jaccard_of(a, b):
    return len(a & b) / len(a | b) if a | b else 0.0


def test_all_links_of_the_table(spark, data):
    """Against all pairs, at four fifths and more: recall of the links at least 0.95, and of the given texts no other link."""
    texts = {r["doc_id"]: r["text"] for r in read(spark, data, "documents").collect()}
    sets = {k: shingle_set(t) for k, t in texts.items()}
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(read(spark, data, "documents"), alike=True).collect()}
    keys = sorted(k for k in sets if sets[k])
    true = [(a, b) for i, a in enumerate(keys) for b in keys[:i] if jaccard_of(sets[a], sets[b]) >= 0.8]
    assert true and sum(got[a] == got[b] for a, b in true) >= 0.95 * len(true)


def test_signatures_follow_jaccard(spark):
    rnd = random.Random(8)
    rows, want = [], []
    for share in (0.5, 0.8, 0.95):
        a = [f"a{rnd.randrange(10**6)}" for _ in range(600)]
        b = a[: int(600 * share)] + [f"b{i}" for i in range(600 - int(600 * share))]
        a, b = " ".join(a), " ".join(b)
        rows.append((similar.signature(sketch_of(a)), similar.signature(sketch_of(b))))
        want.append(jaccard(a, b))
        x, y = (similar.shingle_hashes(similar.words_of(t)).tobytes() for t in (a, b))
        assert similar.alike(x, y) == (jaccard(a, b) >= 0.8) and similar.alike(x, x)
    got = spark.createDataFrame(rows, "a array<bigint>, b array<bigint>").select(similar.differing(F.col("a"), F.col("b")).alias("d")).collect()
    for r, j in zip(got, want):
        assert abs(r["d"] / similar.VALUES - 0.9375 * (1 - j)) < 0.1
    assert 60 < similar.most_differing() < 80


def star(n, seed=9):
    """A text of 300 words and n copies of it with six other words each: alike to it, but hardly to each other."""
    rnd = random.Random(seed)
    base = [f"s{rnd.randrange(10**6)}" for _ in range(300)]
    texts = [" ".join(base)]
    for _ in range(n):
        copy = list(base)
        for at in rnd.sample(range(300), 6):
            copy[at] = f"e{rnd.randrange(10**6)}"
        texts.append(" ".join(copy))
    return [*enumerate(texts)]


def test_stars_of_copies(spark):
    """Members of a band that are alike are linked, whichever they are, in groups of any size."""
    for n in (100, 1000):
        rows = star(n)
        got = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(spark.createDataFrame(rows, "doc_id bigint, text string"), alike=True).collect()}
        assert got == {k: c for k, _, c in brute_near(rows)}
        alike = [k for k, t in rows if jaccard(rows[0][1], t) >= 0.8]
        assert len(alike) > n // 2 and sum(got[k] == got[0] for k in alike) >= 0.99 * len(alike)


def test_survivors_by_component(spark):
    """Neither null ids nor texts that share an id are taken for one document."""
    a, b, c, d = (" ".join(f"{x}{i}" for i in range(60)) for x in "abcd")
    rows = [(None, a), (None, b), (1, c), (1, d), (None, c), (None, a), (2, d), (1, d)]
    kept = simhash.representatives(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted(((r["doc_id"], r["text"]) for r in kept), key=str) == sorted([(None, a), (None, b), (1, c), (1, d)], key=str)
