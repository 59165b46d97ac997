import random

from ctxseek.llm import decontaminate as d
from ctxseek.llm.common import read


def brute_scores(index, items, text):
    """All passages against all segments, every posting opened."""
    words = d.words_of(text)
    best = {}
    for a in range(0, len(words), d.SEGMENT):
        terms = {index.term[w] for w in words[a : a + 2 * d.SEGMENT] if w in index.term}
        score = [0.0] * index.n_segments
        for t in terms:
            for j in range(index.start[t], index.start[t] + index.length[t]):
                score[index.segment[j]] += index.impact[j]
        for s, x in enumerate(score):
            if x >= d.THRESHOLD:
                k = int(index.owner[s])
                best[k] = max(best.get(k, 0), x)
    return {items[k][0]: round(x, 6) for k, x in best.items()}


def test_search_loses_no_hit():
    rnd = random.Random(3)
    vocabulary = [f"w{i}" for i in range(300)] + ["the", "of"] * 40
    items = [(i, " ".join(rnd.choice(vocabulary) for _ in range(rnd.randint(3, 200))) + ". Answer " + str(i)) for i in range(150)]
    index = d.Index(items)
    assert index.n_blocks > 1
    for n in (0, 1, 50, 400, 2000):
        words = [rnd.choice(vocabulary) for _ in range(n)]
        for i in rnd.sample(range(150), 3):
            words += d.words_of(items[i][1])[: rnd.choice([5, 60, 300])] and items[i][1].split()
        text = " ".join(words)
        ids = {k: s for k, s, *_ in index.matches(text, cover=0.0)}
        assert {k: round(s, 6) for k, s in ids.items()} == brute_scores(index, items, text)


def contained(spark, data):
    items = [(r["item_id"], d.words_of(r["text"])) for r in read(spark, data, "benchmark").collect()]
    out = set()
    for r in read(spark, data, "documents").collect():
        text = b" " + b" ".join(d.words_of(r["text"])) + b" "
        out |= {(r["doc_id"], i) for i, w in items if b" " + b" ".join(w) + b" " in text}
    return out


def test_query_finds_every_contained_item(spark, data):
    got = {(r["doc_id"], r["item_id"]) for r in d.query(spark, data).collect()}
    assert contained(spark, data) <= got
    assert len(got) <= len(contained(spark, data)) + 2


def test_altered_and_split_items(spark):
    item = "Which river runs through the old town of the northern valley and meets the sea near a small harbour? The Silver Brook runs there past many mills"
    other = " ".join(f"filler{i}" for i in range(500))
    docs = spark.createDataFrame(
        [(1, other + " " + item.upper().replace(",", ";") + " " + other), (2, other), (3, item.replace("northern", "southern")), (4, " ".join(item.split()[:8])), (5, None), (6, ""), (1, other + " " + item)],
        "doc_id bigint, text string",
    )
    items = spark.createDataFrame([(10, item), (11, None), (12, "")], "item_id bigint, text string")
    got = sorted((r["doc_id"], r["item_id"]) for r in d.leaks(docs, items).collect())
    assert got == [(1, 10), (3, 10)]
    assert sorted(r["doc_id"] for r in d.clean(docs, items).collect()) == [2, 4, 5, 6]
    small = d.leaks(docs, items, limit=40)  # several index blocks
    assert sorted((r["doc_id"], r["item_id"]) for r in small.collect()) == got


def test_edges(edges, wide, empty):
    items = edges.select(edges["doc_id"].alias("item_id"), "text")
    assert d.leaks(empty, items).count() == 0 and d.leaks(edges, items.where("false")).count() == 0
    kept = d.clean(wide, items.where("false"))
    assert kept.columns == wide.columns and kept.count() == wide.count()
    assert d.leaks(edges, items).count() > 0


def test_decoy_before_the_copy():
    """A fragment that scores best but doesn't verify hides no copy elsewhere."""
    question, answer = [f"q{i}" for i in range(40)], [f"a{i}" for i in range(12)]
    long = [f"l{i}" for i in range(180)]
    items = [(1, " ".join(question) + "? " + " ".join(answer)), (2, " ".join(long[:150]) + "? " + " ".join(long[150:]))]
    index = d.Index(items)
    gap = [f"filler{i}" for i in range(900)]
    edited = ["x", *question[1:10], "y", *question[11:20], "z", *question[21:], "u", *answer[1:]]
    for item, decoy, copy in ((1, question + answer[:5], edited), (1, [*question[::-1], *answer[::-1]], edited), (2, long[:60], long)):
        assert [m[0] for m in index.matches(" ".join(gap + copy))] == [item]
        for text in (decoy + gap + copy, copy + gap + decoy, decoy + gap + decoy + gap + copy + gap):
            (got,) = index.matches(" ".join(text))
            assert got[0] == item and got[2] >= d.COVER and got[3] >= d.COVER
            (start,) = [i for i in range(len(text)) if text[i : i + len(copy)] == copy]
            assert start - 2 * d.SEGMENT < got[4] < start + len(copy)
        assert index.matches(" ".join(decoy + gap)) == []
