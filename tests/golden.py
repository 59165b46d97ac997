"""The worked example: two words, a phone after them, in a corpus of a hundred documents."""

TERMS = {
    "amazon": [(2, 12), (6, 17), (9, 34), (9, 257), (56, 55), (64, 5), (97, 45)],
    "service": [(6, 18), (9, 36), (56, 56), (68, 56), (75, 56), (97, 47), (97, 200)],
}
PHONES = [(6, 23, "p8"), (6, 323, "p10"), (9, 45, "p86"), (97, 50, "p8")]


def lists(spark):
    """(tokens, mentions) as rows."""
    t = [(k, d, p) for k, ps in TERMS.items() for d, p in ps]
    m = [("phone", d, p, e, 1.0) for d, p, e in PHONES]
    return spark.createDataFrame(t, "term string, doc bigint, pos int"), spark.createDataFrame(m, "etype string, doc bigint, pos int, entity string, conf double")


def store(spark):
    """The same as a document store: other positions are filled with other words."""
    docs: dict[int, dict[int, str]] = {}
    for k, ps in TERMS.items():
        for d, p in ps:
            docs.setdefault(d, {})[p] = k
    mentions: dict[int, list] = {}
    for d, p, e in PHONES:
        docs.setdefault(d, {})[p] = e
        mentions.setdefault(d, []).append(("phone", p, e, 1.0))
    rows = [(d, [at.get(i, f"w{i}") for i in range(max(at) + 3)], mentions.get(d, [])) for d, at in sorted(docs.items())]
    return spark.createDataFrame(rows, "doc bigint, tokens array<string>, mentions array<struct<etype:string,pos:int,entity:string,conf:double>>")
