"""Typed mentions: rules, dictionaries of one or several words, and a trained classifier.

Rule and one-word dictionary types are decided token by token inside the token array, so that a
document store with its mentions is made without any shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.operators.relational import small
from ctxseek.sources.corpus import tokens_of


@dataclass(frozen=True)
class Rule:
    """A type whose instances are the tokens that a whole-token pattern matches. ``hint`` is a cheap test that every such token
    passes; patterns are tried only on what passes it."""

    etype: str
    pattern: str
    hint: Callable[[Column], Column] | None = None

    def matches(self, t: Column) -> Column:
        ok = t.rlike(self.pattern)
        return ok if self.hint is None else self.hint(t) & ok


def holds(*parts: str) -> Callable[[Column], Column]:
    """The hint that a token has one of some parts."""

    def test(t: Column) -> Column:
        ok = F.contains(t, F.lit(parts[0]))
        for part in parts[1:]:
            ok = ok | F.contains(t, F.lit(part))
        return ok

    return test


#: The rule types of the text corpora and the words of the small dictionary.
RULES = (
    Rule("email", "^.*@.*$", holds("@")),
    Rule("phone", r"^\+1 \(.*$", holds("+1 (")),
    Rule("ipaddr", r"^[0-9]{1,3}(\.[0-9]{1,3}){3}$", holds(".")),
    Rule("card", "^[0-9]{16}$", lambda t: t.between("0", ":") & (F.length(t) >= 16)),
    Rule("secret", '^token = ".*$', holds('token = "')),
    Rule("suffixnoun", "^.{2,}(tion|ción|keit)$", holds("tion", "ción", "keit")),
    Rule("suffixadv", "^.{2,}(ly|ment|heit)$", holds("ly", "ment", "heit")),
)
INSULTS = ("stupid", "idiot", "pathetic", "worthless")
LICENSES = {
    "mit": "released under the mit license",
    "apache-2": "licensed under the apache license version 2 0",
    "gpl-3": "this work is licensed under the gnu general public license version 3",
    "cc-by-nc": "licensed under cc by nc 4 0",
}
#: Words of an entry that must agree before all of it is compared, and labels that the classifier type takes at most.
PREFIX, MOST_LABELS = 3, 1000


def with_mentions(store: DataFrame, rules=RULES, words: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """The store with ``mentions``, array<struct<etype, pos, entity, conf>>, by rules and small word lists."""
    words = {"insult": INSULTS} if words is None else words
    one = lambda etype, x: F.struct(F.lit(etype).alias("etype"), x["i"].alias("pos"), x["t"].alias("entity"), F.lit(1.0).alias("conf"))

    def maybe(x):
        ok = F.lit(False)
        for r in rules:
            ok = ok | (r.hint(x) if r.hint else x.rlike(r.pattern))
        for w in words.values():
            ok = ok | x.isin(*w)
        return ok

    # cheap tests find the few tokens that can have a type at all; only those are asked for each type
    hits = F.array_compact(F.transform("tokens", lambda t, i: F.when(maybe(t), F.struct(t.alias("t"), i.alias("i")))))

    def found(x):
        kinds = [F.when(r.matches(x["t"]), one(r.etype, x)) for r in rules]
        kinds += [F.when(x["t"].isin(*w), one(e, x)) for e, w in words.items()]
        return F.array_compact(F.array(*kinds))

    return store.withColumn("mentions", F.flatten(F.transform(hits, found)))


def extract_rules(tokens: DataFrame, rules=RULES) -> DataFrame:
    """(etype, doc, pos, entity, conf) of the rule types from token rows."""
    hits = F.array_compact(F.array(*(F.when(r.matches(F.col("term")), F.lit(r.etype)) for r in rules)))
    return tokens.select(F.explode(hits).alias("etype"), "doc", "pos", F.col("term").alias("entity"), F.lit(1.0).alias("conf"))


def extract_dictionary(tokens: DataFrame, entries: DataFrame) -> DataFrame:
    """Mentions of one-word entries; ``entries`` is (etype, term, entity)."""
    return tokens.join(small(entries), "term").select("etype", "doc", "pos", "entity", F.lit(1.0).alias("conf"))


def _prefixes(k: int):
    """array<bigint>: the hash of the k words from every position on."""
    return F.transform(F.sequence(F.lit(0), F.size("tokens") - k), lambda i: F.xxhash64(F.slice("tokens", i + 1, F.lit(k))))


def extract_phrases(store: DataFrame, phrases: DataFrame) -> DataFrame:
    """Mentions of entries of several words, at their first word; ``phrases`` is (etype, entity, words array<string>).

    Hashes of the first ``PREFIX`` words (of all, where there are fewer) meet in a join; only where they agree is the hash of the
    whole entry compared, inside the document's array. A frequent first word thus makes no candidates by itself.
    """
    n = F.size("words")
    k = F.least(n, F.lit(PREFIX))
    entries = phrases.where(n > 0).select("etype", "entity", n.alias("n"), F.xxhash64("words").alias("h"), k.alias("k"), F.xxhash64(F.slice("words", F.lit(1), k)).alias("g"))
    hits = None
    for k in range(1, PREFIX + 1):
        own = entries.where(F.col("k") == k).drop("k")
        places = store.where(F.size("tokens") >= k).select("doc", F.posexplode(_prefixes(k)).alias("pos", "g"))
        one = places.join(small(own), "g").drop("g")
        hits = one if hits is None else hits.unionByName(one)
    by_doc = hits.groupBy("doc").agg(F.collect_list(F.struct("pos", "etype", "entity", "n", "h")).alias("c"))
    whole = lambda c: (c["pos"] + c["n"] <= F.size("tokens")) & (F.xxhash64(F.slice("tokens", c["pos"] + 1, c["n"])) == c["h"])
    checked = store.select("doc", "tokens").join(by_doc, "doc").select("doc", F.explode(F.filter("c", whole)).alias("m"))
    return checked.select("m.etype", "doc", "m.pos", "m.entity", F.lit(1.0).alias("conf"))


def license_phrases(spark) -> DataFrame:
    rows = ", ".join(f"('license', '{k}', split('{v}', ' '))" for k, v in LICENSES.items())
    return spark.sql(f"SELECT * FROM VALUES {rows} AS t(etype, entity, words)")


def passage_phrases(items: DataFrame) -> DataFrame:
    """Benchmark items as a dictionary of long entries."""
    from ctxseek.sources.corpus import token_array

    return items.select(F.lit("passage").alias("etype"), F.col("item_id").cast("string").alias("entity"), token_array(F.col("text")).alias("words"))


def trigram_counts(store: DataFrame, label: str = "lang") -> DataFrame:
    """(label, gram, n): counts of character trigrams of all words, by the document's label."""
    words = store.select(F.col(label).alias("label"), F.explode("tokens").alias("term")).where(F.col("term").rlike(r"^\p{L}+$"))
    padded = F.concat(F.lit("^"), F.col("term"), F.lit("$"))
    grams = words.groupBy("label", "term").count().select(
        "label", "count", F.explode(F.transform(F.sequence(F.lit(1), F.length(padded) - 2), lambda i: F.substring(padded, i, F.lit(3)))).alias("gram")
    )
    return grams.groupBy("label", "gram").agg(F.sum("count").alias("n"))


def extract_classifier(store: DataFrame, label: str = "lang", margin: float = 6.0) -> DataFrame:
    """Words whose likeliest language is not their document's: naive Bayes over character trigrams.

    Every distinct word is scored once; confidence is the rounded posterior of the likeliest language.
    """
    counts = trigram_counts(store, label)
    total = counts.groupBy("label").agg(F.sum("n").alias("total"), F.count("*").alias("kinds"))
    words = store.select(F.explode("tokens").alias("term")).where(F.col("term").rlike(r"^\p{L}{4,}$")).distinct()
    padded = F.concat(F.lit("^"), F.col("term"), F.lit("$"))
    grams = words.select("term", F.explode(F.transform(F.sequence(F.lit(1), F.length(padded) - 2), lambda i: F.substring(padded, i, F.lit(3)))).alias("gram"))
    if total.limit(MOST_LABELS + 1).count() > MOST_LABELS:
        raise ValueError(f"more than {MOST_LABELS} labels")
    by_label = grams.crossJoin(F.broadcast(total))  # one row for each label, counted above
    scored = by_label.join(counts, ["label", "gram"], "left").groupBy("term", "label").agg(
        F.round(F.sum(F.log((F.coalesce("n", F.lit(0)) + 1) / (F.col("total") + F.lit(20000)))), 6).alias("score")
    )
    top = scored.groupBy("term").agg(
        F.max_by("label", F.struct("score", "label")).alias("best"),
        F.map_from_entries(F.collect_list(F.struct("label", "score"))).alias("scores"),
        F.max("score").alias("most"),
    )
    # which words stray is decided for each word and label that occur together; tokens meet only the words that do
    seen = store.select(F.col(label).alias("label"), F.explode("tokens").alias("term")).where(F.col("term").rlike(r"^\p{L}{4,}$")).distinct()
    conf = F.round(1 / F.aggregate(F.map_values("scores"), F.lit(0.0), lambda a, x: a + F.exp(x - F.col("most"))), 6)
    strays = seen.join(top, "term").where((F.col("best") != F.col("label")) & (F.col("most") - F.element_at("scores", F.col("label")) >= margin)).select("label", "term", conf.alias("conf"))
    places = store.select("doc", F.col(label).alias("label"), F.posexplode("tokens").alias("pos", "term"))
    return places.join(small(strays), ["label", "term"]).select(F.lit("strayword").alias("etype"), "doc", "pos", F.col("term").alias("entity"), "conf")


def build_mentions(*parts: DataFrame) -> DataFrame:
    """All parts as one list; a place has one mention of a type, the surest and then the first by name."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    best = out.groupBy("etype", "doc", "pos").agg(F.max_by(F.struct("entity", "conf"), F.struct("conf", "entity")).alias("b"))
    return best.select("etype", "doc", "pos", "b.entity", "b.conf", F.xxhash64("etype", "b.entity").alias("entity_id"))


def type_stats(mentions: DataFrame) -> DataFrame:
    """(etype, n, docs, instances, top_share): how frequent a type is, and its largest instance's share."""
    per = mentions.groupBy("etype", "entity").agg(F.count("*").alias("n"))
    a = per.groupBy("etype").agg(F.sum("n").alias("n"), F.count("*").alias("instances"), F.max("n").alias("top"))
    d = mentions.groupBy("etype").agg(F.countDistinct("doc").alias("docs"))
    return a.join(d, "etype").select("etype", "n", "docs", "instances", F.round(F.col("top") / F.col("n"), 6).alias("top_share"))


def dedup_exact(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The documents, the smallest id of each exact text; hashes are summed before they are shuffled."""
    h = F.sha2(F.coalesce(F.col(text), F.lit("")), 256)
    keep = docs.groupBy(h.alias("_h")).agg(F.min(key).alias("_k"))
    return docs.join(keep, (docs[key] == keep["_k"]) & (h == keep["_h"]), "left_semi")


def tokens(store: DataFrame) -> DataFrame:
    return tokens_of(store)
