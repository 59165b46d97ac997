"""URL filters: longest-match rules first, then segmented words and multinomial naive Bayes.

Host names are parted into words by a unigram Viterbi search over a lexicon that counts the hosts of each word.
A naive Bayes model over segmented host and path tokens, counted over all pages, gives the verdict where no rule
fits. A page's class while it is trained is that of its rule; else a listed word makes it one to block; else it has
the mean of its host's pages that have a class so far, and none to block where there are none.

Lexicon, splits and token counts are tables that names and pages are joined with, so that nothing is cut off at
any size. Pages with equal host and path are one row until the end.

Defined cases: a null url or one without ``://`` has an empty host and path and gets the verdict
of the class priors; repeated rows are judged each for itself; empty tables give an empty table;
further columns are ignored.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import ascii_lower, forget, materialise, read, stream_rows

#: Fixed values: (host, path, verdict) of the rules.
RULES = (
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
)
#: Words that label a page as one to block while the model is trained.
BLOCK_WORDS = frozenset(
    "casino pills spam viagra cialis porn xxx sex adult escort betting bet bets gambling poker slots jackpot loan loans payday replica warez crack torrent pharmacy hack scam phish malware ads adserver tracker track".split()
)
#: Further words of names, so that joined names can be parted before any is seen alone.
COMMON_WORDS = frozenset(
    "cheap free win best online buy shop store farm news blog mail home page site web world money cash credit bank deal deals sale click link top hot new my the get go now live game games play video photo music book travel hotel health food tech data cloud code dev app mobile car auto home".split()
)
#: Hosts that a word of the lexicon needs, counts that given words start with, and parts of one that log odds are rounded to.
MIN_HOSTS, GIVEN_COUNT, MICRO = 3, 50, 1_000_000
_TOKEN = re.compile(r"[^\W\d_]+")


def parse(url: str):
    """(host, path) Columns: what follows the first ``://``, parted at the first ``/``, ``?`` or ``#``."""
    url = F.col(url)
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"\A([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"\A[^/?#]*([^?#]*)", 1)
    return F.coalesce(ascii_lower(host), F.lit("")), F.coalesce(path, F.lit(""))


def ruled(pages: DataFrame, url: str = "url") -> DataFrame:
    """The pages with host, path, rule and the rule's verdict, in DataFrame functions."""
    host, path = parse(url)
    out = pages.withColumn("host", host).withColumn("path", path)
    rule = verdict = F.lit(None).cast("string")
    for h, p, v in sorted(RULES, key=lambda r: len(r[0]) + len(r[1])):  # the longest is asked first
        fits = ((F.col("host") == h) | F.col("host").endswith(f".{h}")) & F.col("path").startswith(p)
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return out.withColumn("rule", rule).withColumn("_ruled", verdict)


GIVEN = BLOCK_WORDS | COMMON_WORDS


def split_name(name: str, counts: dict[str, int], total: int) -> list[str]:
    """The likeliest split of a name into words, by the counts of those that it holds; unknown words cost more with every letter."""
    total = max(total, 1)
    log = {w: math.log(c / total) for w, c in counts.items()}
    unknown, lengths = math.log(1.0 / total), sorted({len(w) for w in counts} | {1})
    best, back = [0.0], [0]
    for i in range(1, len(name) + 1):
        x, at = -math.inf, i - 1
        for n in lengths:
            if n > i:
                break
            w = name[i - n : i]
            if n == 1 or w in log:
                y = best[i - n] + log.get(w, unknown - 2.3 * n)
                if y > x:
                    x, at = y, i - n
        best.append(x)
        back.append(at)
    out, i = [], len(name)
    while i:
        out.append(name[back[i] : i])
        i = back[i]
    merged: list[str] = []
    for w in reversed(out):  # neighbouring unknown letters make one unknown word
        if merged and w not in log and merged[-1] not in log:
            merged[-1] += w
        else:
            merged.append(w)
    return merged


def runs(text: str | None) -> list[str]:
    """Runs of letters."""
    return _TOKEN.findall((text or "").lower())


def joins_given(name: str) -> bool:
    """Whether a name is nothing but two or more given words of three letters or more."""
    whole = [True] + [False] * len(name)
    for i in range(1, len(name) + 1):
        whole[i] = any(whole[i - n] and name[i - n : i] in _LONG_GIVEN for n in _GIVEN_LENGTHS if n <= i and not (n == i == len(name)))
    return whole[-1]


_LONG_GIVEN = frozenset(w for w in GIVEN if len(w) >= 3)
_GIVEN_LENGTHS = sorted({len(w) for w in _LONG_GIVEN})


def distinct_urls(parsed: DataFrame) -> DataFrame:
    """(host, path, n, ruled): pages of equal host and path as one row."""
    return parsed.groupBy("host", "path").agg(F.count("*").alias("n"), F.max("_ruled").alias("ruled"))


def lexicon(urls: DataFrame) -> DataFrame:
    """(word, c): in how many hosts each letter run occurs, and given words.

    A word of fewer than ``MIN_HOSTS`` hosts and one that given words make up are no entries, so that a joined name is not taken
    for a word of its own.
    """

    def make():
        return lambda host: [(w, joins_given(w)) for w in set(runs(host))]

    words = stream_rows(urls.select("host").distinct(), [F.col("host")], make, "word string, joined boolean")
    counts = words.groupBy("word", "joined").agg(F.count("*").alias("c")).where((F.col("c") >= MIN_HOSTS) & ~F.col("joined")).select("word", "c")
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    given = urls.sparkSession.createDataFrame([(w, max(GIVEN_COUNT, total // 2000)) for w in sorted(GIVEN)], "word string, c bigint")
    return counts.unionByName(given).groupBy("word").agg(F.sum("c").alias("c"))


def splits(urls: DataFrame, words: DataFrame) -> DataFrame:
    """(name, parts): every letter run of a host, parted; ``words`` is a written lexicon.

    A name's substrings of the lengths that words have meet the lexicon; each name then needs only the words that it holds.
    """
    facts = words.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("total"), F.sort_array(F.collect_set(F.length("word"))).alias("lengths")).first()
    total, lengths = facts["total"], list(facts["lengths"])  # one number for each length of a word

    names = stream_rows(urls.select("host").distinct(), [F.col("host")], lambda: lambda host: [(w,) for w in set(runs(host))], "name string").distinct()

    def make():
        return lambda name: ((name, s) for s in {name[i : i + n] for n in lengths if n <= len(name) for i in range(len(name) - n + 1)} | {""})

    subs = stream_rows(names, [F.col("name")], make, "name string, word string")
    held = subs.join(words, "word", "left").groupBy("name").agg(F.collect_list(F.when(F.col("c").isNotNull(), F.struct("word", "c"))).alias("held"))

    def cut():
        return lambda name, found: [(name, split_name(name, {x["word"]: x["c"] for x in found}, total))]

    return stream_rows(held, [F.col("name"), F.col("held")], cut, "name string, parts array<string>")


def tokens(urls: DataFrame, parted: DataFrame) -> DataFrame:
    """(host, path, token) with repeats: the words of a host's names and the letter runs of a path."""

    def make():
        return lambda host, path: [*((host, path, "h", w) for w in runs(host)), *((host, path, "p", w) for w in runs(path))]

    rows = stream_rows(urls, [F.col("host"), F.col("path")], make, "host string, path string, side string, name string")
    words = rows.where("side = 'h'").join(parted, "name").select("host", "path", F.explode(F.transform("parts", lambda w: F.concat(F.lit("h:"), w))).alias("token"))
    return words.unionByName(rows.where("side = 'p'").select("host", "path", F.concat(F.lit("p:"), "name").alias("token")))


def classes(urls: DataFrame, found: DataFrame) -> DataFrame:
    """(host, path, n, bad): the share of each row's pages that count as ones to block, from 0 to 1."""
    listed = found.where(F.substring("token", 3, 1 << 30).isin(*sorted(BLOCK_WORDS))).select("host", "path", F.lit(1.0).alias("listed")).distinct()
    own = F.when(F.col("ruled") == "block", 1.0).when(F.col("ruled") == "allow", 0.0).otherwise(F.col("listed"))
    known = urls.join(listed, ["host", "path"], "left").select("host", "path", "n", own.alias("own"))
    hosts = known.where(F.col("own").isNotNull()).groupBy("host").agg(F.round(F.sum(F.col("own") * F.col("n")) / F.sum("n"), 6).alias("mean"))
    return known.join(hosts, "host", "left").select("host", "path", "n", F.coalesce("own", "mean", F.lit(0.0)).alias("bad"))


def log_odds(classed: DataFrame, found: DataFrame) -> DataFrame:
    """(host, path, odds): log odds of block against allow in millionths, by counts of all pages' tokens with one added."""
    pages = classed.agg(F.coalesce(F.sum(F.col("n") * F.col("bad")), F.lit(0.0)).alias("b"), F.coalesce(F.sum(F.col("n") * (1 - F.col("bad"))), F.lit(0.0)).alias("g")).first()
    prior = round(MICRO * math.log((pages["b"] + 1) / (pages["g"] + 1)))
    weighed = found.join(classed, ["host", "path"])
    counts = weighed.groupBy("token").agg(F.round(F.sum(F.col("n") * F.col("bad")), 4).alias("b"), F.round(F.sum(F.col("n") * (1 - F.col("bad"))), 4).alias("g"))
    counts = materialise(counts, "tokens")
    sums = counts.agg(F.coalesce(F.sum("b"), F.lit(0.0)).alias("b"), F.coalesce(F.sum("g"), F.lit(0.0)).alias("g"), F.count("*").alias("v")).first()
    of = lambda c: F.log((F.col(c) + 1) / F.lit(sums[c] + sums["v"] + 1))
    ratio = counts.select("token", F.round(MICRO * (of("b") - of("g"))).cast("bigint").alias("ratio"))
    summed = found.join(ratio, "token").groupBy("host", "path").agg(F.sum("ratio").alias("ratio"))
    return classed.select("host", "path").join(summed, ["host", "path"], "left").select("host", "path", (F.lit(prior) + F.coalesce("ratio", F.lit(0))).alias("odds"))


def judge(pages: DataFrame, key: str = "page_id", url: str = "url") -> DataFrame:
    """(key, host, path, rule, verdict, odds) of every page."""
    parsed = ruled(pages.select(key, url), url)
    urls = materialise(distinct_urls(parsed), "urls")
    words = materialise(lexicon(urls), "lexicon")
    found = materialise(tokens(urls, splits(urls, words)), "url-tokens")
    classed = materialise(classes(urls, found), "url-classes")
    odds = materialise(log_odds(classed, found), "url-odds")
    for table in (urls, words, found, classed):
        forget(table)
    verdict = F.coalesce("_ruled", F.when(F.col("odds") > 0, "block").otherwise("allow"))
    return parsed.join(odds, ["host", "path"]).select(key, "host", "path", "rule", verdict.alias("verdict"), (F.col("odds") / MICRO).alias("odds"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(read(spark, sf_dir, "pages"))
