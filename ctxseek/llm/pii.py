"""Personal data by weak supervision, in DataFrame functions only.

Base rules give spans that always stay. Further kinds of candidates are judged: labelers (shape,
gazetteer, context, embedding, variety) vote for, against or not at all on every candidate, base ones
included; expectation-maximisation over the counts of vote patterns, a table of fixed size, estimates
how reliable each labeler is. Names, addresses, dates of birth and access keys come from wide patterns (two capitalised
words, any date, any long run of key letters with a digit) that gazetteers and the words before them speak for or against;
and a logistic span classifier is trained on the posteriors. Its weights go back into the plan as plain expressions.

Defined cases: null and empty texts have no spans; repeated rows are judged each for itself; null ids
are kept; empty tables give an empty table; further columns are ignored.
"""

from __future__ import annotations

import math
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import materialise, read

#: Base patterns. They are written so that a match attempt never runs back over a long
#: run: possessive loops, and a start only where a run starts or the last match has ended.
_LOCAL = "A-Za-z0-9._%+-"
PATTERNS = {
    "email": rf"(?:(?<![{_LOCAL}])|\G)[{_LOCAL}]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){13,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Gazetteers of titles, given names and street words, and what a capitalised word looks like.
_TITLES = "Mr|Mrs|Ms|Miss|Dr|Prof|Herr|Frau|Mme|Mlle|Sr|Sra|Srta|Don"
GIVEN_NAMES = (
    "James|Mary|John|Patricia|Robert|Jennifer|Michael|Linda|William|Elizabeth|David|Barbara|Richard|Susan|Joseph|Jessica|Thomas|Sarah|Charles|Karen|"
    "Daniel|Nancy|Matthew|Lisa|Anthony|Betty|Mark|Margaret|Paul|Sandra|Andrew|Ashley|Anna|Peter|Laura|Emma|Jean|Marie|Pierre|Claire|Hans|Klaus|Petra|"
    "Ursula|Stefan|Carlos|Carmen|Juan|Pedro|Alice|Bob|Jane|George|Helen|Henry|Julia|Lucas|Sofia"
)
_STREETS = "Street|St|Avenue|Ave|Road|Rd|Lane|Ln|Boulevard|Blvd|Drive|Court|Ct|Way|Square|Terrace"
_CAPITAL = r"[A-Z][a-z\xDF-\x{24F}]{1,}+"
#: Further candidates of the method: many more places than are personal data; the votes decide.
EXTRA = {
    "tel": r"(?<![0-9+])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[.-][0-9]{4}(?![0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "mail": r"(?<![A-Za-z0-9._-])[A-Za-z0-9._-]{2,}+\x20?[\[(]at[\])]\x20?[A-Za-z0-9.-]{4,}+",
    "name": rf"(?<![A-Za-z\xC0-\x{{24F}}])(?:(?:{_TITLES})\.?\x20(?:{_CAPITAL}\x20)?{_CAPITAL}|{_CAPITAL}\x20{_CAPITAL})(?![a-z\xDF-\x{{24F}}])",
    "address": rf"(?<![A-Za-z0-9])(?:[0-9]{{1,5}}\x20(?:{_CAPITAL}\x20){{1,3}}(?:{_STREETS})|[0-9]{{1,4}},?\x20(?:rue|avenue|boulevard|place|calle)\x20(?:d[eu]s?\x20)?(?:la\x20)?{_CAPITAL}|{_CAPITAL}(?:stra\xDFe|strasse|weg|platz|allee)\x20[0-9]{{1,4}})(?![A-Za-z0-9])",
    "date": r"(?<![0-9./-])(?:[0-9]{1,2}[./-][0-9]{1,2}[./-](?:19|20)[0-9]{2}|(?:19|20)[0-9]{2}-[0-9]{2}-[0-9]{2})(?![0-9./-]?[0-9])",
    "key": r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*+[0-9])[A-Za-z0-9+/_-]{20,}+={0,2}",
}
KINDS = (*PATTERNS, *EXTRA)
#: A character without which a kind can't match; texts without it skip the pattern.
NEEDS = {"email": "@", "ip": ".", "phone": "+", "ssn": "-", "mail": "at"}
#: Words before a name, an address or a date that speak for it; elsewhere such words say nothing.
NEAR_WORDS = {
    "name": r"(?i)\b(name|named|contact|dear|signed|sincerely|regards|patient|customer|employee|born|by|from|met|mit|herr|frau|nombre|nom)\b[^.!?]*$",
    "address": r"(?i)\b(address|adresse|live|lives|living|ship|deliver|visit|wohnt|resid\w*|direcci\xF3n|located|at)\b[^.!?]*$",
    "date": r"(?i)(born|birth|dob|geboren|geburts|naissance|n\xE9e?\b|nacid|nacimiento)",
    "key": r"(?i)(passw(or)?d|secret|token|api_?key|access|bearer|credential|private)[^.!?]*$",
}
#: How access keys of known issuers begin.
KEY_STARTS = "AKIA|ASIA|AIza|ghp_|gho_|glpat-|xox[abp]-|sk-|eyJ"
#: Gazetteers of domain ends, calling codes and account countries.
DOMAINS = "com org net edu gov io info de fr es uk eu it nl".split()
CALLING = "1 33 34 39 44 49 31 41 43".split()
COUNTRIES = "DE FR ES GB IT NL BE AT CH IE PT".split()
#: Words before a span that speak for it and against it.
FOR_WORDS = r"(?i)(phone|call|tel|mobile|fax|contact|mail|write|reach|ssn|social|card|visa|iban|account|whatsapp)"
AGAINST_WORDS = r"(?i)(version|isbn|order|serial|ref|invoice|build|figure|chapter|range|sku)"
CONTEXT = 40
#: Votes that each labeler is held to have cast rightly before any is seen, on either class.
PRIOR = 30.0
LABELERS = ("shape", "gazetteer", "context", "embedded", "variety")


def _spans(text: str, kind: str):
    """array<struct<start, end, value>> of a pattern's matches; code points, end exclusive."""
    pattern = F.lit({**PATTERNS, **EXTRA}[kind])
    t = F.col(text)
    found = F.regexp_extract_all(t, pattern, F.lit(0))
    gaps = F.split(t, {**PATTERNS, **EXTRA}[kind], -1)
    empty = F.array().cast("array<struct<start:int,end:int,value:string>>")
    placed = F.aggregate(
        F.arrays_zip(found.alias("m"), F.slice(gaps, F.lit(1), F.size(found)).alias("g")),
        F.struct(empty.alias("out"), F.lit(0).alias("at")),
        lambda acc, x: F.struct(
            F.array_append(acc["out"], F.struct((acc["at"] + F.length(x["g"])).alias("start"), (acc["at"] + F.length(x["g"]) + F.length(x["m"])).alias("end"), x["m"].alias("value"))).alias("out"),
            (acc["at"] + F.length(x["g"]) + F.length(x["m"])).alias("at"),
        ),
        lambda acc: acc["out"],
    )
    asked = t.rlike({**PATTERNS, **EXTRA}[kind])
    if kind in NEEDS:
        asked = (F.instr(t, NEEDS[kind]) > 0) & asked
    return F.when(asked, placed).otherwise(empty)


def _digits(value):
    return F.regexp_replace(value, "[^0-9]", "")


def _luhn(digits):
    back = F.reverse(digits)
    double = lambda i: F.when(i % 2 == 1, F.substring(back, i, F.lit(1)).cast("int")).otherwise(F.element_at(F.array(*(F.lit(x) for x in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9))), F.substring(back, i, F.lit(1)).cast("int") + 1))
    return F.aggregate(F.sequence(F.lit(1), F.length(digits)), F.lit(0), lambda a, i: a + double(i)) % 10 == 0


def _valid(kind: str, value):
    """What a base match must pass besides its pattern."""
    if kind == "ip":
        part = lambda p: F.regexp_replace(p, "^0+(?=.)", "")
        return F.forall(F.split(value, r"\."), lambda p: (F.length(part(p)) < 3) | ((F.length(part(p)) == 3) & (part(p) <= "255")))
    if kind == "card":
        n = F.length(_digits(value))
        return F.when((n >= 14) & (n <= 19), _luhn(_digits(value))).otherwise(False)
    if kind == "phone":
        n = F.length(_digits(value))
        return (n >= 10) & (n <= 15)
    return F.lit(True)


def _votes(kind: str, text: str, s):
    """struct of the labelers' votes on a candidate: 1 for, -1 against, 0 none."""
    value, digits = s["value"], _digits(s["value"])
    yes, no, none = F.lit(1), F.lit(-1), F.lit(0)
    before = F.when(s["start"] > 0, F.substring(F.col(text), F.greatest(s["start"] - CONTEXT + 1, F.lit(1)), F.least(s["start"], F.lit(CONTEXT)))).otherwise("")
    after = F.substring(F.col(text), s["end"] + 1, F.lit(1))
    shape = {
        "ssn": F.when(value.rlike("^(000|666|9)|-00-|-0000$"), no).otherwise(yes),
        "tel": F.when(value.rlike(r"^\([0-9]{3}\)|^([0-9]{3})([.-])[0-9]{3}\2"), yes).otherwise(no),
        "iban": F.when(F.length(F.regexp_replace(value, " ", "")).between(15, 34), yes).otherwise(no),
        "mail": F.when(value.rlike(r"\.[A-Za-z]{2,}$"), yes).otherwise(no),
        "name": F.when(value.rlike(rf"^(?:{_TITLES})\b"), yes).otherwise(none),
        "address": F.when(value.rlike(r"^[0-9]+|[0-9]+$"), yes).otherwise(no),
        "key": F.when(value.rlike("[A-Za-z]"), none).otherwise(no),
        "date": F.when(value.rlike(r"^[0-9]{4}-(0[1-9]|1[0-2])-(0[1-9]|[12][0-9]|3[01])$|^(0?[1-9]|[12][0-9]|3[01])[./-](0?[1-9]|[12][0-9]|3[01])[./-]"), none).otherwise(no),
    }.get(kind, F.when(_valid(kind, value), yes).otherwise(no))
    ends = "|".join(DOMAINS)
    gazetteer = {
        "email": F.when(value.rlike(rf"(?i)\.({ends})$"), yes).otherwise(none),
        "mail": F.when(value.rlike(rf"(?i)\.({ends})$"), yes).otherwise(no),
        "phone": F.when(value.rlike(rf"^\+({'|'.join(CALLING)})"), yes).otherwise(none),
        "tel": F.when(value.rlike(r"^\(?[2-9]"), none).otherwise(no),
        "iban": F.when(F.substring(value, 1, 2).isin(COUNTRIES), yes).otherwise(no),
        "card": F.when(value.rlike("^(4|5[1-5]|3[47]|6)"), yes).otherwise(none),
        "name": F.when(value.rlike(rf"\b(?:{GIVEN_NAMES})\b"), yes).otherwise(no),
        "address": F.when(value.rlike(rf"(?:{_STREETS})$|stra\xDFe|strasse|allee|^[0-9]+,? ?(?:rue|calle|avenue|boulevard)"), yes).otherwise(none),
        "key": F.when(value.rlike(f"^({KEY_STARTS})"), yes).otherwise(none),
        "date": F.when(value.rlike("(19[0-9]{2}|200[0-9])"), none).otherwise(no),
    }.get(kind, none)
    speaks = F.when(before.rlike(NEAR_WORDS.get(kind, FOR_WORDS)), yes)
    # a name, an address, a date or a key has no context of its own kind more often than not, which speaks against it
    context = speaks.otherwise(no) if kind in NEAR_WORDS else speaks.when(before.rlike(AGAINST_WORDS), no).otherwise(none)
    embedded = F.when(F.substring(before, -1, 1).rlike("[A-Za-z0-9]") | after.rlike("[A-Za-z0-9]"), no).otherwise(none)
    variety = F.when(F.size(F.array_distinct(F.split(F.when(F.length(digits) > 0, digits).otherwise(value), ""))) <= 2, no).otherwise(none)
    return [v.cast("int").alias(n) for v, n in zip((shape, gazetteer, context, embedded, variety), LABELERS)]


def candidates(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, spans): every candidate as struct<start, kind, end, votes...>; kind is its number as listed.

    A base candidate that fails its check has a vote against from ``shape``: it is no span, but an
    example of what is no personal data.
    """
    clean = docs.select(key, F.coalesce(F.col(text), F.lit("")).alias("_t"))
    raw = clean.select(key, "_t", *(_spans("_t", k).alias(f"_{k}") for k in KINDS))

    def judged(kind: str):
        return F.transform(F.col(f"_{kind}"), lambda s: F.struct(s["start"].alias("start"), F.lit(KINDS.index(kind)).alias("kind"), s["end"].alias("end"), *_votes(kind, "_t", s)))

    return raw.select(key, F.array_sort(F.concat(*(judged(k) for k in KINDS))).alias("spans"))


def pattern_counts(found: DataFrame) -> list:
    """Counts of (kind, votes): at most one row for each kind and each of 3 to the power of the labelers."""
    rows = found.where(F.size("spans") > 0).select(F.explode("spans").alias("s"))
    return rows.groupBy("s.kind", *(f"s.{n}" for n in LABELERS)).count().collect()


def label_model(patterns: list[tuple[int, tuple[int, ...], int]], rounds: int = 60) -> list[float]:
    """Posterior that each pattern's spans are personal data; EM over each labeler's votes by class.

    Verified base kinds start high, failed ones low, others at the sum of their votes.
    """
    # verified base spans lean to one side, failed ones to the other, in log odds
    lean = [(2.0 if v[0] > 0 else -2.0) if k < len(PATTERNS) else 0.0 for k, v, _ in patterns]
    post = [1 / (1 + math.exp(-(1.5 * x or 0.8 * sum(v)))) for (_, v, _), x in zip(patterns, lean)]
    m = len(LABELERS)
    for _ in range(rounds):
        mass = [1.0, 1.0]
        seen = [[{-1: 0.5, 0: 0.5, 1: 0.5} for _ in range(m)] for _ in range(2)]
        for j in range(m):  # a vote against is held to be likelier on what is no personal data
            seen[0][j][-1] += PRIOR
            seen[1][j][1] += PRIOR
        for (_, v, c), p in zip(patterns, post):
            for y, share in ((0, 1 - p), (1, p)):
                mass[y] += c * share
                for j in range(m):
                    seen[y][j][v[j]] += c * share
        new = []
        for (_, v, _), x in zip(patterns, lean):
            z = math.log((mass[1] + 10) / (mass[0] + 10)) + x
            for j in range(m):
                z += math.log(seen[1][j][v[j]] / sum(seen[1][j].values())) - math.log(seen[0][j][v[j]] / sum(seen[0][j].values()))
            new.append(1 / (1 + math.exp(-max(-20.0, min(20.0, z)))))
        moved = max((abs(a - b) for a, b in zip(new, post)), default=0.0)
        post = new
        if moved < 1e-6:
            break
    return post


def train(patterns: list[tuple[int, tuple[int, ...], int]], post: list[float], steps: int = 400, rate: float = 0.5) -> dict:
    """Logistic weights of (labeler, vote) and (kind,) features, by gradient steps on weighted patterns."""
    feats = [[("kind", k), *((j, v[j]) for j in range(len(LABELERS)) if v[j])] for k, v, _ in patterns]
    names = sorted({f for fs in feats for f in fs}, key=str)
    weight = {f: 0.0 for f in names}
    bias = 0.0
    mass = [math.log1p(c) for _, _, c in patterns]  # frequent patterns don't drown rare ones
    total = sum(mass) or 1.0
    for _ in range(steps):
        grad, gb = dict.fromkeys(names, 0.0), 0.0
        for fs, p, c in zip(feats, post, mass):
            z = bias + sum(weight[f] for f in fs)
            e = (1 / (1 + math.exp(-max(-20.0, min(20.0, z)))) - p) * c / total
            gb += e
            for f in fs:
                grad[f] += e
        bias -= rate * gb
        for f in names:
            weight[f] -= rate * (grad[f] + 1e-3 * weight[f])
    return {"bias": bias, **weight}


def fit(found: DataFrame) -> dict:
    rows = pattern_counts(found)
    patterns = sorted((r["kind"], tuple(r[n] for n in LABELERS), r["count"]) for r in rows)
    return train(patterns, label_model(patterns)) if patterns else {"bias": 0.0}


def _accepted(s, weights: dict):
    """The classifier's verdict on a candidate, as a Column."""
    z = F.lit(weights["bias"])
    for k in range(len(KINDS)):
        if ("kind", k) in weights:
            z = z + F.when(s["kind"] == k, weights["kind", k]).otherwise(0.0)
    for j, vote in product(range(len(LABELERS)), (-1, 1)):
        if (j, vote) in weights:
            z = z + F.when(s[LABELERS[j]] == vote, weights[j, vote]).otherwise(0.0)
    return z >= 0


def _joined(spans):
    names = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(read(spark, sf_dir, "documents"))


def scan(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_base, n_spans) of every whole text."""
    found = materialise(candidates(docs, key, text), "pii")
    weights = fit(found)
    found = found.withColumnRenamed("spans", "_found")  # the result has a column of that name
    verified = lambda s: (s["kind"] < len(PATTERNS)) & (s["shape"] == 1)
    base = F.filter("_found", verified)
    inside = lambda s: F.exists(base, lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))
    final = F.filter("_found", lambda s: verified(s) | ((s["kind"] >= len(PATTERNS)) & _accepted(s, weights) & ~inside(s)))
    count = lambda k: F.size(F.filter("_found", lambda s: verified(s) & (s["kind"] == KINDS.index(k)))).cast("bigint").alias(f"n_{k}")
    totals = [F.size(base).cast("bigint").alias("n_base"), F.size(final).cast("bigint").alias("n_spans")]
    return found.select(key, *(count(k) for k in PATTERNS), F.sha2(_joined(base), 256).alias("base_sha256"), _joined(final).alias("spans"), *totals)
