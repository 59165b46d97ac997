"""The two operators that run without Python on the executors, against plain Python."""

import hashlib
import random
import re
from collections import Counter

from pyspark.sql import functions as F

from ctxseek.llm import licenses, pii
from ctxseek.llm.common import read


def words(text):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", t)


def plain_license(text):
    w = words(text)
    at = [(i, label) for p, label, _ in licenses.PHRASES for i in range(len(w)) if w[i : i + len(p.split())] == p.split()]
    return len(w), len(at), min((i for i, _ in at), default=None), max((i for i, _ in at), default=None), ",".join(sorted({x for _, x in at}))


def luhn(digits):
    return sum((v - 9 if v > 9 else v) for k, c in enumerate(reversed(digits)) for v in [int(c) * (1 + k % 2)]) % 10 == 0


def plain_pii(text):
    text, out = text or "", []
    out += [(m.start(), 0, "email", m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(m.start(), 1, "ip", m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[ -]", "", m[0])
        if 14 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), 2, "card", m.end()))
    out += [(m.start(), 3, "phone", m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return [(k, a, b) for a, _, k, b in sorted(out)]


HARD = [
    "a@b.c_d@e.f x@y ..@a.b.c. é.x@mail.example.com,b%+-@x-y.z", "1.2.3.4.5 999.1.1.1 0000255.1.1.1 1.2.3 256.1.1.1 1..2.3.4 10.0.0.1", "4111 1111-1111 1111 4111  1111 41111111111111111111111111 79927398713 4111-1111-1111-1111x",
    "+1 (212) 555-0100 +12 +1--- +49.30.1234567) +1 (212) 555-0100 5", "a" * 5000, "a@" * 2000, "1." * 3000, "+1" + "(" * 5000, "é日 " * 50 + "x@y.zz", "call (212) 555-0100 now", "1 2 3 4 5 6 7 8 9 0 1 2 3 4 5 6",
]


def check_pii(rows, texts):
    for r, t in zip(rows, texts):
        want = plain_pii(t)
        assert r["base_sha256"] == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in want).encode()).hexdigest(), (t, r["spans"], want)
        assert [r[f"n_{k}"] for k in pii.PATTERNS] == [sum(x[0] == k for x in want) for k in pii.PATTERNS]
        assert {f"{k}:{a}:{b}" for k, a, b in want} <= set(r["spans"].split(","))


def test_pii_query(spark, data):
    docs = {r["doc_id"]: r["text"] for r in read(spark, data, "documents").collect()}
    rows = pii.query(spark, data).collect()
    assert len(rows) == len(docs)
    check_pii(rows, [docs[r["doc_id"]] for r in rows])


def test_pii_hard_texts(spark, edges, empty):
    df = spark.createDataFrame(list(enumerate(HARD)), "doc_id bigint, text string").coalesce(1)
    rows = sorted(pii.scan(df).collect(), key=lambda r: r["doc_id"])
    check_pii(rows, HARD)
    assert "tel:5:19" in rows[9]["spans"].split(",")
    assert pii.scan(edges).count() == edges.count() and pii.scan(empty).count() == 0


def test_license_query(spark, data):
    docs = {r["doc_id"]: r["text"] for r in read(spark, data, "documents").collect()}
    rows = licenses.query(spark, data).collect()
    assert len(rows) == len(docs)
    for r in rows:
        assert (r["n_words"], r["n_base"], r["first_word"], r["last_word"], r["base_labels"]) == plain_license(docs[r["doc_id"]])
        assert set(filter(None, r["base_labels"].split(","))) <= set(r["labels"].split(","))


def plain_spans(text):
    """{label: best score} by the plain method: gram hits, diagonals, merged neighbours, covered words."""
    w, out, k = words(text), {}, licenses.K
    for label, body in licenses.TEMPLATES:
        t = body.split()
        hits = [(i, j) for i in range(len(w) - k + 1) for j in range(len(t) - k + 1) if w[i : i + k] == t[j : j + k]]
        per = {}
        for i, j in hits:
            per.setdefault(i - j, []).append((i, j))
        groups, last, before = [], None, None
        for d in sorted(per, key=lambda d: (d, min(per[d]))):
            first = min(i for i, _ in per[d])
            if last is None or d - before > licenses.DRIFT or first - last > licenses.GAP:
                groups.append([])
            groups[-1] += per[d]
            before, last = d, max(i for i, _ in per[d]) if last is None else max(last, max(i for i, _ in per[d]))
        for g in groups:
            score = len({j + x for _, j in g for x in range(k)}) / len(t)
            if score >= licenses.COVER and max(i for i, _ in g) + k - min(i for i, _ in g) <= 1.5 * len(t) + licenses.GAP:
                out[label] = max(score, out.get(label, 0.0))
    return out


def test_labels_and_scores_equal_brute_force(spark, data):
    """Every label beyond the base ones and every score, of the given texts and of whole, edited, cut and doubled templates."""
    rnd = random.Random(6)
    texts = [r["text"] for r in read(spark, data, "documents").collect()]
    for _, body in licenses.TEMPLATES:
        t = body.split()
        edited = [x if rnd.random() > 0.03 else "zz" for x in t]
        texts += [body.title(), "start " + " ".join(edited) + " end", " ".join(t[: len(t) * 3 // 4]), f"{body}. {body}", " ".join(t[:4] + ["new", "words"] + t[4:])]
    rows = licenses.scan(spark.createDataFrame([*enumerate(texts)], "doc_id bigint, text string")).collect()
    assert len(rows) == len(texts)
    for r in rows:
        found, base = plain_spans(texts[r["doc_id"]]), plain_license(texts[r["doc_id"]])
        assert set(filter(None, r["labels"].split(","))) == set(found) | set(filter(None, base[4].split(","))), texts[r["doc_id"]][:200]
        assert abs(r["score"] - max([*found.values(), 1.0 if base[1] else 0.0])) < 1e-9


def test_license_spans(spark, edges, empty):
    mit = licenses.TEMPLATES[1][1]
    broken = mit.split()
    broken[9:9] = ["really"]
    texts = [mit.upper(), " ".join(broken) + " x", " ".join(mit.split()[:10]), "under the mit license " * 3, "THIS program is free software you can", None, "under the MIT-License under the mit licensed"]
    df = spark.createDataFrame([*enumerate(texts), (0, texts[0])], "doc_id bigint, text string")
    got = {}
    for r in licenses.scan(df).collect():
        got.setdefault(r["doc_id"], []).append(r)
    assert len(got[0]) == 2 and got[0][0]["labels"] == "mit" and got[0][0]["score"] == 1.0
    assert got[1][0]["labels"] == "mit" and 0.8 <= got[1][0]["score"] <= 1.0
    assert got[2][0]["labels"] == "" and got[4][0]["labels"] == "" and got[5][0]["n_words"] == 0
    assert (got[3][0]["n_base"], got[3][0]["first_word"], got[3][0]["last_word"]) == (3, 0, 8)
    assert got[6][0]["n_base"] == 1
    assert licenses.scan(edges).count() == edges.count() and licenses.scan(empty).count() == 0


def test_no_python_in_the_plans(spark, data):
    docs = read(spark, data, "documents")
    for df in (licenses.scan(docs), pii.candidates(docs)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan)


def plain_votes(kind, text, start, end):
    """The labelers' votes on a candidate, by the tables of the module and plain Python."""
    value = text[start:end]
    digits = re.sub("[^0-9]", "", value)
    hit = lambda p, x=value: re.search(re.sub(r"\\x\{(\w+)\}", lambda m: chr(int(m[1], 16)), p), x) is not None
    before = text[max(0, start - pii.CONTEXT) : start]
    base = {
        "email": True, "ip": all(int(p) <= 255 for p in value.split(".")) if kind == "ip" else True,
        "card": 14 <= len(digits) <= 19 and luhn(digits), "phone": 10 <= len(digits) <= 15,
    }
    shape = {
        "ssn": -1 if hit("^(000|666|9)|-00-|-0000$") else 1, "tel": 1 if hit(r"^\([0-9]{3}\)|^([0-9]{3})([.-])[0-9]{3}\2") else -1,
        "iban": 1 if 15 <= len(value.replace(" ", "")) <= 34 else -1, "mail": 1 if hit(r"\.[A-Za-z]{2,}$") else -1,
        "name": 1 if hit(rf"^(?:{pii._TITLES})\b") else 0, "address": 1 if hit("^[0-9]+|[0-9]+$") else -1,
        "key": 0 if hit("[A-Za-z]") else -1,
        "date": 0 if hit(r"^[0-9]{4}-(0[1-9]|1[0-2])-(0[1-9]|[12][0-9]|3[01])$|^(0?[1-9]|[12][0-9]|3[01])[./-](0?[1-9]|[12][0-9]|3[01])[./-]") else -1,
    }.get(kind) if kind not in base else (1 if base[kind] else -1)
    ends = "|".join(pii.DOMAINS)
    gazetteer = {
        "email": 1 if hit(rf"(?i)\.({ends})$") else 0, "mail": 1 if hit(rf"(?i)\.({ends})$") else -1, "phone": 1 if hit(rf"^\+({'|'.join(pii.CALLING)})") else 0,
        "tel": 0 if hit(r"^\(?[2-9]") else -1, "iban": 1 if value[:2] in pii.COUNTRIES else -1, "card": 1 if hit("^(4|5[1-5]|3[47]|6)") else 0,
        "name": 1 if hit(rf"\b(?:{pii.GIVEN_NAMES})\b") else -1, "date": 0 if hit("(19[0-9]{2}|200[0-9])") else -1,
        "address": 1 if hit(rf"(?:{pii._STREETS})$|straße|strasse|allee|^[0-9]+,? ?(?:rue|calle|avenue|boulevard)") else 0,
        "key": 1 if hit(f"^({pii.KEY_STARTS})") else 0,
    }.get(kind, 0)
    if kind in pii.NEAR_WORDS:
        context = 1 if hit(pii.NEAR_WORDS[kind], before) else -1
    else:
        context = 1 if hit(pii.FOR_WORDS, before) else -1 if hit(pii.AGAINST_WORDS, before) else 0
    alnum = lambda c: bool(c) and c.isascii() and c.isalnum()
    embedded = -1 if alnum(before[-1:]) or alnum(text[end : end + 1]) else 0
    variety = -1 if len(set(digits or value)) <= 2 else 0
    return shape, gazetteer, context, embedded, variety


PERSONAL = (
    ["Please contact Mr James Miller at 12 Oak Street, born 12/05/1984."] * 6 + ["Signed by Anna Weber, Hauptstraße 12, IBAN DE89370400440532013000, tel 212-555-0187."] * 5
    + ["Invoice order 123-45-6789 from version 212 555-0000", "Released 2021-03-04 and again on 2022-05-06 by New York and Big Apple.", "write to john [at] example.com or (212) 555-0199"] * 4
    + ["The Red House and the Blue Door stood there on 01.02.2023."] * 8 + ["mail a.b@c.org from 10.0.0.1 or 999.1.1.1, card 4111 1111 1111 1111 or 4111 1111 1111 1112, +1 (212) 555-0100"] * 6
)


def test_added_spans_equal_plain_model(spark):
    """Candidates, votes, label model and classifier by plain Python give the added spans; names with a title and context are among them."""
    df = spark.createDataFrame([*enumerate(PERSONAL)], "doc_id bigint, text string")
    found = {r["doc_id"]: [(s["start"], s["kind"], s["end"], tuple(s[n] for n in pii.LABELERS)) for s in r["spans"]] for r in pii.candidates(df).collect()}
    for k, spans in found.items():
        for start, kind, end, votes in spans:
            assert votes == plain_votes(pii.KINDS[kind], PERSONAL[k], start, end), (PERSONAL[k][start:end], pii.KINDS[kind])
    counts = Counter((kind, votes) for spans in found.values() for _, kind, _, votes in spans)
    patterns = sorted((kind, votes, n) for (kind, votes), n in counts.items())
    weights = pii.train(patterns, pii.label_model(patterns))
    got = {r["doc_id"]: r for r in pii.scan(df).collect()}
    added = 0
    for k, spans in found.items():
        base = [(a, b) for a, kind, b, v in spans if kind < len(pii.PATTERNS) and v[0] == 1]
        want = []
        for a, kind, b, v in spans:
            z = weights["bias"] + weights.get(("kind", kind), 0.0) + sum(weights.get((j, x), 0.0) for j, x in enumerate(v) if x)
            if (a, b) in base and kind < len(pii.PATTERNS) or kind >= len(pii.PATTERNS) and z >= 0 and not any(x < b and a < y for x, y in base):
                want.append(f"{pii.KINDS[kind]}:{a}:{b}")
        assert got[k]["spans"] == ",".join(want) and got[k]["n_spans"] == len(want) and got[k]["n_base"] == len(base)
        added += len(want) - len(base)
    kinds = {s.split(":")[0] for r in got.values() for s in r["spans"].split(",") if s}
    assert added and {"name", "address", "iban", "tel"} <= kinds
    assert not any("name" in got[k]["spans"] for k, t in enumerate(PERSONAL) if t.startswith("The Red House"))


def test_pii_dotted_numbers(spark):
    """A number needs no hyphen, in its text or elsewhere, to be a candidate."""
    texts = ["call 212.555.0187 now", "call (212) 555.0187 now", "call 212 555.0187 now"]
    df = spark.createDataFrame([*enumerate(texts)], "doc_id bigint, text string")
    found = {r["doc_id"]: [(pii.KINDS[s["kind"]], s["start"], s["end"]) for s in r["spans"]] for r in pii.candidates(df).collect()}
    assert found == {0: [("tel", 5, 17)], 1: [("tel", 5, 19)], 2: [("tel", 5, 17)]}
    got = {r["doc_id"]: r["spans"] for r in pii.scan(df).collect()}
    assert got[0] == "tel:5:17" and got[1] == "tel:5:19"


def test_pii_access_keys(spark):
    """Long runs with a digit are candidates as wholes; with a corpus to learn from, the words before them decide."""
    run, long = "9b0b3c6a43eb78aa99cbd7049c572391524f37a1", "".join(hashlib.sha256(bytes([i])).hexdigest() for i in range(100))
    texts = [f'token = "{run}" end', f"see commit {run} there", "secret=" + long, "number 12345678901234567890123 there", "password: abc", f"a/{run}/b and x{run[:18]}"]
    texts = texts * 4
    df = spark.createDataFrame([*enumerate(texts)], "doc_id bigint, text string")
    found = {r["doc_id"]: [(s["start"], s["end"]) for s in r["spans"] if pii.KINDS[s["kind"]] == "key"] for r in pii.candidates(df).collect()}
    for k, t in enumerate(texts):
        want = [(m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9+/_-]+={0,2}", t) if len(m[0].rstrip("=")) >= 20 and re.search("[0-9]", m[0])]
        assert found[k] == want, t[:60]
    corpus = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select((-1 - F.col("doc_id")).alias("doc_id"), "text")
    got = {r["doc_id"]: r["spans"] for r in pii.scan(corpus.union(df)).where("doc_id >= 0").collect()}
    assert [got[k] for k in range(6)] == ["key:9:49", "", f"key:7:{7 + len(long)}", "", "", ""]
