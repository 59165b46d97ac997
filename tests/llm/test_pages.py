import html
import math
import re
from collections import Counter

from ctxseek.llm import maintext, urls
from ctxseek.llm.common import read

RULES = {"org/": "allow", "example.org/es/": "block", "example.org/en/1": "block", "com/fr/": "allow", "com/de/": "block"}


def plain_url(url):
    if not url or "://" not in url:
        return "", "", None
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    fits = []
    for rule in RULES:
        h, p = rule.split("/", 1)
        if (host == h or host.endswith("." + h)) and path.startswith("/" + p):
            fits.append(rule)
    return host, path, max(fits, key=len, default=None)


def test_url_query(spark, data):
    pages = {r["page_id"]: r["url"] for r in read(spark, data, "pages").collect()}
    rows = urls.query(spark, data).collect()
    assert len(rows) == len(pages)
    for r in rows:
        assert (r["host"], r["path"], r["rule"]) == plain_url(pages[r["page_id"]])
        assert r["verdict"] == (RULES[r["rule"]] if r["rule"] else r["verdict"]) and r["verdict"] in ("allow", "block")


def test_url_edges(spark):
    odd = [None, "", "example.org/es/", "http://", "HTTP://WWW.Example.ORG/es/x?y#z", "x://org", "x://org/", "x://notexample.org/es/", "x://example.org/en/12", "a://b://c.com/de/", "x://a.com#f/fr/", "x://h\n.com/fr/\n1", "x://b.com/fr"]
    df = spark.createDataFrame([(i, u) for i, u in enumerate([*odd, odd[4]])], "page_id bigint, url string")
    rows = sorted(urls.judge(df).collect(), key=lambda r: r["page_id"])
    for r, u in zip(rows, [*odd, odd[4]]):
        assert (r["host"], r["path"], r["rule"]) == plain_url(u)
    assert urls.judge(df.where("false")).count() == 0


def test_joined_names_are_parted_and_blocked(spark):
    names = [f"https://www.plain{'abcdefgh'[i % 8]}.example.net/en/{i}" for i in range(200)] + ["https://cheappills.example.net/en/1", "https://cheap-casino.example.net/en/2"] * 5
    df = spark.createDataFrame(list(enumerate(names)), "page_id bigint, url string")
    rows = sorted(urls.judge(df).collect(), key=lambda r: r["page_id"])
    assert all(r["verdict"] == "allow" for r in rows[:200]) and all(r["verdict"] == "block" for r in rows[200:])
    assert urls.split_name("cheappills", {"cheap": 50, "pills": 50, "a": 1}, 101) == ["cheap", "pills"]
    assert urls.split_name("zzq", {}, 0) == ["zzq"] and urls.split_name("", {}, 5) == []


def plain_verdicts(pages):
    """Lexicon, splits, classes and naive Bayes over all pages, in plain Python."""
    parsed = [plain_url(u) for u in pages]
    seen = Counter(w for h in {h for h, _, _ in parsed} for w in set(urls.runs(h)))
    counts = {w: c for w, c in seen.items() if c >= urls.MIN_HOSTS and not urls.joins_given(w)}
    given = max(urls.GIVEN_COUNT, sum(counts.values()) // 2000)
    for w in urls.GIVEN:
        counts[w] = counts.get(w, 0) + given
    total = sum(counts.values())
    split = {w: urls.split_name(w, {s: counts[s] for i in range(len(w)) for j in range(i + 1, len(w) + 1) if (s := w[i:j]) in counts}, total) for w in seen}
    tokens = [[f"h:{w}" for n in urls.runs(h) for w in split[n]] + [f"p:{w}" for w in urls.runs(p)] for h, p, _ in parsed]
    own = [float(RULES[r] == "block") if r else 1.0 if any(t[2:] in urls.BLOCK_WORDS for t in ts) else None for (_, _, r), ts in zip(parsed, tokens)]
    per = {}
    for (h, _, _), o in zip(parsed, own):
        if o is not None:
            per.setdefault(h, []).append(o)
    bad = [o if o is not None else round(sum(per[h]) / len(per[h]), 6) if h in per else 0.0 for (h, _, _), o in zip(parsed, own)]
    b, g = Counter(), Counter()
    for ts, x in zip(tokens, bad):
        for t in ts:
            b[t] += x
            g[t] += 1 - x
    kinds = set(b) | set(g)
    all_b, all_g = sum(b.values()) + len(kinds) + 1, sum(g.values()) + len(kinds) + 1
    prior = math.log((sum(bad) + 1) / (len(bad) - sum(bad) + 1))
    return [prior + sum(math.log((b[t] + 1) / all_b) - math.log((g[t] + 1) / all_g) for t in ts) for ts in tokens]


def test_verdicts_equal_plain_naive_bayes(spark, data):
    rows = read(spark, data, "pages").select("page_id", "url").collect()
    more = [(10**6 + i, u) for i, u in enumerate(["https://buycheappillsnow.example.net/x", "https://" + "longname" * 60 + ".example.net/casino", None, "no url", "http://example.com", "https://ads-track.example.net/en/1"] * 2)]
    pages = [*((r["page_id"], r["url"]) for r in rows), *more]
    want = dict(zip((k for k, _ in pages), plain_verdicts([u for _, u in pages])))
    got = {r["page_id"]: r for r in urls.judge(spark.createDataFrame(pages, "page_id bigint, url string")).collect()}
    assert len(got) == len(pages)
    for k, u in pages:
        assert abs(got[k]["odds"] - want[k]) < 1e-3, (u, got[k]["odds"], want[k])
        rule = plain_url(u)[2]
        assert got[k]["verdict"] == (RULES[rule] if rule else "block" if want[k] > 0 else "allow") or abs(want[k]) < 1e-3


def test_main_text_of_given_pages(spark, data):
    pages = {r["page_id"]: r["html"] for r in read(spark, data, "pages").collect()}
    for r in maintext.query(spark, data).collect():
        article = re.search(r"<article>(.*)</article>", pages[r["page_id"]], re.S)[1]
        blocks = (re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]*>", "", b))).strip() for b in re.split(r"</?(?:p|h1|br|ul|li|div)\b[^>]*>", article))
        assert r["text"] == " ".join(b for b in blocks if b) and r["n_chars"] == len(r["text"])


def test_furniture_goes():
    page = """<html><head><title>T</title><style>p{}</style><script>var a="<p>no</p>";</script></head><body>
    <header><h1>Site</h1></header><nav><a href=/a>Home</a></nav><div class="cookie-notice"><p>We use cookies on this site and you accept the terms of it by going on.</p></div>
    <main><article><h1>A &amp; B</h1><p>First &eacute;  line<br>second <b>bold</b> of it</p><aside>See also the other things</aside><div class="ad">Buy the best</div><form><label>Mail</label><input value=x></form>
    <ul><li>one</li><li>two</li></ul><!-- <p>hidden</p> --><p>5 &lt; 6</p><section id="comments"><p>I like the text of this article and the way it is written.</p></section></article></main>
    <div id="sidebar">Other</div><footer>&copy; us</footer></body></html>"""
    assert maintext.main_text(page) == "A & B First é line second bold of it one two 5 < 6"


def test_nothing_of_an_article_is_dropped():
    page = "<body><nav>Menu</nav><article><p>Solve <math><mi>x</mi> = 2</math> here</p><p><a href=a>a linked paragraph without common words</a></p><select><option>one</option></select></article></body>"
    assert maintext.main_text(page) == "Solve x = 2 here a linked paragraph without common words one"


def test_pages_without_an_article():
    text = "This is the story of the town and of the people that live in it, as it was told to us by the oldest of them."
    page = f"<body><div><a href=x>One</a> <a href=y>Two</a></div><p>{text}</p><p>Short one.</p><p>{text}</p><div class=footer>{text}</div></body>"
    assert maintext.main_text(page) == f"{text} Short one. {text}"


def test_quotes_and_open_tags():
    assert maintext.main_text("<article><p class=it's>one of us</p><p>it's two</p></article>") == "one of us it's two"
    assert maintext.main_text("<article><p title=\"a > b\">kept</p><p title='x'>too</p></article>") == "kept too"
    assert maintext.main_text("<article><p>a<b<i>c</i></b></p></article>") == "ac"


def test_broken_pages(spark):
    odd = [None, "", "plain", "<", "<p", "<!-- open", "<script>never ends", "<p>a<p>b</div></p>", "</p></p>", "&#x41;&bogus;&#0;", "<a <b> c>", "<p title='>'>x</p>", "\x00<p>\ufffd</p>"]
    df = spark.createDataFrame([(i, "u", h) for i, h in enumerate(odd)], "page_id bigint, url string, html string")
    rows = maintext.extract(df).collect()
    assert len(rows) == len(odd) and all(r["text"] is not None for r in rows)
    assert maintext.extract(df.where("false")).count() == 0
