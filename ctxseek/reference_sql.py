"""SQL for other engines that says what each query must return, by self-joins on tokens rather than lists."""

from __future__ import annotations

from ctxseek.functions.pattern import Query
from ctxseek.operators.extract import INSULTS
from ctxseek.sources.corpus import MARKUP, TOKEN

_PATTERN = TOKEN.replace("'", "''")

#: The documents' tokens and mentions.
TOK = f"""tok AS MATERIALIZED (SELECT doc, unnest(l) AS term, CAST(unnest(range(len(l))) AS INTEGER) AS pos
  FROM (SELECT doc_id AS doc, regexp_extract_all(lower(coalesce(text, '')), '{_PATTERN}') AS l FROM documents))"""
_TYPES = {
    "email": "contains(term, '@')",
    "phone": "starts_with(term, '+1 (')",
    "ipaddr": r"regexp_full_match(term, '[0-9]{1,3}(\.[0-9]{1,3}){3}')",
    "card": "regexp_full_match(term, '[0-9]{16}')",
    "secret": "starts_with(term, 'token = \"')",
    "suffixnoun": "regexp_full_match(term, '.{2,}(tion|ción|keit)')",
    "suffixadv": "regexp_full_match(term, '.{2,}(ly|ment|heit)')",
    "insult": "term IN (" + ", ".join(f"'{w}'" for w in INSULTS) + ")",
}
MEN = "men AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT '{e}' AS etype, doc, pos, term AS entity, CAST(1.0 AS DOUBLE) AS conf FROM tok WHERE {c}" for e, c in _TYPES.items()) + ")"
#: Pages' and turns' tokens, cut as those of documents.
PAGES = f"""tok AS MATERIALIZED (SELECT doc, unnest(l) AS term, CAST(unnest(range(len(l))) AS INTEGER) AS pos
  FROM (SELECT page_id AS doc, regexp_extract_all(lower(regexp_replace(coalesce(html, ''), '{MARKUP}', ' ', 'g')), '{_PATTERN}') AS l FROM pages)), {MEN}"""
TURNS = f"""tok AS MATERIALIZED (SELECT doc, unnest(l) AS term, CAST(unnest(range(len(l))) AS INTEGER) AS pos
  FROM (SELECT conv_id * 1000 + turn AS doc, regexp_extract_all(lower(coalesce(text, '')), '{_PATTERN}') AS l FROM conversations)), {MEN}"""
#: Users' event sequences as tokens and mentions.
EVENTS = """tok AS MATERIALIZED (SELECT user_id AS doc, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS INTEGER) AS pos, event_type AS term FROM events),
men AS MATERIALIZED (SELECT 'k' AS etype, user_id AS doc, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS INTEGER) AS pos, json_extract_string(props, '$.k') AS entity, CAST(1.0 AS DOUBLE) AS conf FROM events)"""
#: Orders' lines as words and suppliers.
BASKET = """line AS (SELECT l_orderkey AS doc, (row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) - 1) * 2 AS pos, string_split(p_name, ' ') AS words, CAST(l_suppkey AS VARCHAR) AS supplier FROM lineitem JOIN part ON l_partkey = p_partkey),
tok AS (SELECT doc, CAST(pos + i AS INTEGER) AS pos, term FROM (SELECT doc, pos, unnest(words) AS term, unnest(range(len(words))) AS i FROM line)),
men AS (SELECT 'supplier' AS etype, doc, CAST(pos + 1 AS INTEGER) AS pos, supplier AS entity, CAST(1.0 AS DOUBLE) AS conf FROM line)"""


def base(source: str | None = None) -> str:
    return f"WITH {source}" if source else f"WITH {TOK}, {MEN}"


def _quote(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def match_sql(q: Query, extra: str = "") -> str:
    """A SELECT of (entity, doc, epos, mscore, the words' positions) over tok and men."""
    m = len(q.terms)
    joins = "".join(f" JOIN tok k{i} ON k{i}.doc = e.doc AND k{i}.term = {_quote(t)}" for i, t in enumerate(q.terms))
    words = [f"k{i}.pos" for i in range(m)]
    at = m if q.pattern.slot is None else q.pattern.slot
    chain = [*words[:at], "e.pos", *words[at:]]
    tests = [f"e.etype = {_quote(q.etype)}"]
    if q.pattern.ordered:
        tests += [f"{a} < {b}" for a, b in zip(chain, chain[1:])]
    else:
        tests += [f"{w} <> e.pos" for w in words]
        tests += [f"{words[i]} {'<' if q.terms[i] == q.terms[j] else '<>'} {words[j]}" for i in range(m) for j in range(i + 1, m)]
    i = 0
    for size in q.pattern.phrases:
        tests += [f"{words[j]} = {words[j - 1]} + 1" for j in range(i + 1, i + size)]
        i += size
    span = f"(greatest({', '.join(chain)}) - least({', '.join(chain)}))" if m else "0"
    if q.pattern.widest is not None and m:
        tests.append(f"{span} <= {q.pattern.widest}")
    for w in q.without:
        tests.append(f"e.doc NOT IN (SELECT doc FROM tok WHERE term = {_quote(w)})")
    if q.min_conf is not None:
        tests.append(f"e.conf >= {q.min_conf}")
    if extra:
        tests.append(extra)
    score = {"hit": "CAST(1 AS BIGINT)", "proximity": f"CAST(floor(1000000 / greatest({span}, 1)) AS BIGINT)", "hit_conf": "CAST(round(e.conf * 1000000) AS BIGINT)"}[q.local]
    places = "".join(f", {w} AS p{i}" for i, w in enumerate(words))
    return f"SELECT e.entity, e.doc, e.pos AS epos, {score} AS mscore{places} FROM men e{joins} WHERE {' AND '.join(tests)}"


def answers_sql(q: Query, source: str | None = None, k: int | None = None, extra: str = "", having: str = "") -> str:
    """The answers of a query: (entity, score, n_tuples, n_docs[, rank])."""
    m = match_sql(q, extra)
    if q.unit == "occurrence":
        m = f"SELECT entity, doc, epos, max(mscore) AS mscore, count(*) AS t FROM ({m}) GROUP BY ALL"
        m = m.replace("GROUP BY ALL", "GROUP BY entity, doc, epos")
    else:
        m = f"SELECT entity, doc, epos, mscore, 1 AS t FROM ({m})"
    score = {
        "sum": "CAST(sum(mscore) AS BIGINT)", "max": "max(mscore)", "count": "count(*)", "docs": "count(DISTINCT doc)", "avg": "round(avg(mscore), 6)",
        "noisy_or": "round(1 - exp(sum(ln(1 - least(mscore / 1000000, 0.999999)))), 6)",
        "lift": f"round(sum(mscore) * (SELECT count(*) FROM men WHERE etype = {_quote(q.etype)}) / ((SELECT count(*) FROM men x WHERE x.etype = {_quote(q.etype)} AND x.entity = h.entity) * (SELECT sum(mscore) FROM hit)), 6)",
        "top_r": "round(list_sum(list_slice(list_reverse_sort(list(mscore)), 1, 3)) / least(count(*), 3), 6)",
    }[q.agg]
    out = f"{base(source)}, hit AS ({m}), ans AS (SELECT entity, {score} AS score, CAST(sum(t) AS BIGINT) AS n_tuples, count(DISTINCT doc) AS n_docs FROM hit h GROUP BY entity{having})"
    if k is None:
        return f"{out} SELECT entity, score, n_tuples, n_docs FROM ans"
    return f"{out} SELECT * FROM (SELECT entity, score, n_tuples, n_docs, CAST(row_number() OVER (ORDER BY score DESC, entity) AS INTEGER) AS rank FROM ans) WHERE rank <= {k}"


def context_sql(half: int, etypes: tuple[str, ...] = ()) -> str:
    """A SELECT of context postings by a plain band join."""
    some = f" AND e.etype IN ({', '.join(map(_quote, etypes))})" if etypes else ""
    return f"SELECT e.etype, t.term, e.doc, e.pos AS epos, e.entity, t.pos FROM men e JOIN tok t ON t.doc = e.doc AND t.pos BETWEEN e.pos - {half} AND e.pos + {half} AND t.pos <> e.pos WHERE true{some}"


def node_sql(entity: str, p: int) -> str:
    return f"CAST('0x' || substr(md5({entity}), 1, 8) AS BIGINT) % {p}"
