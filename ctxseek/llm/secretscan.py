"""Secret scans over an incremental ledger of content-addressed blobs.

Every version of every path is named by the SHA-256 of its text. A run scans one copy of
each blob that the ledger does not hold for the present rule version, adds the pair to the
ledger, and joins the findings of all known blobs back to every path that holds them.

Defined cases: a null text counts as empty; null ids and repeated rows are kept, each with
the findings of its text; an empty table gives an empty table; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ctxseek.llm.common import materialise, own_name, read, stream_rows

#: The three base rules.
ASSIGN = r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
KINDS = ("assign", "access", "hex", "pem", "jwt", "bearer", "random")
#: A change of any rule changes this name, and with it what counts as scanned.
RULE_VERSION = "rules-2"

_ASSIGN = re.compile(ASSIGN, re.ASCII | re.IGNORECASE)
_ASSIGN_CUE = re.compile(r"passw|secret|token|api_?key", re.ASCII | re.IGNORECASE)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{32,}")
_PEM = re.compile(r"-----BEGIN [A-Z ]*PRIVATE KEY-----")
_PEM_END = re.compile(r"-----END [A-Z ]*PRIVATE KEY-----")
_JWT = re.compile(r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}")
_BEARER = re.compile(r"[Bb]earer ([A-Za-z0-9+/_.=-]{20,})")
_RANDOM = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{32,}+")
#: Bits per character from which a mixed token of letters and digits counts as random.
RANDOM_BITS = 4.2


def _entropy(s: str) -> float:
    n = len(s)
    return -sum(c / n * math.log2(c / n) for c in Counter(s).values())


def scan_text(text: str | None) -> list[tuple[str, int, int]]:
    """(kind, start, end) of every secret, by start and then kind as listed; code points, end exclusive."""
    if not text:
        return []
    found: list[tuple[str, int, int]] = []
    if ":" in text or "=" in text:
        if _ASSIGN_CUE.search(text):
            found += [("assign", m.start(), m.end()) for m in _ASSIGN.finditer(text) if len(m[2]) >= 8]
    if "AKIA" in text:
        found += [("access", m.start(), m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 16]
    found += [("hex", m.start(), m.end()) for m in _HEX.finditer(text)]
    base = list(found)
    if "-----BEGIN " in text:
        for m in _PEM.finditer(text):
            end = _PEM_END.search(text, m.end())
            found.append(("pem", m.start(), end.end() if end else m.end()))
    if "eyJ" in text:
        found += [("jwt", m.start(), m.end()) for m in _JWT.finditer(text)]
    if "earer " in text:
        found += [("bearer", m.start(1), m.end(1)) for m in _BEARER.finditer(text)]
    for m in _RANDOM.finditer(text):
        s = m[0]
        if any(c.isdigit() for c in s) and s.lower() != s and s.upper() != s and _entropy(s) >= RANDOM_BITS:
            if not any(b < m.end() and m.start() < e for _, b, e in base):
                found.append(("random", m.start(), m.end()))
    return sorted(found, key=lambda x: (x[1], KINDS.index(x[0]), x[2]))


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


FINDINGS = "blob string, rule_version string, n_assign bigint, n_access bigint, n_hex bigint, base_sha256 string, spans string"


def scan_blobs(blobs: DataFrame, blob: str = "blob", text: str = "text") -> DataFrame:
    """Findings of blobs, one row each, for the present rules."""
    version = RULE_VERSION

    def make():
        def step(b, t):
            spans = scan_text(t)
            base = [s for s in spans if s[0] in KINDS[:3]]
            n = Counter(s[0] for s in base)
            yield b, version, n["assign"], n["access"], n["hex"], hashlib.sha256(joined(base).encode()).hexdigest(), joined(spans)

        return step

    return stream_rows(blobs, [F.col(blob), F.col(text)], make, FINDINGS)


def with_blob(docs: DataFrame, text: str = "text") -> DataFrame:
    """The documents with text and blob; the content address is that of the UTF-8 bytes."""
    return docs.withColumn(text, F.coalesce(F.col(text), F.lit(""))).withColumn("blob", F.sha2(F.col(text), 256))


def unseen(docs: DataFrame, ledger: DataFrame | None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(blob, text): one copy at most few of each blob that the ledger lacks for the present rules.

    The choice of a copy shuffles hashes and ids only, summed before the shuffle; texts move
    once, dealt by blob and id together, so that no group of copies meets in one task.
    """
    keyed = with_blob(docs.select(key, text), text)
    todo = keyed.groupBy("blob").agg(F.min(key).alias("_rep"))
    if ledger is not None:
        todo = todo.join(ledger.where(F.col("rule_version") == RULE_VERSION).select("blob").distinct(), "blob", "left_anti")
    k, t = keyed.alias("k"), todo.alias("t").hint("shuffle_hash")
    return k.join(t, (F.col("k.blob") == F.col("t.blob")) & F.col(f"k.{key}").eqNullSafe(F.col("t._rep")), "left_semi").select("blob", text)


def update(docs: DataFrame, ledger: DataFrame | None = None, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The findings ledger after this run: what it held, and one row for each newly scanned blob."""
    fresh = scan_blobs(unseen(docs, ledger, key, text), text=text).groupBy("blob", "rule_version").agg(
        *(F.first(c).alias(c) for c in ("n_assign", "n_access", "n_hex", "base_sha256", "spans"))
    )
    return fresh if ledger is None else ledger.select(*fresh.columns).unionByName(fresh)


def findings_by_path(docs: DataFrame, ledger: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row for each row of documents with the findings of its blob.

    Only blobs with a finding take part in the join; the rest have the fixed empty finding.
    """
    hits = ledger.where((F.col("rule_version") == RULE_VERSION) & (F.col("spans") != "")).drop("rule_version")
    paths = with_blob(docs.select(key, text), text).select(key, "blob")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0).cast("bigint")).alias(c)
    return paths.join(hits, "blob", "left").select(
        key, "blob", zero("n_assign"), zero("n_access"), zero("n_hex"),
        F.coalesce("base_sha256", F.sha2(F.lit(""), 256)).alias("base_sha256"),
        F.coalesce("spans", F.lit("")).alias("spans"),
    )


def redact(docs: DataFrame, ledger: DataFrame, text: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """The documents, every span of a finding replaced by a mark; all other columns stay."""
    blob, own, spans = own_name(docs, "blob"), own_name(docs, "own"), own_name(docs, "spans")
    hits = ledger.where((F.col("rule_version") == RULE_VERSION) & (F.col("spans") != "")).select(F.col("blob").alias(blob), F.col("spans").alias(spans))
    joined_ = docs.withColumn(own, F.sha2(F.coalesce(F.col(text), F.lit("")), 256)).join(hits, F.col(own) == F.col(blob), "left")
    cut = F.aggregate(
        F.array_sort(F.transform(F.split(spans, ","), lambda s: F.struct(F.split(s, ":")[1].cast("int").alias("a"), F.split(s, ":")[2].cast("int").alias("b")))),
        F.struct(F.lit("").alias("out"), F.lit(0).alias("at")),
        lambda acc, s: F.when(
            s["a"] >= acc["at"],
            F.struct(F.concat(acc["out"], F.substring(F.col(text), acc["at"] + 1, s["a"] - acc["at"]), F.lit(mark)).alias("out"), s["b"].alias("at")),
        ).otherwise(F.struct(acc["out"].alias("out"), F.greatest(acc["at"], s["b"]).alias("at"))),
        lambda acc: F.concat(acc["out"], F.substring(F.col(text), acc["at"] + 1, F.length(F.col(text)))),
    )
    return joined_.withColumn(text, F.when(F.col(spans).isNotNull(), cut).otherwise(F.col(text))).drop(own, blob, spans)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    ledger = materialise(update(docs), "secrets")
    return findings_by_path(docs, ledger).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans")
