"""A small search language over an engine, and the lists as SQL views."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame

from ctxseek.functions.pattern import parse_query
from ctxseek.plans.engine import Engine
from ctxseek.plans.search import PLANS, search

_FORM = re.compile(
    r"\s*SEARCH\s+(?P<q>\w+\s*\([^()]*\))(?:\s+SCORE\s+(?P<local>\w+))?(?:\s+FOLD\s+(?P<agg>\w+))?(?:\s+BY\s+(?P<unit>tuple|occurrence))?(?:\s+USING\s+(?P<plan>\w+))?(?:\s+TOP\s+(?P<k>\d+))?\s*;?\s*\Z",
    re.IGNORECASE,
)


def search_sql(ctx: Engine, text: str, view: str | None = None) -> DataFrame:
    """``SEARCH ow20(of the #phone) [SCORE hit] [FOLD sum] [BY occurrence] [USING plan] [TOP 5]``.

    The answers as a DataFrame, and as a temporary view if one is named.
    """
    m = _FORM.match(text)
    if not m:
        raise ValueError(f"not a search: {text!r}")
    q = parse_query(m["q"])
    q = q.using(local=(m["local"] or q.local).lower(), agg=(m["agg"] or q.agg).lower(), unit=(m["unit"] or q.unit).lower())
    plan = (m["plan"] or "auto").lower()
    if plan not in PLANS:
        raise ValueError(f"unknown plan {plan!r}")
    out = search(ctx, q, plan, int(m["k"]) if m["k"] else None)
    if view:
        out.createOrReplaceTempView(view)
    return out


def register_views(ctx: Engine, prefix: str = "") -> None:
    """The lists as views: term_postings, type_postings and, where built, context_postings."""
    ctx.term_postings().createOrReplaceTempView(f"{prefix}term_postings")
    ctx.type_postings().createOrReplaceTempView(f"{prefix}type_postings")
    if ctx.contexts:
        ctx.context_postings(max(ctx.contexts.values())).createOrReplaceTempView(f"{prefix}context_postings")
