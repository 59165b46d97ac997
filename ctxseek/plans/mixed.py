"""Which types get context lists: sizes, a budget, and the layouts compared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ctxseek.operators import index
from ctxseek.plans.engine import Engine

#: The types of the two applications, in the roles of the reported ones.
APPLICATIONS = {1: ("email", "phone", "card", "suffixadv", "suffixnoun"), 2: ("email", "phone", "ipaddr", "secret", "insult")}


def advise(store: DataFrame, workload: DataFrame, budget: int, half: int = index.HALF_WINDOW) -> DataFrame:
    """(etype, freq, cost, benefit, spent, chosen): the types worth context lists under a budget of rows.

    workload: (etype, freq). A type's benefit is how often it is sought times the postings that a
    document-keyed plan reads for it; types are taken by benefit for each row of space, while they fit.
    The window runs over one row for each type, not over data.
    """
    cost = index.estimate_context_size(store, half).withColumnRenamed("rows", "cost")
    n = store.select(F.explode("mentions").alias("m")).groupBy(F.col("m.etype").alias("etype")).agg(F.count("*").alias("n"))
    asked = workload.groupBy("etype").agg(F.sum("freq").cast("bigint").alias("freq"))
    ratio = asked.join(cost, "etype").join(n, "etype").withColumn("benefit", F.col("freq") * F.col("n"))
    order = Window.orderBy(F.desc(F.col("benefit") / F.col("cost")), F.asc("etype"))
    running = F.sum("cost").over(order.rowsBetween(Window.unboundedPreceding, 0))
    return ratio.withColumn("spent", running).select("etype", "freq", "cost", "benefit", "spent", (F.col("spent") <= budget).alias("chosen"))


def layout_sizes(ctx: Engine, app: int | None = None, half: int = index.HALF_WINDOW, context_types: tuple[str, ...] | None = None) -> DataFrame:
    """(layout, rows, percent): posting rows of the page-scan, document-keyed, entity-keyed and mixed layouts.

    Types are those of an application or, without one, of both; the mixed layout has context lists for
    ``context_types`` and type lists for the rest.
    """
    types = APPLICATIONS[app] if app else tuple(dict.fromkeys(APPLICATIONS[1] + APPLICATIONS[2]))
    mixed = context_types if context_types is not None else APPLICATIONS[2]
    terms = ctx.term_postings().agg(F.count("*").alias("n_terms"))
    m = ctx.type_postings().where(F.col("etype").isin(*types))
    own = m.agg(F.count("*").alias("n_types"), F.count_if(~F.col("etype").isin(*mixed)).alias("n_rest"))
    est = index.estimate_context_size(ctx.store, half).where(F.col("etype").isin(*types))
    wide = est.agg(F.coalesce(F.sum("rows"), F.lit(0)).alias("n_ctx"), F.coalesce(F.sum(F.when(F.col("etype").isin(*mixed), F.col("rows"))), F.lit(0)).alias("n_mixed"))
    one = terms.crossJoin(own).crossJoin(wide)  # single rows
    sizes = {
        "page_scan": F.col("n_terms"),
        "document_keyed": F.col("n_terms") + F.col("n_types"),
        "entity_keyed": F.col("n_ctx"),
        "mixed": F.col("n_terms") + F.col("n_rest") + F.col("n_mixed"),
    }
    kinds = F.array(*(F.struct(F.lit(n).alias("layout"), c.cast("bigint").alias("rows")) for n, c in sizes.items()))
    return one.select("n_terms", F.explode(kinds).alias("k")).select("k.layout", "k.rows", F.round(100 * F.col("k.rows") / F.col("n_terms"), 4).alias("percent"))
