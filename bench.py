"""Headline figures: building the lists, single searches by plan, and whole query sets in one job.

Prints one JSON line. BENCH_SF_DIR names the tables, BENCH_CPUS the threads. Times of query sets are
for the set; ``per_query`` divides them by its queries, to be set beside the reported means.
"""

from __future__ import annotations

import json
import os
import shutil
import sys
import tempfile
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession  # noqa: E402

from ctxseek import workloads  # noqa: E402
from ctxseek.functions.pattern import Query, parse_query  # noqa: E402
from ctxseek.metrics import from_event_log, index_bytes, measure  # noqa: E402
from ctxseek.plans import aggjoin  # noqa: E402
from ctxseek.plans.engine import documents_engine  # noqa: E402
from ctxseek.plans.batch import search_batch  # noqa: E402
from ctxseek.plans.search import search  # noqa: E402

CONTEXTS = {"phone": 100, "email": 100, "card": 100, "insult": 100, "suffixnoun": 100}
#: Queries of each set that are also run one by one, by every plan.
SINGLE = 3
PLANS = ("page_scan", "document_keyed", "term_broadcast", "entity_keyed")


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    where = tempfile.mkdtemp(prefix="ctxseek-bench-")
    os.makedirs(f"{where}/log")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench")
        .config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", cpus).config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.warehouse.dir", where).config("spark.sql.autoBroadcastJoinThreshold", "-1")
        .config("spark.eventLog.enabled", "true").config("spark.eventLog.dir", f"file://{where}/log").config("spark.eventLog.compress", "false").config("spark.eventLog.rolling.enabled", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    per_query: dict[str, float] = {}

    def run(name, fn, n=None):
        spark.sparkContext.setJobGroup(name, name)
        t = time.time()
        out = fn()
        took[name] = round(time.time() - t, 3)
        if n:
            per_query[name] = round(took[name] / n, 4)
        return out

    try:
        ctx = run("build_lists", lambda: documents_engine(spark, sf_dir, deal=int(cpus)).save("bench", CONTEXTS, int(cpus), dealt=True))
        sizes = index_bytes(ctx)
        q = parse_query("ow20(of the #suffixnoun)")
        for plan in PLANS:
            measure(search(ctx, q, plan))  # compiled code and open files, as for a server that runs
        for plan in PLANS:
            run(f"search_{plan}", lambda plan=plan: measure(search(ctx, q, plan)))
        sets = {n: w.collect() for n, w in workloads.workloads(ctx.store).items()}
        for name, rows in sets.items():
            for plan in ("page_scan", "document_keyed", "entity_keyed"):
                some = [Query(tuple(r["terms"]), r["etype"]) for r in rows[:SINGLE]]
                run(f"{name}_single_{plan}", lambda plan=plan, some=some: [measure(search(ctx, x, plan)) for x in some], len(some))
            frame = spark.createDataFrame([(r["qid"], r["terms"], r["etype"]) for r in rows], "qid bigint, terms array<string>, etype string")
            for plan in PLANS:
                run(f"{name}_set_{plan}", lambda plan=plan, frame=frame: measure(search_batch(ctx, frame, plan)), len(rows))
        run("bank_late", lambda: measure(aggjoin.bank_late(spark, sf_dir, 2_000_000)))
        run("bank_early", lambda: measure(aggjoin.bank_early(spark, sf_dir, 2_000_000)))
    finally:
        spark.stop()
        lines = [line for f in os.scandir(f"{where}/log") if f.is_file() for line in open(f.path, encoding="utf-8")]
        shutil.rmtree(where, ignore_errors=True)
        for left in ("metastore_db", "derby.log"):
            shutil.rmtree(left, ignore_errors=True)
    # seconds and bytes of tasks over a whole set, from Spark's own log: local ones in all and the slowest, shipped, and after shipping
    times = {n: {k: round(v, 3) for k, v in t.items()} for n, t in from_event_log(lines).items() if "_set_" in n}
    print(json.dumps({"metric": "total_time", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "per_query": per_query, "task_times": times, "index_bytes": sizes, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
