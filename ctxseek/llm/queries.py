"""The registered queries of this subpackage and their SQL, where SQL can express them."""

from __future__ import annotations

from importlib import import_module

#: Query name to module; each module has a function ``query(spark, sf_dir)``.
MODULES = {
    "op1_bpe_round_trip": "bpe",
    "op2_secret_ledger": "secretscan",
    "op3_url_filter": "urls",
    "op4_license_diagonals": "licenses",
    "op5_benchmark_leaks": "decontaminate",
    "op6_quality_llr": "quality",
    "op7_toxicity_weak": "toxicity",
    "op8_main_text": "maintext",
    "op9_pii_weak": "pii",
    "op10_simhash_balls": "simhash",
}


def queries() -> dict:
    """Query name to function, and the pipeline."""
    import corpus_pipeline

    found = {name: import_module(f"ctxseek.llm.{module}").query for name, module in MODULES.items()}
    return found | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict[str, str]:
    """None of these operators is expressible in SQL; tests hold them against brute force."""
    import corpus_pipeline

    return {"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {}
