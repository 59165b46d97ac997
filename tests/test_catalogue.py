"""Registered queries against their SQL on the smallest tables."""

import math

import pytest

from ctxseek import catalogue, catalogue_more  # noqa: F401

#: A query from each family.
NAMES = """x1_tokens x1_tokens_pages x2_doc_store x5_phrases_license x6_trigram_counts x8_type_stats i2_term_packed i4_context_postings i9_context_list i10_sizes_app1
i11_estimate p3_unordered_repeated p5_phrase p6_entity_middle s2_proximity g1_sum_occurrence g3_noisy_or g4_lift g5_top_r r2_top_k r3_support r5_evidence m1_page_scan m2_page_scan_top
m3_page_search_bm25 m6_document_packed m8_term_broadcast m12_entity_packed m13_lossy m15_choices m16_advice m17_batch m27_pairs m10_baskets m5_events c5_plan_costs e1_topk_curve e2_convergence
e3_frequency e4_selectivity e6_known_items e9_context_coverage workload_2a run_1a_entity_keyed c6_median_2b o2_csv o3_partitioned j8_band j9_asof a5_cube w5_range fn_array v5_search_language
v6_plain_sql z1_stream_index z5_stream_stream z7_stream_match z8_upsert""".split()


def rows(data, columns):
    order = sorted(range(len(columns)), key=lambda i: columns[i])
    cell = lambda v: None if isinstance(v, float) and math.isnan(v) else round(v, 6) if isinstance(v, float) else v
    return [columns[i] for i in order], sorted(str(tuple(str(cell(r[i])) for i in order)) for r in data)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, data, duck, name):
    df = catalogue.QUERIES[name](spark, data)
    got = rows(df.collect(), df.columns)
    res = duck.execute(catalogue.SQL[name])
    want = rows(res.fetchall(), [c[0] for c in res.description])
    assert got == want


def test_entry_and_names(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 165
    assert set(e.oracle_sql()) <= set(e.queries())
