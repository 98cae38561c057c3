"""A cross-section of queries against their SQL on the smallest tables; compare.py runs them all."""

import pytest
from compare import compare, connect

NAMES = (
    "postings_positions index_sorted_marker index_blocked golomb_cost bm25_files ql_dense mrf_full merge_fusion_bm25 rescore_moderate adult_density_b ndcg "
    "sampled_ndcg expected_rprec quality_cube event_asof_version range_value_sum stream_session sql_cte_bm25"
).split()


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, tiny, name):
    import __spark_entry__ as e

    said = compare(spark, connect(tiny), name, e.queries()[name], e.oracle_sql()[name], tiny)
    assert said.startswith("ok"), said


def test_every_oracle_has_a_query():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_entry_runs(spark):
    import __spark_entry__ as e

    df = e.entry(spark)
    assert df.columns == ["doc_id", "qid", "docno", "score", "rank"] and df.count() > 0
