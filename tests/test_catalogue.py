import pytest

from ruletune import oracles, queries

from against_sql import differences

SOME = [
    "wx_kept", "wx_buckets", "sim_combined_parts", "sim_vec_embeddings", "dirty_parts", "dirty_people", "people_examples", "pairs_copied_documents", "docs_examples", "pairs_canopy", "canopy_recall", "people_buckets", "people_function_fast", "parts_signature", "search_exhaustive",
    "cv_all_exact", "match_rules_people", "match_prefix_cosine", "match_edit_join", "match_votes", "match_missing_pass", "match_clusters", "match_cross_source", "audit_cube", "audit_pivot", "theta_asof", "within_interval",
    "stream_match", "stream_dedup", "stream_interval_pairs", "stream_windows_sliding", "stream_windows_session",
]


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, tiny, name):
    assert differences(queries.queries()[name](spark, tiny), oracles.oracle_sql()[name], tiny) == []


def test_catalogue_names():
    assert set(oracles.oracle_sql()) <= set(queries.queries()) and len(queries.queries()) > 140


def test_driver_contract(spark, tiny):
    import __spark_entry__ as entry

    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert {"tid", "fn", "theta", "f"} <= set(entry.entry(spark).columns)


@pytest.mark.parametrize("name", ["udtf_candidate_rows", *(f"wx_{x}" for x in ("candidates", "prune_function_naive", "prune_threshold", "prune_threshold_naive", "quality_f", "quality_linear", "scores", "skyline"))])
def test_elimination_steps_read_the_given_tables(spark, tiny, tmp_path, name):
    assert differences(queries.queries()[name](spark, tiny), oracles.oracle_sql()[name], tiny) == []
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        queries.queries()[name](spark, str(tmp_path)).collect()


def test_dearest_orders_among_ties_and_nulls(spark, tiny, tmp_path):
    spark.createDataFrame([(1,), (2,), (3,)], "c_custkey long").write.parquet(str(tmp_path / "customer.parquet"))
    rows = [(k, 1, float(k % 7)) for k in range(1, 60)] + [(100, 2, None), (101, 2, 3.0)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_totalprice double").repartition(5).write.parquet(str(tmp_path / "orders.parquet"))
    found = queries.queries()["lateral_top_orders"](spark, str(tmp_path))
    assert sorted(map(tuple, found.collect())) == [(1, 6), (1, 13), (2, 100), (2, 101)]
    assert "Window" not in found._jdf.queryExecution().optimizedPlan().toString()
