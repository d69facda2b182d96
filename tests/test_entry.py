"""The contract with the driver, and some named queries against their SQL."""

import duckdb
import pytest

import __spark_entry__ as entry_point

SMALL = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
CHECKED = ["graph_star_edges", "degree_cutoffs", "label_connectivity", "census_e2_closed", "census_e3_masked", "relevance", "classic_authorship", "lag_frame", "ndcg20_last_year", "split_membership", "uniform_walks_l5", "f1_class", "stream_daily_counts", "label_loops", "predict_census_e3", "census_exact_e3", "census_sampled_e3", "census_directed_e3", "feature_vectors", "cutoff_work_star", "mask_bias", "strategy_ablation", "biased_walks", "walks_without_labels", "bayes_ridge_weights", "gradient_weights", "stream_sessions", "stream_stateful_degrees", "explain_code_sql", "edge_list_round_trip", "code_collisions"]


def rows_of(names, rows):
    order = sorted(names)
    at = [list(names).index(c) for c in order]
    return order, sorted((tuple(round(r[i], 6) if isinstance(r[i], float) else r[i] for i in at) for r in rows), key=str)


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_its_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    df = entry_point.queries()[name](spark, SMALL)
    cursor = con.execute(entry_point.oracle_sql()[name])
    assert rows_of(df.columns, df.collect()) == rows_of([c[0] for c in cursor.description], cursor.fetchall())


def test_every_oracle_has_a_query():
    assert set(entry_point.oracle_sql()) <= set(entry_point.queries())
