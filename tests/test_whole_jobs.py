"""Registered model queries take all venues, families, learners and default sizes; a census of the whole supply graph."""

import duckdb

import __spark_entry__ as entry_point
from typedcensus import queries_rank

SMALL = "/root/testdata/sf0.001"


def test_models_are_not_narrowed(monkeypatch):
    calls = []
    monkeypatch.setattr(queries_rank.rank_pipeline, "run", lambda s, d, **options: calls.append(options))
    monkeypatch.setattr(queries_rank.label_pipeline, "run", lambda g, **options: calls.append(options))
    monkeypatch.setattr(queries_rank.builders, "supply_slice", lambda s, d: None)
    for name in ("rank_models", "rank_models_embeddings", "label_models"):
        entry_point.queries()[name](None, SMALL)
    assert calls == [{}, {"families": ("uniform", "biased", "proximity")}, {}]


def test_census_of_the_whole_supply_graph(spark):
    con = duckdb.connect()
    for t in ("lineitem", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    want = con.execute(entry_point.oracle_sql()["census_e2_supply"]).fetchall()
    got = entry_point.queries()["census_e2_supply"](spark, SMALL).select("root", "code", "n_edges", "cnt").collect()
    assert want and sorted(map(tuple, got)) == sorted(want)
