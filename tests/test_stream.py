"""Streams: state is kept by the engine itself."""

from typedcensus.sources.tables import load_table
from typedcensus.streaming import graph_stream

SMALL = "/root/testdata/sf0.001"


def test_degrees_are_kept_without_a_python_call_for_each_node(spark):
    events = spark.readStream.schema(load_table(spark, SMALL, "events").schema).parquet(f"{SMALL}/events.parquet*")
    plan = graph_stream.degree_stream(graph_stream.edge_stream(events))._jdf.queryExecution().logical().toString()
    assert "Aggregate" in plan and "Pandas" not in plan
