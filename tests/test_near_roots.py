"""The part of a graph that a census of two edges reads."""

from pyspark.sql import functions as F

from typedcensus.census.api import census
from typedcensus.graphs import builders, stats
from typedcensus.labels import pipeline

SMALL = "/root/testdata/sf0.001"


def test_a_census_near_the_roots_is_that_of_the_whole_graph(spark):
    g = builders.supply(spark, SMALL).stored
    roots = stats.sample_roots(g.nodes, 3)
    near = stats.near_roots(g, roots)
    assert near.edges.count() < g.edges.count()
    for shown in (g, stats.hide_labels(g, 50)):
        small = near if shown is g else stats.hide_labels(near, 50)
        table = lambda x: {(r.root, r.code): r.cnt for r in census(x, roots, e_max=2, d_max=6, mask_root=True).collect()}
        assert table(small) == table(shown)


def test_each_share_of_hidden_labels_reads_only_the_graph_near_the_roots(spark, monkeypatch):
    sizes = []
    monkeypatch.setattr(pipeline, "census_vectors", lambda g, *_: sizes.append(g.edges.count()))
    monkeypatch.setattr(pipeline, "evaluate", lambda *_: spark.range(1).select(F.lit(0).alias("rep"), F.lit(1).alias("pct"), F.lit(1.0).alias("f1")))
    g = builders.supply(spark, SMALL).stored
    pipeline.run(g, e_max=2, hide_pcts=(0, 50), per_label=2)
    assert len(set(sizes)) == 1 and sizes[0] < g.edges.count()
