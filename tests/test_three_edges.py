"""Three edges in closed form: the same table as by enumeration, where labels allow no triangle."""

import pytest

from typedcensus.census import api
from typedcensus.census.closed_form import census_three_edges
from typedcensus.graphs import builders
from typedcensus.graphs.model import TypedGraph

SMALL = "/root/testdata/sf0.001"


def table(found):
    rows = [((r.root, r.code, r.n_edges), r.cnt) for r in found.collect()]
    assert len({k for k, _ in rows}) == len(rows)
    return dict(rows)


@pytest.fixture(scope="module")
def slices(spark):
    return builders.supply_slice(spark, SMALL).stored


@pytest.mark.parametrize("d_max,mask", [(None, False), (2, True)])
def test_closed_form_is_the_enumeration(spark, slices, d_max, mask):
    assert table(census_three_edges(slices, slices.nodes, d_max, mask)) == table(api.census(slices, slices.nodes, e_max=3, d_max=d_max, mask_root=mask, strategy="levels"))


def test_hubs_with_a_cut_and_a_lone_root(spark):
    # two classes of nodes, linked as a small dense bipartite graph with a tail and a node alone
    pairs = [(i, 100 + j) for i in range(4) for j in range(4) if (i + j) % 3] + [(9, 103), (9, 110)]
    nodes = [(n, "a" if n < 100 else "b") for n in sorted({x for p in pairs for x in p} | {50})]
    g = TypedGraph(spark.createDataFrame(nodes, "nid long, label string"), spark.createDataFrame([(u, v, 1) for u, v in pairs], "u long, v long, weight long"), ["a", "b"]).stored
    for d_max in (None, 2):
        assert table(census_three_edges(g, g.nodes, d_max)) == table(api.census(g, g.nodes, e_max=3, d_max=d_max, strategy="levels"))


def test_a_census_of_three_edges_needs_no_forecast(spark, slices, monkeypatch):
    monkeypatch.setattr(api, "predict_census", lambda *_: pytest.fail("a forecast was made"))
    roots = slices.nodes.where("label = 'S'")
    assert table(api.census(slices, roots, e_max=3)) == table(api.census(slices, roots, e_max=3, strategy="grouped"))
    assert slices.stored is slices
    with pytest.raises(ValueError):
        census_three_edges(builders.slice_triangles(spark, SMALL), roots)
