"""Censuses: hand-made graphs, agreement of all strategies, and properties on random graphs."""

import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from typedcensus.census import api, hashing, levels
from typedcensus.census.balls import enumerate_sets
from typedcensus.census.canonical import canonical_form, census_exact, code_collisions, graph_collisions
from typedcensus.census.closed_form import census_closed_form
from typedcensus.census.encode import compact, directed_code, edge_typed_code, shape_code
from typedcensus.census.levels import census_by_levels
from typedcensus.graphs import stats
from typedcensus.graphs.model import TypedGraph, canonical_edges

STRATEGIES = ("levels", "grouped", "balls")


def graph(spark, labels, edges, order):
    """labels: name to label; ids are places in the sorted names."""
    ids = {x: i + 1 for i, x in enumerate(sorted(labels))}
    nodes = spark.createDataFrame([(ids[x], lab) for x, lab in labels.items()], "nid long, label string")
    rows = [(*sorted((ids[a], ids[b])), 1) for a, b in edges]
    return TypedGraph(nodes, spark.createDataFrame(rows, "u long, v long, weight long"), order), ids


def counts(df):
    return {(r.code, r.n_edges): r.cnt for r in df.collect()}


def at(g, node, **options):
    return counts(api.census(g, g.nodes.where(f"nid = {node}"), **options))


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_path(spark, strategy):
    g, ids = graph(spark, {"y1": "y", "z1": "z", "z2": "z"}, [("z1", "y1"), ("y1", "z2")], ["x", "y", "z"])
    found = at(g, ids["y1"], e_max=2, strategy=strategy)
    assert found == {("3:0,1,0|2:0,0,1", 1): 2, ("3:0,1,0|3:0,1,0|2:0,0,2", 2): 1}
    assert compact("3:0,1,0|3:0,1,0|2:0,0,2", ["x", "y", "z"]) == "z010z010y002"
    assert at(g, ids["z1"], e_max=2, mask_root=True, strategy=strategy) == {("4:0,1,0,0|2:0,0,0,1", 1): 1, ("4:0,1,0,0|3:0,1,0,0|2:0,0,1,1", 2): 1}


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_triangle_and_hubs(spark, strategy):
    g, _ = graph(spark, dict.fromkeys(["a1", "a2", "a3"], "a"), [("a1", "a2"), ("a2", "a3"), ("a1", "a3")], ["a"])
    found = Counter()
    for (code, _), c in at(g, 1, e_max=3, strategy=strategy).items():
        found[code] += c
    assert found == {"1:1|1:1": 2, "1:2|1:1|1:1": 3, "1:2|1:2|1:2": 1}
    star, ids = graph(spark, {"h0": "h", **{f"l{i}": "l" for i in range(5)}}, [("h0", f"l{i}") for i in range(5)], ["h", "l"])
    assert at(star, ids["l0"], e_max=3, d_max=4, strategy=strategy) == {("2:1,0|1:0,1", 1): 1}
    sizes = lambda x: Counter({n: 0 for n in (1, 2, 3)}) + Counter({n: sum(c for (_, m), c in x.items() if m == n) for n in (1, 2, 3)})
    assert sizes(at(star, ids["h0"], e_max=3, d_max=4, strategy=strategy)) == {1: 5, 2: 10, 3: 10}
    ring, ids = graph(spark, {"a1": "a", "b1": "b", "c1": "c", "c2": "c", "h1": "h"}, [("a1", "h1"), ("b1", "h1"), ("a1", "b1"), ("h1", "c1"), ("h1", "c2")], ["a", "b", "c", "h"])
    cut = at(ring, ids["a1"], e_max=3, d_max=3, strategy=strategy)
    assert sizes(cut) == {1: 2, 2: 2, 3: 1} and cut["4:1,1,0,0|2:1,0,0,1|1:0,1,0,1", 3] == 1
    assert sizes(at(ring, ids["a1"], e_max=3, strategy=strategy)) == {1: 2, 2: 5, 3: 8}


def random_graph(spark, seed, n=8, m=12):
    rnd = random.Random(seed)
    labels = {i: rnd.choice("abc") for i in range(n)}
    edges = list({tuple(sorted(rnd.sample(range(n), 2))) for _ in range(m)})
    return graph(spark, labels, edges, ["a", "b", "c"])[0], edges, labels


@pytest.mark.parametrize("seed,d_max,mask", [(3, None, False), (4, 3, True)])
def test_strategies_agree(spark, seed, d_max, mask):
    g, _, _ = random_graph(spark, seed)
    table = lambda df: {(r.root, r.code): r.cnt for r in df.collect()}
    found = [table(api.census(g, g.nodes, e_max=3, d_max=d_max, mask_root=mask, strategy=s)) for s in STRATEGIES]
    assert found[0] == found[1] == found[2]
    exact = Counter()
    for r in census_exact(g, g.nodes, 3, d_max, mask).collect():
        exact[r.root, r.code] += r.cnt
    assert exact == found[0]
    two = table(census_by_levels(g, g.nodes, 2, d_max, mask))
    assert two == table(census_closed_form(g, g.nodes, 2, d_max, mask))
    assert two == {k: v for k, v in found[0].items() if sum(map(int, ",".join(x.split(":")[1] for x in k[1].split("|")).split(","))) <= 4}


def bushes(spark, seed, alike=(0, 1, 4)):
    """A random graph whose nodes have leaves of some labels, and some of the leaves as roots too."""
    rnd = random.Random(seed)
    labels, edges = {f"n{i}": rnd.choice("abc") for i in range(5)}, [("n0", "n1"), ("n1", "n2"), ("n2", "n0"), ("n2", "n3"), ("n3", "n4")]
    for i in range(5):
        for lab in "abc":
            for j in range(rnd.choice(alike)):
                labels[f"{'m' if j % 2 else 'o'}{i}{lab}{j}"] = lab
                edges.append((f"n{i}", f"{'m' if j % 2 else 'o'}{i}{lab}{j}"))
    g, ids = graph(spark, labels, edges, ["a", "b", "c"])
    return g, g.nodes.where(F.col("nid").isin([ids["n0"], ids["n3"], *(v for k, v in ids.items() if k.startswith("o1"))]))


@pytest.mark.parametrize("seed,d_max,mask", [(1, None, False), (2, 5, True)])
def test_leaves_that_are_alike_are_counted_together(spark, seed, d_max, mask):
    g, roots = bushes(spark, seed)
    table = lambda s: {(r.root, r.code): r.cnt for r in api.census(g, roots, e_max=3, d_max=d_max, mask_root=mask, strategy=s).collect()}
    want = table("balls")
    assert want and table("levels") == want and table("grouped") == want


def test_states_do_not_grow_with_leaves(spark):
    def states(n):
        g, _ = graph(spark, {"h": "h", **{f"l{i}": "l" for i in range(n)}}, [("h", f"l{i}") for i in range(n)], ["h", "l"])
        roots = g.nodes.where("label = 'h'")
        arcs = levels.level_arcs(g, None, 2, roots, 4)
        rows = levels.seeds(g, roots, False)
        for level in range(1, 4):
            rows = levels.grow(rows, arcs, level)
        return rows.count(), rows.agg(F.sum("times")).first()[0]

    assert states(40) == (1, 9880) and states(4000) == (1, 10658668000)


def test_grouped_parents_do_not_grow_with_leaves(spark, monkeypatch):
    g, _ = graph(spark, {"h": "h", **{f"l{i}": "l" for i in range(300)}}, [("h", f"l{i}") for i in range(300)], ["h", "l"])
    made, kept = [], levels.in_arrays
    monkeypatch.setattr(levels, "in_arrays", lambda states, n: (made.append(states.count()), kept(states, n))[1])
    found = api.census(g, g.nodes.where("label = 'h'"), e_max=4, strategy="grouped")
    assert {r.n_edges: r.cnt for r in found.collect()} == {1: 300, 2: 44850, 3: 4455100, 4: 330791175} and made == [1]


def test_cut_only_removes_and_no_cut_is_a_large_cut(spark):
    g, _, _ = random_graph(spark, 7)
    table = lambda d: {(r.root, r.code): r.cnt for r in census_by_levels(g, g.nodes, 2, d).collect()}
    none, small, large = table(None), table(2), table(100)
    assert none == large and all(c <= none[k] for k, c in small.items())


def test_global_shapes_divide(spark):
    g, edges, _ = random_graph(spark, 8)
    found = api.global_shapes(census_by_levels(g, g.nodes, 1))
    assert sum(r.occurrences for r in found.collect()) == len(edges)


def test_branches_are_a_partition():
    arcs = [(a, b, 1, True) for a in range(5) for b in range(5) if a != b]
    whole = Counter(n for _, n in enumerate_sets(0, 1, arcs, 3, 1))
    parts = Counter(n for first in range(4) for _, n in enumerate_sets(0, 1, arcs, 3, 1, first))
    assert whole == parts


def test_options_are_checked(spark):
    g, _, _ = random_graph(spark, 1)
    with pytest.raises(ValueError):
        census_by_levels(g, g.nodes, 8)
    with pytest.raises(Exception, match="no such node"):
        census_by_levels(g, spark.createDataFrame([(99,)], "nid long"), 1).collect()
    assert census_by_levels(g, g.nodes, 0).count() == 0
    assert census_by_levels(g, g.nodes, 0, min_edges=0).count() == g.nodes.count()
    with pytest.raises(api.CensusTooLarge):
        api.census(g, g.nodes, e_max=5, state_budget=1)


def test_codes_and_hashes(spark):
    a = [(0, 1), (0, 2), (0, 4), (1, 3), (2, 3)], [(0, 1), (0, 2), (0, 3), (1, 2), (3, 4)]
    members = [(i, 1) for i in range(5)]
    assert shape_code(members, a[0], 1) == shape_code(members, a[1], 1)
    assert canonical_form(members, a[0], 1) != canonical_form(members, a[1], 1)
    path, star = shape_code(members[:4], [(0, 1), (1, 2), (2, 3)], 1), shape_code(members[:4], [(0, 1), (0, 2), (0, 3)], 1)
    rows = spark.createDataFrame([(path,), (star,)], "code string")
    got = rows.select(hashing.edge_mix_hash(rows.code, 1).alias("m"), hashing.sequence_hash(rows.code).alias("s")).collect()
    assert got[0].m == got[1].m == 6 * hashing.BASES[0] and got[0].s != got[1].s
    h = 0
    for _ in range(3):
        h = hashing.edge_mix_step(h, 1, 1)
    assert h == got[0].m
    assert hashing.node_mix_step(hashing.node_mix_hash([9, 11]), [11], [12]) == hashing.node_mix_hash([9, 12])
    assert directed_code([(0, 1), (1, 1)], [(0, 1)], 1) == "1:1,0|1:0,1"
    assert edge_typed_code([(0, 1), (1, 1)], [(0, 1, 2)], 1, 2) == "1:0,1|1:0,1"


def test_collisions(spark):
    assert [tuple(code_collisions(spark, k, e, loops).first())[3:] for k, e, loops in ((1, 5, True), (2, 4, True), (2, 5, False))] == [(10, 12, 2), (72, 72, 0), (12, 12, 0)]


def test_collisions_of_a_graph_s_own_label_pairs(spark):
    g, _ = graph(spark, {"a1": "a", "b1": "b", "b2": "b"}, [("a1", "b1"), ("b1", "b2")], ["a", "b"])
    # pairs a-b and b-b: one edge makes two shapes; two edges make a-b-a, a-b-b, b-a-b and b-b-b
    assert [tuple(r) for r in graph_collisions(g, 2).orderBy("e").collect()] == [(2, 1, True, 2, 2, 0), (2, 2, True, 4, 4, 0)]


def test_graph_statistics(spark):
    pairs = spark.createDataFrame([(1, 1), (1, 2), (2, 1)], "u long, v long")
    assert [tuple(r) for r in canonical_edges(pairs).collect()] == [(1, 2, 2)]
    g, ids = graph(spark, {"a": "a", "b": "b", "c": "a"}, [("a", "b")], ["a", "b"])
    assert {r.nid: r.degree for r in stats.degrees(g).collect()} == {ids["a"]: 1, ids["b"]: 1, ids["c"]: 0}
    assert not stats.has_label_loops(g) and stats.safe_edge_bound(g) == 5
    assert api.census(g, g.nodes.where(f"nid = {ids['c']}"), e_max=2).count() == 0
    chain, _ = graph(spark, {i: "a" for i in range(46)}, [(0, 0)] * 0 + [(i, i + 1) for i in range(45)], ["a"])
    assert stats.degree_cutoff(chain, 4) == 1 and stats.degree_cutoff(chain, 90) == 2 and stats.degree_cutoff(chain, 100) is None
    bad = TypedGraph(spark.createDataFrame([(1, "a"), (1, "q"), (2, None)], "nid long, label string"), spark.createDataFrame([(3, 1, 1)], "u long, v long, weight long"), ["a"])
    with pytest.raises(ValueError, match="not a typed graph"):
        bad.checked()


def test_hidden_labels_keep_totals(spark):
    g, _, _ = random_graph(spark, 9)
    total = lambda x: sum(r.cnt for r in census_by_levels(x, x.nodes, 2).collect())
    assert total(g) == total(stats.hide_labels(g, 40))
