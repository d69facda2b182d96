"""Exact isomorphism of small labelled graphs, and where codes collide."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import combinations, permutations, product

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graphs.model import TypedGraph
from ..graphs.stats import label_connectivity
from .balls import ball_tasks
from .encode import node_sequences, shape_code
from .levels import check_options, width


def canonical_form(members: list[tuple[int, int]], picked: list[tuple[int, int]], k: int) -> str:
    """The least edge list over all relabellings that keep label and sequence; equal exactly for isomorphic graphs."""
    rows = sorted((tuple(s), node) for s, (node, _) in zip(node_sequences(members, picked, k), members))
    classes: list[list[int]] = []
    for i, (s, node) in enumerate(rows):
        if i and rows[i - 1][0] == s:
            classes[-1].append(node)
        else:
            classes.append([node])
    best = None
    for orders in product(*[permutations(c) for c in classes]):
        number = {node: i for i, node in enumerate(x for order in orders for x in order)}
        edges = sorted(tuple(sorted((number[a], number[b]))) for a, b in picked)
        if best is None or edges < best:
            best = edges
    labels = ",".join(str(s[0]) for s, _ in rows)
    return labels + ";" + " ".join(f"{a}-{b}" for a, b in best or [])


def connected_shapes(e: int) -> list[list[tuple[int, int]]]:
    """Connected simple graphs of exactly e edges, one for each isomorphism class, without labels."""
    shapes = {canonical_form([(0, 1), (1, 1)], [(0, 1)], 1): [(0, 1)]}
    for _ in range(e - 1):
        grown = {}
        for edges in shapes.values():
            n = max(max(x) for x in edges) + 1
            for a, b in [*combinations(range(n), 2), *((i, n) for i in range(n))]:
                if (a, b) not in edges:
                    new = sorted([*edges, (a, b)])
                    size = max(max(x) for x in new) + 1
                    grown.setdefault(canonical_form([(i, 1) for i in range(size)], new, 1), new)
        shapes = grown
    return list(shapes.values())


def code_collisions(spark: SparkSession, k: int, e: int, allow_loops: bool, linked: set[tuple[int, int]] | None = None) -> DataFrame:
    """k, e, allow_loops, n_codes, n_classes, n_colliding over all labelled connected graphs of exactly e edges, or those whose edges all link labels of `linked` (lesser first)."""
    if e > 6:
        raise ValueError("enumeration is for at most six edges")
    shapes = [(i, [list(x) for x in edges]) for i, edges in enumerate(connected_shapes(e))]

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = set()
            for row in batch.to_pylist():
                edges = [tuple(x) for x in row["edges"]]
                n = max(max(x) for x in edges) + 1
                for labels in product(range(1, k + 1), repeat=n):
                    ends = {(min(labels[a], labels[b]), max(labels[a], labels[b])) for a, b in edges}
                    if (allow_loops or all(a != b for a, b in ends)) and (linked is None or ends <= linked):
                        members = list(enumerate(labels))
                        found.add((shape_code(members, edges, k), canonical_form(members, edges, k)))
            yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.string())], names=["code", "form"])

    made = spark.createDataFrame(shapes, "shape int, edges array<array<int>>").repartition(max(1, min(32, len(shapes))), "shape").mapInArrow(label, "code string, form string").distinct()
    per_code = made.groupBy("code").agg(F.count(F.lit(1)).alias("n"))
    total = per_code.agg(F.count(F.lit(1)).alias("n_codes"), F.coalesce(F.sum("n"), F.lit(0).cast("bigint")).alias("n_classes"), F.count_if(F.col("n") > 1).alias("n_colliding"))
    return total.select(F.lit(k).alias("k"), F.lit(e).alias("e"), F.lit(allow_loops).alias("allow_loops"), "n_codes", "n_classes", "n_colliding")


def graph_collisions(g: TypedGraph, e_max: int) -> DataFrame:
    """The rows of code_collisions for 1 to e_max edges, over all connected graphs whose edges link labels that edges of g link."""
    pairs = [(r["label_a"], r["label_b"]) for r in label_connectivity(g).collect()]
    number = {x: i for i, x in enumerate(sorted({x for pair in pairs for x in pair}), 1)}
    linked = {(number[a], number[b]) for a, b in pairs}
    rows = [code_collisions(g.edges.sparkSession, len(number), e, any(a == b for a, b in linked), linked) for e in range(1, e_max + 1)]
    return reduce(DataFrame.unionByName, rows)


def census_exact(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None = None, mask_root: bool = False) -> DataFrame:
    """root, code, form, n_edges, cnt: the census by isomorphism class, for small settings."""
    check_options(e_max, d_max)
    k = width(g, mask_root)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts: dict[tuple, int] = {}
            for row in batch.to_pylist():
                near: dict[int, list] = {}
                for a in row["arcs"]:
                    near.setdefault(a["src"], []).append((a["dst"], a["dst_lab"], a["dst_open"]))
                seen, level = set(), {(): {row["root"]: (row["root_lab"], True)}}
                for n in range(1, e_max + 1):
                    grown = {}
                    for picked, members in level.items():
                        for u, (_, is_open) in members.items():
                            for w, lab, w_open in near.get(u, ()) if is_open else ():
                                edge = (min(u, w), max(u, w))
                                if edge not in picked:
                                    new = tuple(sorted([*picked, edge]))
                                    if new not in seen:
                                        seen.add(new)
                                        grown[new] = members if w in members else members | {w: (lab, w_open)}
                    level = grown
                    for picked, members in level.items():
                        m = [(x, lab) for x, (lab, _) in members.items()]
                        key = (row["root"], shape_code(m, list(picked), k), canonical_form(m, list(picked), k), n)
                        counts[key] = counts.get(key, 0) + 1
            rows = [(*key, c) for key, c in counts.items()]
            columns = list(zip(*rows)) if rows else [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.string(), pa.string(), pa.int32(), pa.int64()))], names=["root", "code", "form", "n_edges", "cnt"])

    return ball_tasks(g, roots, e_max, d_max, mask_root, split=False).repartition("root").mapInArrow(run, "root long, code string, form string, n_edges int, cnt long")


def census_ambiguity(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None = None) -> DataFrame:
    """n_codes, n_ambiguous, mass, ambiguous_mass: codes that hold several classes, and their part of all counts."""
    per_code = census_exact(g, roots, e_max, d_max).groupBy("code").agg(F.count_distinct("form").alias("forms"), F.sum("cnt").alias("mass"))
    return per_code.agg(F.count(F.lit(1)).alias("n_codes"), F.count_if(F.col("forms") > 1).alias("n_ambiguous"), F.sum("mass").alias("mass"), F.coalesce(F.sum(F.when(F.col("forms") > 1, F.col("mass"))), F.lit(0)).alias("ambiguous_mass"))
