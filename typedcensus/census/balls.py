"""Rooted census by depth-first growth within balls.

The arcs within reach of a root are gathered by a few joins. Each (root, first
edge) is a branch: the edge sets whose least first edge it is are grown
depth-first with backtracking, candidates before the taken one banned, so every
set is met once and nothing is merged. A task has a bounded block of one root's
branches, so hub roots spread over many tasks and a ball is sent once a block.
Arcs may be of several classes, by direction or type; then a node's sequence has
a count for each class and label.
"""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..graphs.model import TypedGraph
from ..session import written
from .levels import check_options, seeds, usable_arcs, width

#: Branches of a root that a task takes.
BLOCK = 16


def ball_arcs(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None, classes: DataFrame | None = None) -> DataFrame:
    """root, src, dst, dst_lab, dst_open, here, there: all arcs that some edge set of at most e_max edges around the root can use, with their classes at both ends (0 without classes)."""
    arcs = usable_arcs(g, d_max)
    if classes is None:
        arcs = arcs.withColumns({"here": F.lit(0), "there": F.lit(0)})
    else:
        both = classes.select(F.col("u").alias("src"), F.col("v").alias("dst"), F.col("at_u").alias("here"), F.col("at_v").alias("there"))
        arcs = arcs.join(both.unionByName(both.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.col("there").alias("here"), F.col("here").alias("there"))), ["src", "dst"])
    arcs = written(arcs, "ball-arcs")
    frontier = roots.select(F.col("nid").alias("root"), F.col("nid").alias("at")).distinct()
    found = None
    for hop in range(e_max):
        step = frontier.join(arcs, F.col("at") == F.col("src")).select("root", "src", "dst", "dst_lab", "dst_open", "here", "there")
        found = step if found is None else found.unionByName(step)
        if hop < e_max - 1:
            frontier = step.where("dst_open").select("root", F.col("dst").alias("at")).distinct()
    return found.distinct()


def enumerate_sets(root: int, root_lab: int, arcs: list[tuple[int, int, int, bool, int, int]], e_max: int, k: int, first: int | None = None, n_classes: int = 1) -> Iterator[tuple[dict[int, list[int]], int]]:
    """Every edge set once, as (node to its sequence, number of edges). With `first`, only sets whose least first edge is that arc of the root.

    The sequences are changed in place and put back; take what you need at once.
    """
    near: dict[int, list[tuple[int, int, bool, int, int]]] = {}
    for src, dst, lab, is_open, *classes in arcs:
        here, there = classes or (0, 0)
        near.setdefault(src, []).append((dst, lab, is_open, here * k, there * k))
    for found in near.values():
        found.sort()
    size = k * n_classes
    seq = {root: [root_lab] + [0] * size}

    def edges_at(node: int, lab: int) -> list[tuple]:
        return [(node, lab, *arc) for arc in near.get(node, ())]

    def key(u: int, v: int) -> tuple[int, int]:
        return (u, v) if u < v else (v, u)

    def extend(candidates: list, banned: set, n: int) -> Iterator[tuple[dict[int, list[int]], int]]:
        barred = set(banned)
        for at, (u, lab_u, w, lab_w, w_open, here, there) in enumerate(candidates):
            edge = key(u, w)
            if edge in barred:
                continue
            barred.add(edge)
            if first is not None and n == 0 and at != first:
                continue
            new = w not in seq
            if new:
                seq[w] = [lab_w] + [0] * size
            lab_w = seq[w][0]
            seq[u][here + lab_w] += 1
            seq[w][there + lab_u] += 1
            yield seq, n + 1
            if n + 1 < e_max:
                more = candidates[at + 1 :] + (edges_at(w, lab_w) if new and w_open else [])
                yield from extend(more, barred, n + 1)
            seq[u][here + lab_w] -= 1
            seq[w][there + lab_u] -= 1
            if new:
                del seq[w]

    yield from extend(edges_at(root, root_lab), set(), 0)


def ball_tasks(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None, mask_root: bool, split: bool, classes: DataFrame | None = None, only: DataFrame | None = None, keep: Column | None = None) -> DataFrame:
    """root, root_lab, branches (null: the whole ball) and the ball's arcs as one array; only (root, branch) names the branches wanted, keep is a condition on root and branch."""
    start = seeds(g, roots, mask_root).select("root", F.col("lab0").alias("root_lab"))
    arcs = ball_arcs(g, roots, e_max, d_max, classes)
    gathered = arcs.groupBy("root").agg(F.array_sort(F.collect_list(F.struct("src", "dst", "dst_lab", "dst_open", "here", "there"))).alias("arcs"))
    rows = start.join(gathered, "root")
    if not split:
        return rows.select("root", "root_lab", "arcs", F.lit(None).cast("array<int>").alias("branches"))
    at_root = F.size(F.filter("arcs", lambda a: a.src == F.col("root")))
    if only is None and keep is None:
        blocks = F.transform(F.sequence(F.lit(0), at_root - 1, F.lit(BLOCK)), lambda b: F.sequence(b, F.least(b + BLOCK, at_root) - 1))
        return rows.select("root", "root_lab", "arcs", F.explode(blocks).alias("branches"))
    if only is None:
        only = rows.select("root", F.explode(F.sequence(F.lit(0), at_root - 1)).alias("branch")).where(keep)
    blocks = only.groupBy("root", F.floor(F.col("branch") / BLOCK).alias("block")).agg(F.collect_list("branch").alias("branches"))
    return rows.join(blocks, "root").select("root", "root_lab", "arcs", "branches")


def census_by_balls(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None = None, mask_root: bool = False, split: bool = True, timed: bool = False, keep: Column | None = None, only: DataFrame | None = None, classes: DataFrame | None = None, n_classes: int = 1) -> DataFrame:
    """root, code, n_edges, cnt as the level census has them; with `timed`, root, branch, subgraphs and seconds of each branch.

    keep, a condition on root and branch, or only, a table of them, selects
    branches. classes (u, v, at_u, at_v) gives each edge its class at both ends.
    """
    check_options(e_max, d_max)
    g, k = g.stored, width(g, mask_root)
    tasks = ball_tasks(g, roots, e_max, d_max, mask_root, split, classes, only, keep)
    schema = "root long, branch int, subgraphs long, seconds double" if timed else "root long, code string, n_edges int, cnt long"
    names = [f.split(" ")[0] for f in schema.split(", ")]
    types = [{"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "double": pa.float64()}[f.split(" ")[1]] for f in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            # a ball is a wide row: one at a time becomes Python objects
            for i in range(batch.num_rows):
                row = batch.slice(i, 1).to_pylist()[0]
                arcs = [tuple(a.values()) for a in row["arcs"]]
                out: list[tuple] = []
                whole: Counter = Counter()
                for branch in row["branches"] or [None]:
                    began = time.perf_counter()
                    counts: Counter = Counter()
                    for seq, n in enumerate_sets(row["root"], row["root_lab"], arcs, e_max, k, branch, n_classes):
                        counts[tuple(sorted(map(tuple, seq.values()), reverse=True)), n] += 1
                    if timed:
                        out.append((row["root"], branch, sum(counts.values()), time.perf_counter() - began))
                    else:
                        whole.update(counts)
                out += [(row["root"], "|".join(f"{s[0]}:{','.join(map(str, s[1:]))}" for s in code), n, c) for (code, n), c in whole.items()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out) if out else [[]] * len(names), types)], names=names)

    # dealt apart, so that a hub's blocks spread
    parts = tasks.repartition("root", "branches").mapInArrow(run, schema)
    if timed:
        return parts
    return parts.groupBy("root", "code", "n_edges").agg(F.sum("cnt").alias("cnt")).select("root", "code", "n_edges", "cnt")


def census_directed(g: TypedGraph, roots: DataFrame, directed: DataFrame, e_max: int, d_max: int | None = None) -> DataFrame:
    """The census with counts split by direction: first out-neighbours by label, then in-neighbours. directed: from, to, one row for each edge of the graph."""
    forth = F.col("from") < F.col("to")
    classes = directed.select(F.least("from", "to").alias("u"), F.greatest("from", "to").alias("v"), F.when(forth, 0).otherwise(1).alias("at_u"), F.when(forth, 1).otherwise(0).alias("at_v"))
    return census_by_balls(g, roots, e_max, d_max, classes=classes, n_classes=2)


def census_edge_typed(g: TypedGraph, roots: DataFrame, typed: DataFrame, n_types: int, e_max: int, d_max: int | None = None) -> DataFrame:
    """The census with a count for each edge type and label. typed: u, v, type from 1."""
    classes = typed.select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v"), (F.col("type") - 1).alias("at_u"), (F.col("type") - 1).alias("at_v"))
    return census_by_balls(g, roots, e_max, d_max, classes=classes, n_classes=n_types)
