"""Shape codes: the sorted labelled degree sequence of a small subgraph.

A node's sequence (its label, then how many neighbours it has of each label) is
packed into one integer, three bits a count, so that adding an edge is two
additions and sorting integers sorts sequences. A code is the integers in
descending order; its text form is lab:t1,t2,...|... .
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BITS = 3
#: Counts must fit their bits.
MOST_EDGES = (1 << BITS) - 1


def unit(lab: Column, k: int) -> Column:
    """What a neighbour of this label adds to a packed sequence over k labels."""
    return F.element_at(F.lit([1 << (BITS * (k - i)) for i in range(1, k + 1)]).cast("array<bigint>"), lab)


def base(lab: Column, k: int) -> Column:
    """The packed sequence of a node without neighbours."""
    return lab.cast("bigint") * F.lit(1 << (BITS * k)).cast("bigint")


def unpack(value: Column, k: int) -> Column:
    """A packed sequence as an array: label, then counts."""
    top = F.shiftright(value, BITS * k).cast("int")
    counts = [F.shiftright(value, BITS * (k - i)).bitwiseAND(F.lit(MOST_EDGES).cast("bigint")).cast("int") for i in range(1, k + 1)]
    return F.array(top, *counts)


def code_of(values: Column) -> Column:
    """Packed sequences in descending order."""
    return F.sort_array(values, asc=False)


def render(code: Column, k: int) -> Column:
    """The delimited text form of a packed code."""

    def one(value: Column) -> Column:
        label = F.shiftright(value, BITS * k).cast("string")
        places = [F.shiftright(value, BITS * (k - i)).bitwiseAND(F.lit(MOST_EDGES).cast("bigint")).cast("string") for i in range(1, k + 1)]
        return F.concat(label, F.lit(":"), F.concat_ws(",", *places))

    return F.array_join(F.transform(code, one), "|")


def compact(code: str, labels: list[str]) -> str:
    """The undelimited form with label letters, for labels of one character and counts below ten."""
    out = []
    for node in code.split("|"):
        lab, counts = node.split(":")
        out.append((labels + ["*"])[int(lab) - 1] + counts.replace(",", ""))
    if any(len(x) != 1 for x in labels) or re.search(r"\d\d", code):
        raise ValueError("labels of several characters or large counts need the delimited form")
    return "".join(out)


def node_sequences(members: list[tuple[int, int]], picked: list[tuple[int, int]], k: int) -> list[list[int]]:
    """Sequences of (node, label) members under (node, node) edges: the plain definition, for tests and small graphs."""
    lab = dict(members)
    out = []
    for node, own in members:
        counts = [0] * k
        for a, b in picked:
            if node in (a, b):
                counts[lab[b if node == a else a] - 1] += 1
        out.append([own, *counts])
    return out


def shape_code(members: list[tuple[int, int]], picked: list[tuple[int, int]], k: int) -> str:
    rows = sorted(node_sequences(members, picked, k), reverse=True)
    return "|".join(f"{r[0]}:{','.join(map(str, r[1:]))}" for r in rows)


def directed_code(members: list[tuple[int, int]], picked: list[tuple[int, int]], k: int) -> str:
    """Counts split by direction: label, out-neighbours by label, in-neighbours by label."""
    lab = dict(members)
    rows = []
    for node, own in members:
        out, into = [0] * k, [0] * k
        for a, b in picked:
            if a == node:
                out[lab[b] - 1] += 1
            if b == node:
                into[lab[a] - 1] += 1
        rows.append([own, *out, *into])
    return "|".join(f"{r[0]}:{','.join(map(str, r[1:]))}" for r in sorted(rows, reverse=True))


def edge_typed_code(members: list[tuple[int, int]], picked: list[tuple[int, int, int]], k: int, types: int) -> str:
    """Counts for each pair of edge type and label; picked edges carry a type from 1."""
    lab = dict(members)
    rows = []
    for node, own in members:
        counts = [0] * (k * types)
        for a, b, t in picked:
            if node in (a, b):
                counts[(t - 1) * k + lab[b if node == a else a] - 1] += 1
        rows.append([own, *counts])
    return "|".join(f"{r[0]}:{','.join(map(str, r[1:]))}" for r in sorted(rows, reverse=True))


def explain(df: DataFrame, code: str = "code") -> DataFrame:
    """Adds n_nodes, n_edges, is_tree and node_labels (sorted label places) of a text code."""
    nodes = F.split(code, r"\|")
    degree_sum = F.aggregate(F.flatten(F.transform(nodes, lambda n: F.split(F.split(n, ":")[1], ","))), F.lit(0).cast("bigint"), lambda a, x: a + x.cast("bigint"))
    n_nodes, n_edges = F.size(nodes).cast("bigint"), (degree_sum / 2).cast("bigint")
    labels = F.array_join(F.transform(nodes, lambda n: F.split(n, ":")[0]), ",")
    return df.withColumns({"n_nodes": n_nodes, "shape_edges": n_edges, "is_tree": n_nodes == n_edges + 1, "node_labels": labels})
