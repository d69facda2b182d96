"""Typed graphs: undirected simple graphs whose nodes carry one label each."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..session import written

#: Node ids are type code * 10**12 + key; a letter names the type.
TYPE_CODES = {"R": 1, "N": 2, "C": 3, "S": 4, "P": 5, "O": 6, "D": 7, "K": 8, "U": 9, "E": 10, "T": 11, "H": 12, "W": 13, "X": 14, "G": 15}
SPAN = 10**12
#: Graphs of many slices are one graph: a slice's number times this is added to its node ids.
SLICE = 100 * SPAN
UNLABELED = "unlabeled"


def node_id(letter: str, key: Column | str) -> Column:
    return (F.col(key) if isinstance(key, str) else key).cast("bigint") + F.lit(TYPE_CODES[letter] * SPAN)


def label_of(nid: Column) -> Column:
    """The letter of a node id's type."""
    code = F.floor((nid % SLICE) / SPAN).cast("int")
    return F.element_at(F.create_map(*[F.lit(x) for pair in ((v, k) for k, v in TYPE_CODES.items()) for x in pair]), code)


def canonical_edges(pairs: DataFrame, weight: str | None = None, directed: bool = False, keys: tuple[str, ...] = ()) -> DataFrame:
    """Loop-free distinct edges u < v (as given when directed) with weight: the sum of a column, or how often a pair occurs."""
    measured = F.sum(weight) if weight else F.count(F.lit(1))
    ends = [F.col("u"), F.col("v")] if directed else [F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")]
    rows = pairs.where("u <> v").select(*keys, *ends, *([weight] if weight else []))
    return rows.groupBy(*keys, "u", "v").agg(measured.cast("bigint").alias("weight"))


@dataclass
class TypedGraph:
    """nodes (nid, label) and canonical edges (u, v, weight); label_order fixes the places of labels in codes."""

    nodes: DataFrame
    edges: DataFrame
    label_order: list[str] = field(default_factory=list)

    @classmethod
    def from_pairs(cls, pairs: DataFrame, label_order: list[str]) -> TypedGraph:
        """Nodes are the ends of the pairs, labelled by type; a loop's node stays, without an edge."""
        edges = canonical_edges(pairs)
        ends = pairs.select(F.col("u").alias("nid")).unionByName(pairs.select(F.col("v").alias("nid"))).distinct()
        return cls(ends.withColumn("label", label_of(F.col("nid"))), edges, sorted(label_order))

    def lab(self, label: Column) -> Column:
        """1-based place of a label in the order."""
        return F.array_position(F.lit(self.label_order), label).cast("int")

    @cached_property
    def labelled(self) -> DataFrame:
        return self.nodes.select("nid", "label", self.lab(F.col("label")).alias("lab"))

    @cached_property
    def half_arcs(self) -> DataFrame:
        """Both directions of every edge."""
        return self.edges.select(F.col("u").alias("src"), F.col("v").alias("dst")).unionByName(self.edges.select(F.col("v").alias("src"), F.col("u").alias("dst")))

    @cached_property
    def arcs(self) -> DataFrame:
        """src, dst, src_lab, dst_lab, src_deg, dst_deg: each edge in both directions, with labels and degrees of both ends."""
        about = self.labelled.join(self.half_arcs.groupBy(F.col("src").alias("nid")).agg(F.count(F.lit(1)).alias("deg")), "nid").select("nid", "lab", "deg")
        arcs = self.half_arcs.join(about.select(F.col("nid").alias("src"), F.col("lab").alias("src_lab"), F.col("deg").alias("src_deg")), "src")
        return arcs.join(about.select(F.col("nid").alias("dst"), F.col("lab").alias("dst_lab"), F.col("deg").alias("dst_deg")), "dst").select("src", "dst", "src_lab", "dst_lab", "src_deg", "dst_deg")

    @cached_property
    def stored(self) -> TypedGraph:
        """The same graph read from written nodes and edges: whatever built it runs once. A stored graph is its own."""
        made = TypedGraph(written(self.nodes.select("nid", "label"), "graph-nodes"), written(self.edges, "graph-edges"), self.label_order)
        made.stored = made
        return made

    @cached_property
    def counted(self) -> DataFrame:
        """nid, lab, degree, near: how many neighbours a node has, and of each label, by its place. Written once."""
        arcs = self.half_arcs.join(self.labelled.select(F.col("nid").alias("dst"), F.col("lab").alias("dst_lab")), "dst")
        near = F.array(*[F.count_if(F.col("dst_lab") == i + 1) for i in range(len(self.label_order))])
        found = arcs.groupBy(F.col("src").alias("nid")).agg(F.count(F.lit(1)).alias("degree"), near.alias("near"))
        none = F.array(*[F.lit(0).cast("bigint") for _ in self.label_order])
        rows = self.labelled.join(found, "nid", "left").select("nid", "lab", F.coalesce("degree", F.lit(0).cast("bigint")).alias("degree"), F.coalesce("near", none).alias("near"))
        return written(rows, "graph-counted")

    @cached_property
    def links(self) -> dict[int, list[int]]:
        """The places of the labels that each label's nodes are linked to."""
        met = self.counted.groupBy("lab").agg(*[F.max(F.get("near", F.lit(i))).alias(str(i + 1)) for i in range(len(self.label_order))])
        return {r["lab"]: [b for b in range(1, len(self.label_order) + 1) if r[str(b)]] for r in met.collect()}

    @property
    def has_label_triangles(self) -> bool:
        """Whether some three labels, equal ones too, are all linked to each other: only then may three edges be a triangle."""
        return any(a in self.links.get(c, ()) for a, near in self.links.items() for b in near for c in self.links.get(b, ()))

    def validate(self) -> dict[str, int]:
        """Counts of violations: nodes without or outside the labels, repeated nodes, loops, reversed or dangling edges."""
        n = self.labelled.agg(F.count_if(F.col("label").isNull()).alias("null_labels"), F.count_if(F.col("lab") == 0).alias("unknown_labels"), (F.count(F.lit(1)) - F.count_distinct("nid")).alias("repeated_nodes")).first()
        e = self.edges.agg(F.count_if(F.col("u") >= F.col("v")).alias("not_canonical")).first()
        dangling = self.half_arcs.join(self.nodes, F.col("src") == F.col("nid"), "left_anti").count()
        return {**n.asDict(), **e.asDict(), "dangling_ends": dangling}

    def checked(self) -> TypedGraph:
        if bad := {k: v for k, v in self.validate().items() if v}:
            raise ValueError(f"not a typed graph: {bad}")
        return self

    def relabelled(self, nodes: DataFrame, label_order: list[str]) -> TypedGraph:
        return TypedGraph(nodes, self.edges, label_order)
