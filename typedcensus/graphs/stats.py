"""Degrees, label connectivity, cut-offs, and the choice of roots and sub-graphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.draws import RANGE, draw
from ..session import written
from .model import UNLABELED, TypedGraph


def degrees(g: TypedGraph) -> DataFrame:
    """nid, label, degree; isolated nodes have 0."""
    counted = g.half_arcs.groupBy(F.col("src").alias("nid")).agg(F.count(F.lit(1)).alias("degree"))
    return g.nodes.join(counted, "nid", "left").select("nid", "label", F.coalesce("degree", F.lit(0).cast("bigint")).alias("degree"))


def label_degrees(g: TypedGraph) -> DataFrame:
    """nid, dst_lab, cnt: neighbours of each label."""
    arcs = g.half_arcs.join(g.labelled.select(F.col("nid").alias("dst"), F.col("lab").alias("dst_lab")), "dst")
    return arcs.groupBy(F.col("src").alias("nid"), "dst_lab").agg(F.count(F.lit(1)).alias("cnt"))


def degree_histogram(g: TypedGraph) -> DataFrame:
    return degrees(g).groupBy("label", "degree").agg(F.count(F.lit(1)).alias("n_nodes"))


def label_connectivity(g: TypedGraph) -> DataFrame:
    """label_a <= label_b and the number of edges between them."""
    about = g.nodes
    e = g.edges.join(about.select(F.col("nid").alias("u"), F.col("label").alias("a")), "u").join(about.select(F.col("nid").alias("v"), F.col("label").alias("b")), "v")
    return e.groupBy(F.least("a", "b").alias("label_a"), F.greatest("a", "b").alias("label_b")).agg(F.count(F.lit(1)).alias("n_edges"))


def has_label_loops(g: TypedGraph) -> bool:
    return not label_connectivity(g).where("label_a = label_b").isEmpty()


def safe_edge_bound(g: TypedGraph) -> int:
    """Edges up to which codes identify shapes: 4 where equal labels are linked, else 5."""
    return 4 if has_label_loops(g) else 5


def cutoff_table(g: TypedGraph, percents: list[float]) -> DataFrame:
    """pct, d_max: the least degree that at least pct % of the nodes do not exceed; null, no cut, for 100."""
    by_degree = degrees(g).groupBy("degree").agg(F.count(F.lit(1)).alias("n"))
    # distinct degrees only: few rows, whatever the graph's size
    upto = by_degree.select("degree", F.sum("n").over(Window.orderBy("degree")).alias("below"), F.sum("n").over(Window.partitionBy()).alias("total"))
    asked = g.edges.sparkSession.createDataFrame([(float(p),) for p in percents], "pct double")
    hit = upto.crossJoin(F.broadcast(asked)).where(F.col("below") * 100 >= F.col("pct") * F.col("total"))
    return hit.groupBy("pct").agg(F.min("degree").alias("d")).select("pct", F.when(F.col("pct") < 100, F.col("d")).alias("d_max"))


def degree_cutoff(g: TypedGraph, percent: float, exact: bool = True) -> int | None:
    if percent >= 100:
        return None
    if not exact:
        return degrees(g).agg(F.percentile_approx("degree", percent / 100, 100_000)).first()[0]
    return cutoff_table(g, [percent]).first()["d_max"]


def graph_profile(g: TypedGraph) -> DataFrame:
    """Node count, degree sum and largest degree by label and degree class (powers of two), with all subtotals."""
    d = degrees(g).withColumn("degree_class", F.length(F.bin("degree")) * F.when(F.col("degree") > 0, 1).otherwise(0))
    out = d.cube("label", "degree_class").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("degree").alias("degree_sum"), F.max("degree").alias("degree_max"))
    return out.withColumn("degree_class", F.col("degree_class").cast("bigint"))


def induced(g: TypedGraph, condition: Column) -> TypedGraph:
    """The sub-graph that a condition on nodes (nid, label) induces."""
    kept = g.nodes.where(condition)
    ids = kept.select("nid")
    edges = g.edges.join(ids.withColumnRenamed("nid", "u"), "u", "left_semi").join(ids.withColumnRenamed("nid", "v"), "v", "left_semi")
    return TypedGraph(kept, edges, g.label_order)


def expand_seeds(g: TypedGraph, seeds: DataFrame, hops: int = 2, via: tuple[str, str] | None = None) -> DataFrame:
    """nid, hop: nodes within `hops` of the seeds, over edges between the two labels of `via` only if that is given."""
    arcs = g.half_arcs
    if via:
        ends = g.nodes.where(F.col("label").isin(*via))
        about = [ends.select(F.col("nid").alias(c), F.col("label").alias(f"{c}_label")) for c in ("src", "dst")]
        a, b = via
        arcs = arcs.join(about[0], "src").join(about[1], "dst").where(((F.col("src_label") == a) & (F.col("dst_label") == b)) | ((F.col("src_label") == b) & (F.col("dst_label") == a))).select("src", "dst")
    # every hop reads the arcs again: they are made once
    arcs = written(arcs, "expansion-arcs")
    found = seeds.select("nid").distinct().withColumn("hop", F.lit(0))
    for hop in range(1, hops + 1):
        reached = found.where(F.col("hop") == hop - 1).join(arcs, F.col("nid") == F.col("src")).select(F.col("dst").alias("nid")).distinct()
        found = written(found.unionByName(reached.join(found, "nid", "left_anti").withColumn("hop", F.lit(hop))), "expansion")
    return found


def near_roots(g: TypedGraph, roots: DataFrame) -> TypedGraph:
    """The edges with an end among the roots and their neighbours, and their nodes: all that sets of two edges around the roots depend on, degrees of what they grow from included. Written once."""
    first = roots.select(F.col("nid").alias("src")).distinct()
    reached = g.half_arcs.join(first, "src", "left_semi").select(F.col("dst").alias("src"))
    inner = written(reached.unionByName(first).distinct(), "near-roots")
    # an edge is found from its lesser end, or else from its greater one
    low, high = (inner.select(F.col("src").alias(end), F.lit(True).alias(f"by_{end}")) for end in "uv")
    edges = g.edges.join(low, "u", "left").join(high, "v", "left").where("by_u or by_v").select("u", "v", "weight")
    edges = written(edges, "near-edges")
    ends = edges.select(F.col("u").alias("nid")).unionByName(edges.select(F.col("v").alias("nid"))).unionByName(inner.select(F.col("src").alias("nid"))).distinct()
    return TypedGraph(written(g.nodes.join(ends, "nid", "left_semi").select("nid", "label"), "near-nodes"), edges, g.label_order)


def sample_roots(nodes: DataFrame, per_label: int = 250, seed: int = 1) -> DataFrame:
    """nid, label of min(per_label, available) nodes of each label, least by a draw."""
    w = Window.partitionBy("label").orderBy(draw(seed, F.col("nid")), "nid")
    return nodes.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= per_label).select("nid", "label")


def drop_hub_roots(roots: DataFrame, g: TypedGraph, percent: float = 95) -> DataFrame:
    """Roots whose degree is within the cut-off."""
    limit = cutoff_table(g, [percent]).select("d_max")
    return roots.join(degrees(g).select("nid", "degree"), "nid").crossJoin(F.broadcast(limit)).where("d_max is null or degree <= d_max").drop("degree", "d_max")


def hide_labels(g: TypedGraph, percent: float, seed: int = 1, keep: DataFrame | None = None) -> TypedGraph:
    """Labels of about percent % of the nodes become UNLABELED; nodes of `keep` (the test set) are left alone if it is given."""
    hidden = draw(seed, "hide", F.col("nid")) < F.lit(int(percent * RANGE / 100))
    nodes = g.nodes
    if keep is not None:
        nodes = nodes.join(keep.select("nid").distinct().withColumn("kept", F.lit(True)), "nid", "left")
        hidden = hidden & F.col("kept").isNull()
    order = g.label_order if UNLABELED in g.label_order else [*g.label_order, UNLABELED]
    return g.relabelled(nodes.select("nid", F.when(hidden, UNLABELED).otherwise(F.col("label")).alias("label")), order)
