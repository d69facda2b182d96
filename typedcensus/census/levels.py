"""Rooted census by levels: all edge sets of j edges grow into those of j + 1.

A state is a root, its members (node, label, whether it may be grown from, packed
sequence, the step at which it came) and its picked edges in their own order:
each time the least edge that can be added. All are columns of their own, so that
growth is plain arithmetic in generated code. Growth joins open members with arcs
and keeps a child only if its new edge is the last in the child's own order, so
each edge set has one parent and nothing is merged or shuffled but for the join.
Neighbours of one label that a node alone is linked to, other than roots, are
alike: of n such ones only the first e_max by id are arcs, and each is added only
after those before it. A state then stands for as many edge sets as there are
ways to choose its ones, the product of binomials in its column `times`.
With group_last the last level is not made: newcomers of one label at one member
give the same shape, so label degrees are joined instead of arcs. An edge set
then is reached from as many parents as it has removable edges, r of them, and
each parent adds WEIGHT / r of it, times the edge sets the parent stands for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..graphs.model import TypedGraph
from ..graphs.stats import label_degrees
from ..session import written
from .encode import MOST_EDGES, base, code_of, render, unit

#: The least common multiple of 1 to 7: every share WEIGHT / r is whole.
WEIGHT = 420
#: Shuffle bytes are cut from lineage at every level from this one on.
WRITE_FROM = 2
#: Labels fit below this number, so a pair of them is one integer.
SPREAD = 64


def check_options(e_max: int, d_max: int | None) -> None:
    if not 0 <= e_max <= MOST_EDGES:
        raise ValueError(f"e_max must be from 0 to {MOST_EDGES}")
    if d_max is not None and d_max < 0:
        raise ValueError("d_max must not be negative")


def width(g: TypedGraph, mask_root: bool) -> int:
    """Labels of a code, with the mask's own one."""
    return len(g.label_order) + int(mask_root)


def seeds(g: TypedGraph, roots: DataFrame, mask_root: bool) -> DataFrame:
    """The states without edges. A root that is not in the graph is an error at run time."""
    k = width(g, mask_root)
    about = g.labelled.select(F.col("nid").alias("root"), F.col("lab").alias("own_lab"))
    rows = roots.select(F.col("nid").alias("root")).distinct().join(about, "root", "left")
    known = F.when(F.col("own_lab").isNull(), F.raise_error(F.concat(F.lit("no such node: "), F.col("root").cast("string")))).otherwise(F.col("own_lab"))
    lab = F.lit(k) if mask_root else F.col("own_lab")
    rows = rows.withColumn("own_lab", known)
    return rows.select("root", F.lit(1).alias("size"), F.col("root").alias("nid0"), lab.cast("int").alias("lab0"), unit(lab.cast("int"), k).alias("unit0"), F.col("own_lab").alias("own0"), F.lit(True).alias("open0"), base(lab, k).alias("val0"), F.lit(0).alias("step0"), F.lit(1).cast("bigint").alias("times"))


def usable_arcs(g: TypedGraph, d_max: int | None) -> DataFrame:
    """Arcs with open: whether their far end may be grown from."""
    is_open = F.lit(True) if d_max is None else F.col("dst_deg") <= d_max
    return g.arcs.select("src", "dst", "src_lab", "dst_lab", is_open.alias("dst_open"))


def level_arcs(g: TypedGraph, d_max: int | None, k: int, roots: DataFrame, e_max: int) -> DataFrame:
    """Usable arcs with the numbers that their far end brings to a code; written once, as every level reads them.

    before, num, den: for the i-th of n neighbours that are alike, the one before it and the factor num/den, (n - i + 1)/i, that choosing it adds.
    """
    is_open = F.lit(True) if d_max is None else F.col("dst_deg") <= d_max
    made = g.arcs.select("src", "dst", "src_lab", "dst_lab", is_open.alias("dst_open"), ((F.col("src_deg") == 1) | (F.col("dst_deg") == 1)).alias("single"), (F.col("dst_deg") == 1).alias("lone"))
    arcs = written(made.withColumns({"dst_unit": unit(F.col("dst_lab"), k), "dst_base": base(F.col("dst_lab"), k)}), "census-arcs")
    one, no = F.lit(1).cast("bigint"), F.lit(None).cast("bigint")
    plain = {"before": no, "num": one, "den": one}
    if arcs.where("lone").isEmpty():
        return arcs.drop("single", "lone").withColumns(plain)
    kept = roots.select(F.col("nid")).distinct()
    single = arcs.where("single")
    pendants = written(single.where("lone").select(F.col("dst").alias("nid")).join(kept, "nid", "left_anti"), "census-pendants")
    hung = single.where("lone").join(pendants.select(F.col("nid").alias("dst")), "dst", "left_semi")
    group = Window.partitionBy("src", "dst_lab").orderBy("dst")
    first = hung.withColumn("i", F.row_number().over(group).cast("bigint")).where(F.col("i") <= e_max)
    n = hung.groupBy("src", "dst_lab").agg(F.count(F.lit(1)).alias("n"))
    first = first.join(n, ["src", "dst_lab"]).withColumns({"before": F.lag("dst").over(group), "num": F.col("n") - F.col("i") + 1, "den": F.col("i")})
    # nothing grows from a pendant but back, and a lone root's own arcs stay
    other = single.join(pendants.select(F.col("nid").alias("dst")), "dst", "left_anti").join(pendants.select(F.col("nid").alias("src")), "src", "left_anti")
    names = [*arcs.drop("single", "lone").columns, *plain]
    few = written(other.withColumns(plain).select(*names).unionByName(first.select(*names)), "census-alike")
    return arcs.where("not single").withColumns(plain).select(*names).unionByName(few)


def _pick(at: Column, names: list[str]) -> Column:
    """The column whose place is `at`; null where `at` is."""
    out = F.when(at == 0, F.col(names[0]))
    for i, name in enumerate(names[1:], 1):
        out = out.when(at == i, F.col(name))
    return out


def grow(states: DataFrame, arcs: DataFrame, level: int) -> DataFrame:
    """All edge sets of `level` edges from those of one less, each once. An edge may be added at an open member.

    An edge that could be added from some step on comes last in the child's order
    if it is greater than all edges picked after that step.
    """
    old, steps = range(level), range(1, level)
    places = F.array(*[F.struct(F.lit(i).alias("at"), F.col(f"nid{i}").alias("at_nid"), F.col(f"unit{i}").alias("at_unit"), F.col(f"step{i}").alias("at_step"), F.col(f"open{i}").alias("at_open")) for i in old])
    at = states.select("*", F.inline(places)).where("at_open")
    met = at.join(arcs, F.col("at_nid") == F.col("src"))
    inside = F.coalesce(*[F.when(F.col(f"nid{i}") == F.col("dst"), i) for i in old])
    met = met.select("*", F.least("src", "dst").alias("eu"), F.greatest("src", "dst").alias("ev"), inside.alias("inside"))
    # an edge between two open members is met at the one that came first
    first = F.col("inside").isNull() | ~_pick(F.col("inside"), [f"open{i}" for i in old]) | (F.col("at_step") < _pick(F.col("inside"), [f"step{i}" for i in old]))
    for i in steps:
        new = (F.col(f"u{i}") != F.col("eu")) | (F.col(f"v{i}") != F.col("ev"))
        last = (F.col(f"u{i}") < F.col("eu")) | ((F.col(f"u{i}") == F.col("eu")) & (F.col(f"v{i}") < F.col("ev")))
        first = first & new & ((F.col("at_step") >= i) | last)
    ready = F.coalesce(F.col("before").isNull(), F.lit(False))
    for i in old:
        ready = ready | F.coalesce(F.col(f"nid{i}") == F.col("before"), F.lit(False))
    met = met.where(first & ready)
    far = F.coalesce(_pick(F.col("inside"), [f"unit{i}" for i in old]), F.col("dst_unit"))
    met = met.withColumn("far", far)
    come = {"nid": F.col("dst"), "lab": F.col("dst_lab"), "unit": F.col("dst_unit"), "own": F.col("dst_lab"), "open": F.col("dst_open"), "val": F.col("dst_base") + F.col("at_unit"), "step": F.lit(level)}
    columns = [F.col("root"), F.when(F.col("inside").isNull(), F.col("size") + 1).otherwise(F.col("size")).alias("size"), F.expr("times * num div den").alias("times")]
    for i in range(level + 1):
        is_new = F.col("inside").isNull() & (F.col("size") == i)
        for name, value in come.items():
            kept = F.col(f"{name}{i}") if i < level else F.lit(None)
            if name == "val" and i < level:
                kept = kept + F.when(F.col("at") == i, F.col("far")).when(F.col("inside") == i, F.col("at_unit")).otherwise(0)
            # the root is never new
            columns.append((F.when(is_new, value).otherwise(kept) if i else kept).alias(f"{name}{i}"))
    columns += [F.col(f"{end}{i}") for i in steps for end in "uv"]
    return met.select(*columns, F.col("eu").alias(f"u{level}"), F.col("ev").alias(f"v{level}"))


def in_arrays(states: DataFrame, level: int) -> DataFrame:
    """root, times, members and picked as arrays, the edges by their ends."""
    member = [F.struct(*[F.col(f"{name}{i}").alias(name) for name in ("nid", "lab", "own", "open", "val")]) for i in range(level + 1)]
    picked = [F.struct(F.col(f"u{i}").alias("u"), F.col(f"v{i}").alias("v")) for i in range(1, level + 1)]
    picked = F.array(*picked) if picked else F.array().cast("array<struct<u:bigint,v:bigint>>")
    return states.select("root", "times", F.slice(F.array(*member), F.lit(1), F.col("size")).alias("members"), picked.alias("picked"))


def emit(states: DataFrame, level: int) -> DataFrame:
    """root, packed code and its count. States are counted by their sequences as they stand first, as numbers; only what differs is sorted to codes."""
    values = [f"val{i}" for i in range(level + 1)]
    counted = states.groupBy("root", "size", *values).agg(F.sum("times").alias("cnt"))
    packed = F.slice(code_of(F.array(*values)), F.lit(1), F.col("size"))
    return counted.groupBy("root", packed.alias("packed")).agg(F.sum("cnt").alias("cnt"))


def growable(picked: Column, members: Column, root: Column, rounds: int) -> Column:
    """Nodes that growth from the root reaches over the picked edges, attaching at open members only."""

    def is_open(n: Column) -> Column:
        return F.exists(members, lambda m: (m.nid == n) & m.open)

    # both ends of an edge are reached once an open end is
    def spread(reached: Column, _: Column) -> Column:
        used = F.filter(picked, lambda e: (F.array_contains(reached, e.u) & is_open(e.u)) | (F.array_contains(reached, e.v) & is_open(e.v)))
        return F.array_distinct(F.concat(reached, F.transform(used, lambda e: e.u), F.transform(used, lambda e: e.v)))

    return F.aggregate(F.sequence(F.lit(1), F.lit(max(1, rounds))), F.array(root), spread)


def removable(picked: Column, members: Column, root: Column, keep: Column | None, rounds: int) -> Column:
    """How many picked edges can be taken away so that the rest still grows from the root and still holds the node `keep`.

    In a tree these are the edges to its leaves, but for the root and `keep`; only sets with a cycle need each edge tried.
    """
    uses = lambda m: F.size(F.filter(picked, lambda e: (e.u == m.nid) | (e.v == m.nid)))
    spare = lambda m: (m.nid != root) & (F.lit(True) if keep is None else m.nid != keep)
    leaves = F.size(F.filter(members, lambda m: spare(m) & (uses(m) == 1)))

    def still(e: Column) -> Column:
        rest = F.filter(picked, lambda x: x != e)

        def judge(reached: Column) -> Column:
            fine = F.forall(rest, lambda x: (F.array_contains(reached, x.u) & F.exists(members, lambda m: (m.nid == x.u) & m.open)) | (F.array_contains(reached, x.v) & F.exists(members, lambda m: (m.nid == x.v) & m.open)))
            return fine if keep is None else fine & F.array_contains(reached, keep)

        return F.get(F.transform(F.array(growable(rest, members, root, rounds)), judge), 0)

    return F.when(F.size(members) == F.size(picked) + 1, leaves).otherwise(F.size(F.filter(picked, still)))


def grouped_last(states: DataFrame, g: TypedGraph, arcs: DataFrame, k: int, n_picked: int) -> DataFrame:
    """root, packed code and weight (WEIGHT times the count) of all sets of one more edge, without making them."""
    # graph edges among the members: the picked ones are known, and pairs whose labels never link need no look
    states = written(in_arrays(states, n_picked).withColumn("state", F.monotonically_increasing_id()), "census-parents")
    linking = {(r["src_lab"], r["dst_lab"]) for r in arcs.select("src_lab", "dst_lab").distinct().collect()}
    may_link = F.array(*[F.lit(a * SPREAD + b) for a, b in sorted(linking)]) if linking else F.array().cast("array<int>")

    def partners(a: Column) -> Column:
        return F.filter("members", lambda b: (a.nid < b.nid) & F.array_contains(may_link, a.own * SPREAD + b.own) & ~F.exists("picked", lambda e: (e.u == a.nid) & (e.v == b.nid)))

    pairs = states.select("state", F.explode(F.flatten(F.transform("members", lambda a: F.transform(partners(a), lambda b: F.struct(a.nid.alias("u"), b.nid.alias("v")))))).alias("pair")).select("state", "pair.*")
    among = pairs.join(g.edges.select("u", "v"), ["u", "v"]).groupBy("state").agg(F.collect_list(F.struct("u", "v")).alias("unpicked"))
    full = states.join(among, "state", "left").withColumn("unpicked", F.coalesce("unpicked", F.array().cast("array<struct<u:bigint,v:bigint>>")))
    full = full.withColumn("inner_edges", F.concat("picked", "unpicked"))

    # (a) newcomers by label
    at = full.select("*", F.explode(F.filter("members", lambda m: m.open)).alias("at"))
    at = at.withColumn("r", 1 + removable(F.col("picked"), F.col("members"), F.col("root"), F.col("at.nid"), n_picked))
    met = at.join(label_degrees(g).withColumnRenamed("nid", "at_nid"), F.col("at.nid") == F.col("at_nid"))
    inside = F.size(F.filter("members", lambda m: (m.own == F.col("dst_lab")) & F.exists("inner_edges", lambda e: ((e.u == m.nid) & (e.v == F.col("at.nid"))) | ((e.v == m.nid) & (e.u == F.col("at.nid"))))))
    met = met.withColumn("outside", F.col("cnt") - inside).where("outside > 0")
    values = F.transform("members", lambda m: F.when(m.nid == F.col("at.nid"), m.val + unit(F.col("dst_lab"), k)).otherwise(m.val))
    packed = code_of(F.concat(values, F.array(base(F.col("dst_lab"), k) + unit(F.col("at.lab"), k))))
    fresh = met.select("root", packed.alias("packed"), (F.col("times") * F.col("outside") * (F.lit(WEIGHT) / F.col("r")).cast("bigint")).alias("weight"))
    # (b) closing edges, one by one
    closing = full.select("root", "times", "members", "picked", F.explode("unpicked").alias("edge"))
    ends = F.filter("members", lambda m: (m.nid == F.col("edge.u")) | (m.nid == F.col("edge.v")))
    closing = closing.withColumn("ends", ends).where(F.exists("ends", lambda m: m.open))
    whole = F.concat("picked", F.array("edge"))
    closing = closing.withColumn("r", removable(whole, F.col("members"), F.col("root"), None, n_picked + 1))
    a, b = F.get("ends", 0), F.get("ends", 1)
    values = F.transform("members", lambda m: F.when(m.nid == a["nid"], m.val + unit(b["lab"], k)).when(m.nid == b["nid"], m.val + unit(a["lab"], k)).otherwise(m.val))
    closed = closing.select("root", code_of(values).alias("packed"), (F.col("times") * (F.lit(WEIGHT) / F.col("r")).cast("bigint")).alias("weight"))
    return fresh.unionByName(closed).groupBy("root", "packed").agg(F.sum("weight").alias("weight"))


def census_by_levels(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None = None, mask_root: bool = False, min_edges: int = 1, group_last: bool = False) -> DataFrame:
    """root, code, n_edges, cnt: how many connected edge sets around each root have each code."""
    check_options(e_max, d_max)
    g, k = g.stored, width(g, mask_root)
    states, arcs = seeds(g, roots, mask_root), level_arcs(g, d_max, k, roots, e_max)
    found = []
    if min_edges == 0:
        found.append(emit(states, 0).withColumn("n_edges", F.lit(0)))
    for level in range(1, e_max + 1):
        if group_last and level == e_max and level > 1:
            weighed = grouped_last(states, g, arcs, k, level - 1)
            whole = F.when(F.col("weight") % WEIGHT == 0, F.col("weight") / WEIGHT).otherwise(F.raise_error(F.lit("shares of an edge set do not add up")))
            found.append(weighed.select("root", "packed", whole.cast("bigint").alias("cnt"), F.lit(level).alias("n_edges")))
            break
        states = grow(states, arcs, level)
        if WRITE_FROM <= level < e_max:
            states = written(states, "census-level")
        found.append(emit(states, level).withColumn("n_edges", F.lit(level)))
    if not found:
        found.append(emit(states, 0).withColumn("n_edges", F.lit(0)).where(F.lit(False)))
    total = found[0]
    for part in found[1:]:
        total = total.unionByName(part)
    return total.select("root", render(F.col("packed"), k).alias("code"), "n_edges", F.col("cnt").cast("bigint").alias("cnt"))
