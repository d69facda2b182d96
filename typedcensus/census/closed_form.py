"""Rooted census of up to three edges in closed form, from label degrees: no enumeration."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graphs.model import TypedGraph
from ..graphs.stats import degrees, label_degrees
from ..session import written
from .encode import BITS, base, code_of, render, unit
from .levels import check_options, width


def census_closed_form(g: TypedGraph, roots: DataFrame, e_max: int = 2, d_max: int | None = None, mask_root: bool = False) -> DataFrame:
    """root, code, n_edges, cnt for e_max of 1 or 2.

    One edge: a neighbour of each label. Two edges: two neighbours of the root,
    of one label or of two, or a path over an open neighbour. The root is always
    open. Work is linear in the edges.
    """
    check_options(e_max, d_max)
    if e_max not in (1, 2):
        raise ValueError("closed forms exist for one and two edges")
    k = width(g, mask_root)
    own = roots.select(F.col("nid").alias("root")).distinct().join(g.labelled.select(F.col("nid").alias("root"), F.col("lab").alias("root_lab")), "root")
    as_lab = F.lit(k) if mask_root else F.col("root_lab")
    near = own.join(label_degrees(g).withColumnRenamed("nid", "root"), "root").withColumn("as_lab", as_lab)
    one = near.select("root", code_of(F.array(base(F.col("as_lab"), k) + unit(F.col("dst_lab"), k), base(F.col("dst_lab"), k) + unit(F.col("as_lab"), k))).alias("packed"), F.lit(1).alias("n_edges"), "cnt")
    parts = [one]
    if e_max == 2:
        twice = near.alias("a").join(near.alias("b"), (F.col("a.root") == F.col("b.root")) & (F.col("a.dst_lab") <= F.col("b.dst_lab")))
        same = F.col("a.dst_lab") == F.col("b.dst_lab")
        many = F.when(same, F.col("a.cnt") * (F.col("a.cnt") - 1) / 2).otherwise(F.col("a.cnt") * F.col("b.cnt")).cast("bigint")
        centre = base(F.col("a.as_lab"), k) + unit(F.col("a.dst_lab"), k) + unit(F.col("b.dst_lab"), k)
        wedge = twice.select(F.col("a.root").alias("root"), code_of(F.array(centre, base(F.col("a.dst_lab"), k) + unit(F.col("a.as_lab"), k), base(F.col("b.dst_lab"), k) + unit(F.col("b.as_lab"), k))).alias("packed"), F.lit(2).alias("n_edges"), many.alias("cnt")).where("cnt > 0")
        # paths root - w - x: w's neighbours by label, less the root itself
        arcs = g.half_arcs.join(g.labelled.select(F.col("nid").alias("dst"), F.col("lab").alias("mid_lab")), "dst")
        if d_max is not None:
            arcs = arcs.join(degrees(g).where(F.col("degree") <= d_max).select(F.col("nid").alias("dst")), "dst", "left_semi")
        steps = own.withColumn("as_lab", as_lab).join(arcs.select(F.col("src").alias("root"), F.col("dst").alias("mid"), "mid_lab"), "root")
        far = steps.join(label_degrees(g).select(F.col("nid").alias("mid"), "dst_lab", F.col("cnt")), "mid")
        many = F.col("cnt") - F.when(F.col("dst_lab") == F.col("root_lab"), 1).otherwise(0)
        path = F.array(base(F.col("as_lab"), k) + unit(F.col("mid_lab"), k), base(F.col("mid_lab"), k) + unit(F.col("as_lab"), k) + unit(F.col("dst_lab"), k), base(F.col("dst_lab"), k) + unit(F.col("mid_lab"), k))
        parts += [wedge, far.select("root", code_of(path).alias("packed"), F.lit(2).alias("n_edges"), many.alias("cnt")).where("cnt > 0")]
    total = parts[0]
    for part in parts[1:]:
        total = total.unionByName(part)
    return total.groupBy("root", "packed", "n_edges").agg(F.sum("cnt").alias("cnt")).select("root", render(F.col("packed"), k).alias("code"), "n_edges", F.col("cnt").cast("bigint").alias("cnt"))


def _code(labels: list[int], edges: list[tuple[int, int]], k: int) -> str:
    """The text of the code of a shape: labels of its nodes, edges by their places."""
    values = [lab << (BITS * k) for lab in labels]
    for a, b in edges:
        values[a] += 1 << (BITS * (k - labels[b]))
        values[b] += 1 << (BITS * (k - labels[a]))
    one = lambda v: f"{v >> (BITS * k)}:" + ",".join(str(v >> (BITS * (k - i)) & ((1 << BITS) - 1)) for i in range(1, k + 1))
    return "|".join(map(one, sorted(values, reverse=True)))


def census_three_edges(g: TypedGraph, roots: DataFrame, d_max: int | None = None, mask_root: bool = False) -> DataFrame:
    """root, code, n_edges, cnt of one to three edges, for graphs whose labels allow no triangle: all sets are trees.

    Sums over a root's open neighbours w, and over w's own open neighbours x, say
    how many sets there are of each kind: neighbours of the root, one of them with
    a neighbour, one with two, or a path root - w - x - y. Only a node's sums move,
    so work is linear in the edges, whatever the number of sets.
    """
    if g.has_label_triangles:
        raise ValueError("labels that allow triangles have no closed form of three edges")
    k, links, near = width(g, mask_root), g.links, lambda name, lab: F.get(name, F.lit(lab - 1))
    is_open = F.lit(True) if d_max is None else F.col("degree") <= d_max
    about = g.counted.withColumn("open", is_open)
    own = roots.select(F.col("nid").alias("root")).distinct().join(about.select(F.col("nid").alias("root"), F.col("lab").alias("own"), F.col("near").alias("own_near"), F.col("open").alias("own_open")), "root", "left")
    known = F.when(F.col("own").isNull(), F.raise_error(F.concat(F.lit("no such node: "), F.col("root").cast("string")))).otherwise(F.col("own"))
    own = written(own.withColumn("own", known), "closed-roots")
    root_labels = sorted(r[0] for r in own.select("own").distinct().collect())
    firsts = sorted({w for r in root_labels for w in links.get(r, ())})
    seconds = sorted({x for w in firsts for x in links.get(w, ())})
    two = [(x, y) for x in seconds for y in links.get(x, ())]
    # of each w: its open neighbours by label, and theirs in turn
    arcs = g.half_arcs.join(about.where(F.col("lab").isin(seconds) & F.col("open")).select(F.col("nid").alias("src"), F.col("lab").alias("x_lab"), F.col("near").alias("x_near")), "src")
    at = F.col("x_lab")
    sums = [F.count_if(at == x).alias(f"o{x}") for x in seconds] + [F.sum(F.when(at == x, near("x_near", y)).otherwise(0)).alias(f"h{x}_{y}") for x, y in two]
    ways = arcs.groupBy(F.col("dst").alias("nid")).agg(*sums) if sums else None
    middle = about.where(F.col("lab").isin(firsts) & F.col("open")).select("nid", F.col("lab").alias("w_lab"), F.col("near").alias("w_near"))
    middle = middle.join(ways, "nid", "left") if sums else middle
    met = g.half_arcs.select(F.col("src").alias("root"), F.col("dst").alias("nid")).join(middle, "nid").join(own.select("root", "own"), "root")
    none = F.lit(0).cast("bigint")
    # a neighbour's own neighbours, less the root
    rest = lambda x: near("w_near", x) - F.when(F.col("own") == x, 1).otherwise(0)
    halves = lambda c: F.call_function("div", c, F.lit(2))
    total = {}
    for w in firsts:
        total[f"n{w}"] = F.lit(1).cast("bigint"), w
        for i, x in enumerate(links[w]):
            total[f"a{w}_{x}"] = rest(x), w
            total[f"f{w}_{x}_{x}"] = halves(rest(x) * (rest(x) - 1)), w
            total |= {f"f{w}_{x}_{y}": (rest(x) * rest(y), w) for y in links[w][i + 1 :]}
            total |= {f"g{w}_{x}_{y}": (F.coalesce(f"h{x}_{y}", none) - (F.coalesce(f"o{x}", none) if y == w else 0), w) for y in links.get(x, ())}
    summed = met.groupBy("root").agg(*[F.sum(F.when(F.col("w_lab") == w, value).otherwise(0)).alias(name) for name, (value, w) in total.items()] or [F.count(F.lit(1)).alias("n")])
    rows = own.join(summed, "root", "left").fillna(0, list(total))
    shapes = []
    for r in root_labels:
        c, R = {lab: near("own_near", lab) for lab in links.get(r, ())}, k if mask_root else r
        found: dict[tuple[str, int], list] = {}

        def add(labels: list[int], edges: list[tuple[int, int]], cnt) -> None:
            found.setdefault((_code([R, *labels], edges, k), len(edges)), []).append(cnt)

        for i, w in enumerate(links.get(r, ())):
            add([w], [(0, 1)], c[w])
            later = links[r][i:]
            for v in later:
                add([w, v], [(0, 1), (0, 2)], halves(c[w] * (c[w] - 1)) if v == w else c[w] * c[v])
                for u in links[r][links[r].index(v) :]:
                    times = {lab: (w, v, u).count(lab) for lab in (w, v, u)}
                    many = F.lit(1)
                    for lab, n in times.items():
                        many = many * (c[lab] if n == 1 else halves(c[lab] * (c[lab] - 1)) if n == 2 else F.call_function("div", c[lab] * (c[lab] - 1) * (c[lab] - 2), F.lit(6)))
                    add([w, v, u], [(0, 1), (0, 2), (0, 3)], many)
            for j, x in enumerate(links[w]):
                one = F.col(f"a{w}_{x}")
                add([w, x], [(0, 1), (1, 2)], one)
                for v in links[r]:
                    add([w, x, v], [(0, 1), (1, 2), (0, 3)], one * (c[v] - (1 if v == w else 0)))
                for y in links[w][j:]:
                    add([w, x, y], [(0, 1), (1, 2), (1, 3)], F.col(f"f{w}_{x}_{y}"))
                for y in links.get(x, ()):
                    back = F.when(F.col("own_open"), F.col(f"n{w}") * (c[y] - (1 if y == w else 0))).otherwise(0) if x == r and y in c else F.lit(0)
                    add([w, x, y], [(0, 1), (1, 2), (2, 3)], F.col(f"g{w}_{x}_{y}") - back)
        for (code, n), parts in found.items():
            cnt = parts[0]
            for part in parts[1:]:
                cnt = cnt + part
            shapes.append(F.struct(F.lit(code).alias("code"), F.lit(n).alias("n_edges"), F.when(F.col("own") == r, cnt.cast("bigint")).otherwise(none).alias("cnt")))
    if not shapes:
        return own.select("root", F.lit("").alias("code"), F.lit(0).alias("n_edges"), none.alias("cnt")).where(F.lit(False))
    return rows.select("root", F.inline(F.array(*shapes))).where("cnt > 0")
