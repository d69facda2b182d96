"""One entry to all census strategies, with a size forecast that chooses between them."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import RANGE, draw
from ..graphs.model import TypedGraph
from ..graphs.stats import degrees, drop_hub_roots
from ..session import written
from .balls import census_by_balls
from .canonical import census_exact
from .closed_form import census_closed_form, census_three_edges
from .hashing import sequence_hash
from .levels import census_by_levels

#: States that the level strategy may write, about 200 bytes each.
STATE_BUDGET = 2_000_000_000


@dataclass(frozen=True)
class CensusSpec:
    """e_max: most edges. d_max: larger degrees are not grown from, None for no cut; roots are exempt. min_edges 0 adds the lone root."""

    e_max: int = 5
    d_max: int | None = None
    mask_root: bool = False
    min_edges: int = 1
    strategy: str = "auto"
    key: str = "code"
    state_budget: int = STATE_BUDGET


class CensusTooLarge(ValueError):
    """The forecast exceeds the budget of every exact strategy; lower e_max or d_max, drop hub roots, or sample."""


def sampled_branches(g: TypedGraph, roots: DataFrame, sample: int, seed: int = 1) -> tuple[DataFrame, int]:
    """(root, branch) of at most `sample` first edges of the roots, least by a draw, and how many there are in all. Branches are places among a root's neighbours by id."""
    deg = roots.select(F.col("nid").alias("root")).distinct().join(degrees(g).select(F.col("nid").alias("root"), "degree"), "root").where("degree > 0")
    every = deg.select("root", F.explode(F.sequence(F.lit(0), (F.col("degree") - 1).cast("int"))).alias("branch"))
    total = deg.agg(F.sum("degree")).first()[0] or 0
    return written(every.orderBy(draw(seed, "forecast", F.col("root"), F.col("branch")), "root", "branch").limit(sample), "forecast-branches"), int(total)


def predict_census(g: TypedGraph, roots: DataFrame, e_max: int, d_max: int | None = None, sample: int = 64, deepest: int = 4, seed: int = 1) -> DataFrame:
    """n_edges, predicted: exact for one and two edges; up to `deepest` by enumerating a sample of first-edge branches; beyond it each level grows as the last one did."""
    g = g.stored
    small = census_closed_form(g, roots, min(2, max(1, e_max)), d_max).groupBy("n_edges").agg(F.sum("cnt").cast("double").alias("predicted"))
    counts = {r["n_edges"]: r["predicted"] for r in small.collect()}
    if e_max > 2:
        chosen, total = sampled_branches(g, roots, sample, seed)
        n = chosen.count()
        few = roots.join(chosen.select(F.col("root").alias("nid")).distinct(), "nid", "left_semi")
        found = census_by_balls(g, few, min(e_max, deepest), d_max, only=chosen).groupBy("n_edges").agg(F.sum("cnt").alias("cnt"))
        counts |= {r["n_edges"]: r["cnt"] * total / n for r in found.collect() if r["n_edges"] > 2}
    rows = []
    for level in range(1, e_max + 1):
        if level not in counts:
            before, last = counts.get(level - 2, 0.0), counts.get(level - 1, 0.0)
            counts[level] = last * last / before if before and level > deepest else 0.0
        rows.append((level, float(counts[level])))
    return g.edges.sparkSession.createDataFrame(rows or [(0, 0.0)], "n_edges int, predicted double")


def choose(g: TypedGraph, roots: DataFrame, spec: CensusSpec) -> str:
    if spec.e_max <= 2 and spec.min_edges == 1 and spec.e_max >= 1:
        return "closed"
    if spec.e_max == 3 and spec.min_edges == 1 and not g.has_label_triangles:
        return "closed"
    sizes = {r["n_edges"]: r["predicted"] for r in predict_census(g, roots, spec.e_max, spec.d_max).collect()}
    states = sum(v for n, v in sizes.items() if n < spec.e_max)
    # the last level is counted as it is made, so making it is cheaper than grouping until it outgrows its parents by far
    if sum(sizes.values()) <= min(spec.state_budget, 40 * states):
        return "levels"
    if states <= spec.state_budget:
        return "grouped"
    if states <= spec.state_budget * 50:
        return "balls"
    raise CensusTooLarge(f"about {states:.3g} states are forecast, the budget is {spec.state_budget:.3g}")


def census(g: TypedGraph, roots: DataFrame, spec: CensusSpec | None = None, **options) -> DataFrame:
    """root, code, n_edges, cnt. Every strategy gives the same table."""
    spec = spec or CensusSpec(**options)
    g = g.stored
    args = (g, roots, spec.e_max, spec.d_max, spec.mask_root)
    if spec.key == "exact":
        return census_exact(*args)
    strategy = choose(g, roots, spec) if spec.strategy == "auto" else spec.strategy
    if strategy == "closed":
        found = census_three_edges(g, roots, spec.d_max, spec.mask_root) if spec.e_max == 3 else census_closed_form(*args)
    elif strategy in ("levels", "grouped"):
        found = census_by_levels(*args, min_edges=spec.min_edges, group_last=strategy == "grouped")
    elif strategy == "balls":
        found = census_by_balls(*args)
    else:
        raise ValueError(f"no such strategy: {strategy}")
    if spec.key == "sequence_hash":
        return found.withColumn("key", F.struct(sequence_hash(F.col("code"), 0).alias("a"), sequence_hash(F.col("code"), 1).alias("b")))
    return found


def census_sampled(g: TypedGraph, roots: DataFrame, e_max: int, rate: float, d_max: int | None = None, mask_root: bool = False, seed: int = 1) -> DataFrame:
    """An unbiased estimate: a share of each root's first-edge branches is enumerated, and counts are scaled."""
    kept = draw(seed, F.col("root"), F.col("branch")) < F.lit(int(rate * RANGE))
    found = census_by_balls(g, roots, e_max, d_max, mask_root, split=True, keep=kept)
    return found.withColumn("cnt", F.col("cnt") / F.lit(rate))


def global_shapes(census_of_all: DataFrame) -> DataFrame:
    """code, occurrences of a census with all nodes as roots, no mask and no cut: each set is counted once for each of its nodes."""
    n_nodes = F.size(F.split("code", r"\|"))
    total = census_of_all.groupBy("code").agg(F.sum("cnt").alias("total"))
    whole = F.when(F.col("total") % n_nodes == 0, (F.col("total") / n_nodes).cast("bigint")).otherwise(F.raise_error(F.lit("not a census of all nodes")))
    return total.select("code", whole.alias("occurrences"))


def without_hub_roots(roots: DataFrame, g: TypedGraph, percent: float = 95) -> DataFrame:
    return drop_hub_roots(roots, g, percent)
