"""Named queries over the given tables, and their SQL for comparison."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.ml.functions import vector_to_array
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .census import hashing
from .census.api import census, census_sampled, global_shapes, predict_census
from .census.balls import census_by_balls, census_directed, census_edge_typed
from .census.canonical import census_ambiguity, census_exact, graph_collisions
from .census.encode import explain
from .census.features import assemble, codebook, combine, long_features
from .functions.draws import draw, draw_sql
from .functions.sql import create_views, recursive_reach, register
from .graphs import builders, stats
from .graphs.model import SPAN, canonical_edges
from .measure.scores import stability, work_percentiles
from .oracle import sql
from .session import shared_path
from .sources.tables import load_table, read_edge_list

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def add(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return add


def _edges_query(graph: str) -> None:
    query(f"graph_{graph}_edges", f"WITH {sql.graph(graph)} SELECT u, v, weight FROM edges")(lambda s, d: builders.BUILDERS[graph](s, d).edges.select("u", "v", "weight"))


for _graph in builders.BUILDERS:
    _edges_query(_graph)


@query("graph_star_nodes", f"WITH {sql.graph('star')} SELECT nid, label FROM nodes")
def _star_nodes(s, d):
    return builders.star(s, d).nodes


@query("graph_star_arcs", f"WITH {sql.graph('star')} SELECT src, dst, a.lab AS src_lab, b.lab AS dst_lab, a.degree AS src_deg, b.degree AS dst_deg FROM arcs JOIN about a ON src = a.nid JOIN about b ON dst = b.nid")
def _star_arcs(s, d):
    return builders.star(s, d).arcs


@query("degree_table", f"WITH {sql.graph('star')} SELECT nid, label, degree FROM about")
def _degrees(s, d):
    return stats.degrees(builders.star(s, d))


@query("degree_by_label", f"WITH {sql.graph('star')} SELECT * FROM label_degrees")
def _label_degrees(s, d):
    return stats.label_degrees(builders.star(s, d))


@query("degree_histogram", f"WITH {sql.graph('star')} SELECT label, degree, count(*) AS n_nodes FROM about GROUP BY 1, 2")
def _histogram(s, d):
    return stats.degree_histogram(builders.star(s, d))


_CONNECTED = "SELECT least(a.label, b.label) AS label_a, greatest(a.label, b.label) AS label_b, count(*) AS n_edges FROM edges JOIN nodes a ON u = a.nid JOIN nodes b ON v = b.nid GROUP BY 1, 2"


@query("label_connectivity", f"WITH {sql.graph('star')} {_CONNECTED}")
def _connectivity(s, d):
    return stats.label_connectivity(builders.star(s, d))


def _loop_sql(graph: str) -> str:
    return f"SELECT * FROM (WITH {sql.graph(graph)}, c AS ({_CONNECTED}) SELECT '{graph}' AS graph, CAST(coalesce(sum(n_edges) FILTER (WHERE label_a = label_b), 0) AS BIGINT) AS loop_edges, CAST(CASE WHEN count(*) FILTER (WHERE label_a = label_b) > 0 THEN 4 ELSE 5 END AS INTEGER) AS safe_edges FROM c)"


@query("label_loops", " UNION ALL ".join(map(_loop_sql, ("supply", "cooccur", "star"))))
def _loops(s, d):
    """Edges between equal labels, and the number of edges up to which codes are unique, of the three networks."""
    out = None
    for name in ("supply", "cooccur", "star"):
        g = builders.BUILDERS[name](s, d).stored
        loops = stats.label_connectivity(g).agg(F.coalesce(F.sum(F.when(F.col("label_a") == F.col("label_b"), F.col("n_edges"))), F.lit(0).cast("bigint")).alias("loop_edges"))
        row = loops.select(F.lit(name).alias("graph"), "loop_edges", F.lit(stats.safe_edge_bound(g)).alias("safe_edges"))
        out = row if out is None else out.unionByName(row)
    return out


@query("degree_cutoffs", f"WITH {sql.graph('star')}, p(pct) AS (VALUES (90.0), (92.0), (94.0), (96.0), (98.0), (100.0)) SELECT CAST(pct AS DOUBLE) AS pct, CASE WHEN pct < 100 THEN (SELECT min(degree) FROM (SELECT degree, sum(count(*)) OVER (ORDER BY degree) AS below, sum(count(*)) OVER () AS total FROM about GROUP BY degree) WHERE below * 100 >= pct * total) END AS d_max FROM p")
def _cutoffs(s, d):
    return stats.cutoff_table(builders.star(s, d), [90, 92, 94, 96, 98, 100])


@query("graph_profile_rollup", f"WITH {sql.graph('star')}, c AS (SELECT label, CAST(CASE WHEN degree = 0 THEN 0 ELSE floor(log2(degree)) + 1 END AS BIGINT) AS degree_class, degree FROM about) SELECT label, degree_class, count(*) AS n_nodes, CAST(sum(degree) AS BIGINT) AS degree_sum, max(degree) AS degree_max FROM c GROUP BY CUBE (label, degree_class)")
def _profile(s, d):
    return stats.graph_profile(builders.star(s, d))


@query("induced_slice", f"WITH {sql.graph('star')} SELECT u, v, weight FROM edges WHERE u IN (SELECT nid FROM nodes WHERE label IN ('O', 'C')) AND v IN (SELECT nid FROM nodes WHERE label IN ('O', 'C'))")
def _induced(s, d):
    return stats.induced(builders.star(s, d), F.col("label").isin("O", "C")).edges.select("u", "v", "weight")


_SEEDS = f"SELECT nid FROM nodes WHERE label = 'O' ORDER BY {draw_sql('1', 'nid')}, nid LIMIT 50"
_OO = "a.src // 1000000000000 = 6 AND a.dst // 1000000000000 = 6"


@query("seed_expansion", f"WITH {sql.graph('supply')}, h0 AS ({_SEEDS}), h1 AS (SELECT DISTINCT dst AS nid FROM h0 JOIN arcs a ON a.src = h0.nid WHERE {_OO}), h2 AS (SELECT DISTINCT dst AS nid FROM h1 JOIN arcs a ON a.src = h1.nid WHERE {_OO}), x AS (SELECT nid, 0 AS hop FROM h0 UNION ALL SELECT nid, 1 FROM h1 UNION ALL SELECT nid, 2 FROM h2) SELECT nid, min(hop) AS hop FROM x GROUP BY nid")
def _expansion(s, d):
    g = builders.supply(s, d)
    seeds = stats.sample_roots(g.nodes.where("label = 'O'"), 50)
    return stats.expand_seeds(g, seeds, 2, ("O", "O"))


@query("hop_sizes", f"WITH {sql.graph('supply')}, h0 AS ({_SEEDS}), h1 AS (SELECT DISTINCT dst AS nid FROM h0 JOIN arcs a ON a.src = h0.nid WHERE {_OO}), h2 AS (SELECT DISTINCT dst AS nid FROM h1 JOIN arcs a ON a.src = h1.nid WHERE {_OO}), h3 AS (SELECT DISTINCT dst AS nid FROM h2 JOIN arcs a ON a.src = h2.nid WHERE {_OO}), x AS (SELECT nid, 0 AS hop FROM h0 UNION ALL SELECT nid, 1 FROM h1 UNION ALL SELECT nid, 2 FROM h2 UNION ALL SELECT nid, 3 FROM h3) SELECT hop, count(*) AS n_nodes FROM (SELECT nid, min(hop) AS hop FROM x GROUP BY nid) GROUP BY hop")
def _hops(s, d):
    g = builders.supply(s, d)
    return stats.expand_seeds(g, stats.sample_roots(g.nodes.where("label = 'O'"), 50), 3, ("O", "O")).groupBy("hop").agg(F.count(F.lit(1)).alias("n_nodes"))


def _sampled(n: int, where: str = "TRUE") -> str:
    return f"SELECT nid, label FROM (SELECT nid, label, row_number() OVER (PARTITION BY label ORDER BY {draw_sql('1', 'nid')}, nid) AS i FROM nodes WHERE {where}) WHERE i <= {n}"


@query("root_sample", f"WITH {sql.graph('star')} {_sampled(250)}")
def _sample(s, d):
    return stats.sample_roots(builders.star(s, d).nodes)


@query("hub_root_drop", f"WITH {sql.graph('star')}, r AS ({_sampled(250)}), m AS (SELECT min(degree) AS d FROM (SELECT degree, sum(count(*)) OVER (ORDER BY degree) AS below, sum(count(*)) OVER () AS total FROM about GROUP BY degree) WHERE below * 100 >= 95 * total) SELECT r.nid, r.label FROM r JOIN about USING (nid), m WHERE degree <= d")
def _drop(s, d):
    g = builders.star(s, d)
    return stats.drop_hub_roots(stats.sample_roots(g.nodes), g).select("nid", "label")


def _hidden(pct: float, x: str = "nid") -> str:
    return f"{draw_sql('1', chr(39) + 'hide' + chr(39), x)} < {int(pct * (1 << 32) / 100)}"


@query("hide_labels_25", f"WITH {sql.graph('star', _hidden(25))} SELECT nid, label FROM nodes")
def _hide(s, d):
    return stats.hide_labels(builders.star(s, d), 25).nodes


# censuses: suppliers of the slice as roots, unless said otherwise
_S = "SELECT nid FROM nodes WHERE label = 'S'"


def _census_query(name: str, oracle: dict, graph: str = "supply_slice", label: str = "S", hide: float = 0, **options) -> None:
    def run(s, d):
        g = builders.BUILDERS[graph](s, d)
        roots = g.nodes.where(F.col("label") == label)
        return census(stats.hide_labels(g, hide) if hide else g, roots, **options)

    query(name, sql.census(graph, f"SELECT nid FROM nodes WHERE label = '{label}'" if not hide else f"SELECT nid FROM nodes WHERE {sql.label('nid')} = '{label}'", options["e_max"], hide=_hidden(hide) if hide else None, **oracle))(run)


_census_query("census_e1", {}, e_max=1)
_census_query("census_e2_closed", {}, e_max=2, strategy="closed")
_census_query("census_e2_closed_hubcut", {"d_max": "7", "mask": True}, e_max=2, d_max=7, mask_root=True, strategy="closed")
_census_query("census_e2_levels", {}, e_max=2, strategy="levels")
_census_query("census_e3_slice", {}, e_max=3, strategy="levels")
_census_query("census_e3_hubcut", {"d_max": "7"}, e_max=3, d_max=7, strategy="levels")
_census_query("census_e3_masked", {"d_max": "7", "mask": True}, e_max=3, d_max=7, mask_root=True, strategy="grouped")
_census_query("census_e3_grouped", {}, e_max=3, strategy="grouped")
_census_query("census_e3_grouped_hubcut", {"d_max": "7"}, e_max=3, d_max=7, strategy="grouped")
_census_query("census_e3_hidden", {"d_max": "7"}, hide=25, e_max=3, d_max=7, strategy="grouped")
_census_query("census_balls_e3", {"d_max": "7"}, e_max=3, d_max=7, strategy="balls")
_census_query("census_auto_e2", {}, e_max=2)
_census_query("census_e4_small", {}, graph="geo", label="R", e_max=4, strategy="levels")
_census_query("census_e4_grouped_small", {}, graph="geo", label="R", e_max=4, strategy="grouped")

_census_query("census_e2_supply", {}, graph="supply", e_max=2, strategy="closed")


def _slice_census(s, d, e_max=2, **options) -> DataFrame:
    g = builders.supply_slice(s, d)
    return census(g, g.nodes.where("label = 'S'"), e_max=e_max, **options)


@query("global_shapes", sql.census("supply_slice", "SELECT nid FROM nodes", 2, select="SELECT code, CAST(sum(cnt) // len(string_split(code, '|')) AS BIGINT) AS occurrences FROM census GROUP BY code"))
def _shapes(s, d):
    g = builders.supply_slice(s, d)
    return global_shapes(census(g, g.nodes, e_max=2))


@query("codebook_top", sql.census("supply_slice", _S, 3, "7", select="SELECT code, CAST(row_number() OVER (ORDER BY doc_freq DESC, code) - 1 AS INTEGER) AS fid, doc_freq, total FROM (SELECT code, count(DISTINCT root) AS doc_freq, CAST(sum(cnt) AS BIGINT) AS total FROM census GROUP BY code)"))
def _codebook(s, d):
    return codebook(_slice_census(s, d, 3, d_max=7))


@query("features_long", sql.census("supply_slice", _S, 2, select="SELECT root, fid, CAST(cnt AS DOUBLE) AS value FROM census JOIN (SELECT code, CAST(row_number() OVER (ORDER BY doc_freq DESC, code) - 1 AS INTEGER) AS fid FROM (SELECT code, count(DISTINCT root) AS doc_freq FROM census GROUP BY code)) USING (code)"))
def _features(s, d):
    found = _slice_census(s, d)
    return long_features(found, codebook(found))


_EXPLODED = "SELECT DISTINCT code, list_transform(string_split(code, '|'), lambda n: CAST(string_split(n, ':')[1] AS BIGINT)) AS labs, list_transform(string_split(code, '|'), lambda n: list_transform(string_split(string_split(n, ':')[2], ','), lambda c: CAST(c AS BIGINT))) AS counts FROM census"
_POWERS = str(hashing.power_table(3))
_EDGE_MIX = f"list_reduce(list_transform(range(1, len(labs) + 1), lambda i: list_sum(list_transform([1, 2, 3], lambda j: counts[i][j] * CAST({_POWERS} AS BIGINT[][])[labs[i]][j])) % {hashing.MODULUS}), lambda a, b: (a + b) % {hashing.MODULUS})"
_SEQUENCE = f"list_reduce(list_concat([CAST(0 AS BIGINT)], flatten(list_transform(range(1, len(labs) + 1), lambda i: list_concat([labs[i]], counts[i])))), lambda a, x: (a * {hashing.SEQUENCE_BASES[0]} + x + 1) % {hashing.MODULUS})"


@query("edge_mix_hash", sql.census("supply_slice", _S, 3, "7", select=f"SELECT code, CAST({_EDGE_MIX} AS BIGINT) AS hash FROM ({_EXPLODED})"))
def _edge_mix(s, d):
    return _slice_census(s, d, 3, d_max=7).select("code").distinct().select("code", hashing.edge_mix_hash(F.col("code"), 3).alias("hash"))


@query("sequence_hash", sql.census("supply_slice", _S, 3, "7", select=f"SELECT code, CAST({_SEQUENCE} AS BIGINT) AS hash FROM ({_EXPLODED})"))
def _sequence(s, d):
    return _slice_census(s, d, 3, d_max=7).select("code").distinct().select("code", hashing.sequence_hash(F.col("code")).alias("hash"))


@query("hash_audit", sql.census("supply_slice", _S, 3, "7", select=f"SELECT hash, CAST(sum(n) AS BIGINT) AS n_codes, count(*) AS n_hashes, max(n) AS most_codes FROM (SELECT hash, value, count(*) AS n FROM (SELECT 'edge_mix' AS hash, {_EDGE_MIX} AS value FROM ({_EXPLODED}) UNION ALL SELECT 'sequence', {_SEQUENCE} FROM ({_EXPLODED})) GROUP BY 1, 2) GROUP BY 1"))
def _audit(s, d):
    return hashing.hash_audit(_slice_census(s, d, 3, d_max=7), 3)


@query("explain_codes", sql.census("supply_slice", _S, 3, "7", select=f"SELECT code, CAST(len(labs) AS BIGINT) AS n_nodes, CAST(list_sum(flatten(counts)) // 2 AS BIGINT) AS shape_edges, len(labs) = list_sum(flatten(counts)) // 2 + 1 AS is_tree, array_to_string(labs, ',') AS node_labels FROM ({_EXPLODED})"))
def _explain(s, d):
    return explain(_slice_census(s, d, 3, d_max=7).select("code").distinct())


_FORECAST = f"(root, branch) IN (SELECT src, branch FROM (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS branch FROM arcs WHERE src IN ({_S})) ORDER BY {draw_sql('1', chr(39) + 'forecast' + chr(39), 'src', 'branch')}, src, branch LIMIT 64)"
_SCALE = f"(SELECT count(*) FROM arcs WHERE src IN ({_S})) * 1.0 / least(64, (SELECT count(*) FROM arcs WHERE src IN ({_S})))"


@query(
    "predict_census_e3",
    "SELECT * FROM (" + sql.census("supply_slice", _S, 2, select="SELECT n_edges, CAST(sum(cnt) AS DOUBLE) AS predicted FROM census GROUP BY n_edges") + ") UNION ALL SELECT * FROM (" + sql.census("supply_slice", _S, 3, branches=_FORECAST, select=f"SELECT n_edges, round(sum(cnt) * {_SCALE}, 3) AS predicted FROM census WHERE n_edges = 3 GROUP BY n_edges") + ")",
)
def _predict(s, d):
    g = builders.supply_slice(s, d)
    return predict_census(g, g.nodes.where("label = 'S'"), 3).withColumn("predicted", F.round("predicted", 3))


@query("census_exact_e3", sql.census("supply_slice", _S, 3, "7", select="SELECT root, code, n_edges, CAST(1 AS BIGINT) AS n_classes, cnt FROM census"))
def _exact(s, d):
    """By isomorphism class: within the safe number of edges every code is one class."""
    g = builders.supply_slice(s, d)
    found = census_exact(g, g.nodes.where("label = 'S'"), 3, 7)
    return found.groupBy("root", "code", "n_edges").agg(F.count_distinct("form").alias("n_classes"), F.sum("cnt").alias("cnt"))


@query("census_ambiguity_e3", sql.census("supply_slice", _S, 3, "7", select="SELECT count(DISTINCT code) AS n_codes, CAST(0 AS BIGINT) AS n_ambiguous, CAST(sum(cnt) AS BIGINT) AS mass, CAST(0 AS BIGINT) AS ambiguous_mass FROM census"))
def _ambiguity(s, d):
    g = builders.supply_slice(s, d)
    return census_ambiguity(g, g.nodes.where("label = 'S'"), 3, 7)


@query("census_sampled_e3", sql.census("supply_slice", _S, 3, "7", branches=f"{draw_sql('1', 'root', 'branch')} < {1 << 31}", select="SELECT root, code, n_edges, cnt / 0.5 AS cnt FROM census"))
def _census_sampled(s, d):
    g = builders.supply_slice(s, d)
    return census_sampled(g, g.nodes.where("label = 'S'"), 3, 0.5, 7)


@query("census_directed_e3", sql.census("supply_slice", _S, 3, "7", directed=True))
def _directed(s, d):
    """Counts split by direction: suppliers to parts to orders."""
    g = builders.supply_slice(s, d).stored
    # ids of suppliers are below those of parts, and these below those of orders
    return census_directed(g, g.nodes.where("label = 'S'"), g.edges.select(F.col("u").alias("from"), F.col("v").alias("to")), 3, 7)


def _typed_sql() -> str:
    return sql.census("supply_slice", _S, 2, "7", select="SELECT count(DISTINCT code) AS n_codes, CAST(sum(cnt) AS BIGINT) AS total FROM census")


@query("census_edge_typed_e2", _typed_sql())
def _edge_typed(s, d):
    """With a type for each pair of labels nothing splits on this graph: as many codes and sets as without."""
    g = builders.supply_slice(s, d).stored
    typed = g.edges.select("u", "v", F.when(F.floor(F.col("u") / SPAN) == 4, 1).otherwise(2).alias("type"))
    found = census_edge_typed(g, g.nodes.where("label = 'S'"), typed, 2, 2, 7)
    return found.agg(F.count_distinct("code").alias("n_codes"), F.sum("cnt").alias("total"))


@query("directed_edges", "SELECT a AS u, b AS v, count(*) AS weight FROM (SELECT o_orderkey AS a, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b FROM orders) WHERE b IS NOT NULL AND a <> b GROUP BY 1, 2")
def _directed_edges(s, d):
    return canonical_edges(builders.successions(s, d).toDF("u", "v"), directed=True)


_GOLDEN = {(1, True): [(1, 1, 0), (1, 1, 0), (3, 3, 0), (5, 5, 0), (10, 12, 2)], (2, True): [(3, 3, 0), (6, 6, 0), (22, 22, 0), (72, 72, 0), (268, 292, 24)], (2, False): [(1, 1, 0), (2, 2, 0), (3, 3, 0), (7, 7, 0), (12, 12, 0)], (3, False): [(3, 3, 0), (9, 9, 0), (25, 25, 0), (93, 93, 0), (342, 342, 0)]}


_TRIANGLES = "SELECT label_a, label_b FROM (VALUES ('O', 'P'), ('O', 'S'), ('P', 'S')) x(label_a, label_b) WHERE EXISTS (SELECT 1 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING' AND year(o_orderdate) = 1999)"
#: Labels of the quarter's graph, each set one network of the query; the slice's triangles are the fourth.
_MEETING = ("P", "PS", "CD")


def _collisions_sql() -> str:
    meeting = " UNION ALL ".join(f"SELECT '{labels}' AS part, label_a, label_b FROM c WHERE label_a IN {(*labels, '')} AND label_b IN {(*labels, '')}" for labels in _MEETING)
    pairs = f"SELECT * FROM (WITH {sql.graph('cooccur')}, c AS ({_CONNECTED}) {meeting}) UNION ALL SELECT 'OPS', label_a, label_b FROM ({_TRIANGLES})"
    kinds = f"SELECT part, (SELECT count(DISTINCT label) FROM (SELECT unnest([x.label_a, x.label_b]) AS label FROM pairs x WHERE x.part = p.part)) AS k, bool_or(label_a = label_b) AS allow_loops, count(*) AS n FROM pairs p GROUP BY part"
    values = ", ".join(f"({k}, {e}, {str(loops).upper()}, {a}, {b}, {c})" for (k, loops), rows in _GOLDEN.items() for e, (a, b, c) in enumerate(rows, 1))
    # the known numbers hold where every two labels are linked
    return f"WITH pairs AS ({pairs}), kinds AS ({kinds}) SELECT CAST(x.k AS INTEGER) AS k, CAST(e AS INTEGER) AS e, x.allow_loops, CAST(a AS BIGINT) AS n_codes, CAST(b AS BIGINT) AS n_classes, CAST(c AS BIGINT) AS n_colliding FROM (VALUES {values}) x(k, e, allow_loops, a, b, c) JOIN kinds ON kinds.k = x.k AND kinds.allow_loops = x.allow_loops WHERE n = x.k * (x.k - 1) // 2 + CASE WHEN x.allow_loops THEN x.k ELSE 0 END"


@query("code_collisions", _collisions_sql())
def _collisions(s, d):
    """Codes and classes of all shapes of up to five edges whose labels link as they do in four networks of the tables."""
    meeting = builders.cooccur(s, d).stored
    parts = [stats.induced(meeting, F.col("label").isin(*labels)) for labels in _MEETING]
    out = None
    for g in (*parts, builders.slice_triangles(s, d)):
        rows = graph_collisions(g, 5)
        out = rows if out is None else out.unionByName(rows)
    return out


@query("collab_path", f"WITH {sql.graph('supply_slice')} SELECT a.src AS root, count(*) AS paths FROM arcs a JOIN arcs b ON b.src = a.dst JOIN arcs c ON c.src = b.dst JOIN arcs e ON e.src = c.dst WHERE a.src // {SPAN} = 4 AND b.dst // {SPAN} = 6 AND c.dst // {SPAN} = 5 AND e.dst // {SPAN} = 4 AND a.dst <> c.dst AND a.src <> e.dst GROUP BY 1")
def _collab(s, d):
    """Suppliers of different parts of one order: paths supplier, part, order, part, supplier."""
    g = builders.supply_slice(s, d)
    kind = lambda c: F.floor(F.col(c) / SPAN)
    sp = g.half_arcs.where((kind("src") == 4) & (kind("dst") == 5)).select(F.col("src").alias("s"), F.col("dst").alias("p"))
    po = g.half_arcs.where((kind("src") == 5) & (kind("dst") == 6)).select(F.col("src").alias("p"), F.col("dst").alias("o"))
    spo = sp.join(po, "p")
    # both halves meet at the order; pairs of one part or one supplier are taken off by their own counts
    both = spo.alias("x").join(spo.alias("y"), F.col("x.o") == F.col("y.o")).where((F.col("x.p") != F.col("y.p")) & (F.col("x.s") != F.col("y.s")))
    return both.groupBy(F.col("x.s").alias("root")).agg(F.count(F.lit(1)).alias("paths"))


@query("multi_affiliation", f"WITH {sql.graph('supply_slice')} SELECT a.src AS root, count(*) AS wedges FROM arcs a JOIN arcs b ON b.src = a.dst WHERE a.src // {SPAN} = 4 AND b.dst // {SPAN} = 4 AND a.src <> b.dst GROUP BY 1")
def _multi(s, d):
    """Parts that two suppliers share."""
    g = builders.supply_slice(s, d)
    sp = g.half_arcs.where((F.floor(F.col("src") / SPAN) == 4) & (F.floor(F.col("dst") / SPAN) == 5))
    by_part = sp.groupBy("dst").agg((F.count(F.lit(1)) - 1).alias("others"))
    return sp.join(by_part, "dst").groupBy(F.col("src").alias("root")).agg(F.sum("others").alias("wedges")).where("wedges > 0")


@query("features_log1p", sql.census("supply_slice", _S, 2, select="SELECT root, code, round(ln(1 + cnt), 6) AS value FROM census"))
def _log_features(s, d):
    found = _slice_census(s, d)
    book = codebook(found)
    return long_features(found, book, "log1p").join(book, "fid").select("root", "code", F.round("value", 6).alias("value"))


@query("features_share", sql.census("supply_slice", _S, 2, select="SELECT root, code, round(cnt / sum(cnt) OVER (PARTITION BY root), 6) AS value FROM census"))
def _share_features(s, d):
    found = _slice_census(s, d)
    book = codebook(found)
    return long_features(found, book, "l1").join(book, "fid").select("root", "code", F.round("value", 6).alias("value"))


@query("feature_vectors", sql.census("supply_slice", _S, 2, select="SELECT root, CAST((SELECT count(DISTINCT code) FROM census) AS INTEGER) AS size, count(*) AS filled, CAST(sum(cnt) AS DOUBLE) AS total FROM census GROUP BY root"))
def _vectors(s, d):
    g = builders.supply_slice(s, d)
    found = _slice_census(s, d)
    cells = assemble(found, codebook(found), g.nodes.where("label = 'S'")).select("root", vector_to_array("vec").alias("x"))
    return cells.select("root", F.size("x").alias("size"), F.size(F.filter("x", lambda v: v != 0)).cast("bigint").alias("filled"), F.aggregate("x", F.lit(0.0), lambda a, v: a + v).alias("total"))


@query("features_combined", sql.census("supply_slice", _S, 2, select="SELECT root, 'a:' || code AS name, CAST(cnt AS DOUBLE) AS value FROM census UNION ALL SELECT nid, 'b:degree', CAST(degree AS DOUBLE) FROM about WHERE label = 'S'"))
def _combined(s, d):
    g = builders.supply_slice(s, d)
    census_rows = _slice_census(s, d).select("root", F.col("code").alias("name"), F.col("cnt").cast("double").alias("value"))
    degree_rows = stats.degrees(g).where("label = 'S'").select(F.col("nid").alias("root"), F.lit("degree").alias("name"), F.col("degree").cast("double").alias("value"))
    return combine(census_rows, degree_rows, ["root"])


def _cutoff_work_sql(graph: str) -> str:
    """By degrees alone: a root's edges, its pairs of edges, and each open neighbour's other edges."""
    by_degree = "SELECT degree, sum(count(*)) OVER (ORDER BY degree) AS below, sum(count(*)) OVER () AS total FROM about GROUP BY degree"
    cuts = f"SELECT pct, CASE WHEN pct < 100 THEN (SELECT min(degree) FROM ({by_degree}) WHERE below * 100 >= pct * total) END AS d_max FROM (VALUES (90), (94), (98), (100)) p(pct)"
    near = "SELECT pct, root, sum(CASE WHEN d_max IS NULL OR a.degree <= d_max THEN a.degree - 1 ELSE 0 END) AS far FROM cuts, roots JOIN arcs ON src = root JOIN about a ON a.nid = dst GROUP BY 1, 2"
    return f"WITH {sql.graph(graph)}, roots AS (SELECT nid AS root FROM ({_sampled(250)})), cuts AS ({cuts}), near AS ({near}) SELECT CAST(pct AS DOUBLE) AS pct, CAST(sum(degree + degree * (degree - 1) // 2 + far) AS BIGINT) AS work FROM near JOIN about ON nid = root GROUP BY 1"


def _cutoff_work(graph: str) -> None:
    def run(s, d):
        """Sets of up to two edges around 250 roots of each label, under each degree cut-off."""
        g = builders.BUILDERS[graph](s, d).stored
        roots = stats.sample_roots(g.nodes)
        out = None
        for pct in (90, 94, 98, 100):
            found = census(g, roots, e_max=2, d_max=stats.degree_cutoff(g, pct))
            row = found.agg(F.sum("cnt").alias("work")).select(F.lit(float(pct)).alias("pct"), "work")
            out = row if out is None else out.unionByName(row)
        return out

    query(f"cutoff_work_{graph}", _cutoff_work_sql(graph))(run)


for _graph in ("supply", "cooccur", "star"):
    _cutoff_work(_graph)


@query("cutoff_stability", "SELECT 'supply' AS graph, min(work) AS low, max(work) AS high, max(work) - min(work) AS spread FROM (" + _cutoff_work_sql("supply") + ")")
def _stability(s, d):
    return stability(QUERIES["cutoff_work_supply"](s, d).withColumn("graph", F.lit("supply")), "graph", "work")


@query("emax_sweep", sql.census("supply_slice", _S, 3, select="SELECT n_edges, CAST(sum(cnt) AS BIGINT) AS work, count(DISTINCT code) AS n_codes FROM census GROUP BY n_edges"))
def _emax(s, d):
    """Work and codes by number of edges."""
    return _slice_census(s, d, 3).groupBy("n_edges").agg(F.sum("cnt").alias("work"), F.count_distinct("code").alias("n_codes"))


@query("level_volume", sql.census("supply_slice", _S, 3, "7", select="SELECT n_edges, CAST(sum(cnt) AS BIGINT) AS states, CAST(sum(cnt) * (44 + 45 * (n_edges + 1) + 16 * n_edges) AS BIGINT) AS bytes FROM census GROUP BY n_edges"))
def _volume(s, d):
    """States of each level and about how many bytes they hold: a fixed head, 45 bytes a member, 16 an edge."""
    n = F.col("n_edges")
    return _slice_census(s, d, 3, d_max=7).groupBy("n_edges").agg(F.sum("cnt").alias("states")).select("n_edges", "states", (F.col("states") * (44 + 45 * (n + 1) + 16 * n)).cast("bigint").alias("bytes"))


@query("mask_bias", "SELECT * FROM (" + sql.census("supply", _sampled(40).replace("SELECT nid, label FROM", "SELECT nid FROM", 1), 2, "40", select="SELECT FALSE AS masked, count(DISTINCT code) AS n_codes, CAST(sum(cnt) AS BIGINT) AS total FROM census") + ") UNION ALL SELECT * FROM (" + sql.census("supply", _sampled(40).replace("SELECT nid, label FROM", "SELECT nid FROM", 1), 2, "40", mask=True, select="SELECT TRUE AS masked, count(DISTINCT code) AS n_codes, CAST(sum(cnt) AS BIGINT) AS total FROM census") + ")")
def _mask_bias(s, d):
    """The root's own label tells codes apart that the mask makes one: fewer codes, as many sets."""
    g = builders.supply(s, d).stored
    roots = stats.sample_roots(g.nodes, 40)
    out = None
    for masked in (False, True):
        row = census(g, roots, e_max=2, d_max=40, mask_root=masked).agg(F.count_distinct("code").alias("n_codes"), F.sum("cnt").alias("total")).select(F.lit(masked).alias("masked"), "n_codes", "total")
        out = row if out is None else out.unionByName(row)
    return out


@query("strategy_ablation", " UNION ALL ".join(f"SELECT * FROM ({sql.census('supply_slice', _S, 3, '7', select='SELECT ' + chr(39) + x + chr(39) + ' AS strategy, count(*) AS n_rows, CAST(sum(cnt) AS BIGINT) AS total FROM census')})" for x in ("levels", "grouped", "balls")))
def _ablation(s, d):
    """Every strategy gives the same table."""
    g = builders.supply_slice(s, d).stored
    out = None
    for strategy in ("levels", "grouped", "balls"):
        row = census(g, g.nodes.where("label = 'S'"), e_max=3, d_max=7, strategy=strategy).agg(F.count(F.lit(1)).alias("n_rows"), F.sum("cnt").alias("total")).select(F.lit(strategy).alias("strategy"), "n_rows", "total")
        out = row if out is None else out.unionByName(row)
    return out


@query("census_seconds")
def _seconds(s, d):
    """Mean, quantiles and greatest of the seconds that roots take, by branches timed in their tasks."""
    g = builders.supply_slice(s, d)
    timed = census_by_balls(g, g.nodes.where("label = 'S'"), 3, 7, timed=True).groupBy("root").agg(F.sum("seconds").alias("seconds"))
    return work_percentiles(timed, "seconds")


@query("root_scaling", sql.census("supply_slice", _S, 3, "7", select="SELECT CAST(p.pct AS INTEGER) AS pct, count(DISTINCT root) AS roots, CAST(sum(cnt) AS BIGINT) AS work FROM census, (VALUES (25), (50), (100)) p(pct) WHERE " + draw_sql("1", "'share'", "root") + f" < CAST(p.pct AS BIGINT) * {(1 << 32) // 100} GROUP BY 1"))
def _scaling(s, d):
    """Work by share of the roots: it grows in proportion."""
    g = builders.supply_slice(s, d).stored
    out = None
    for pct in (25, 50, 100):
        roots = g.nodes.where("label = 'S'").where(draw(1, "share", F.col("nid")) < F.lit(pct * ((1 << 32) // 100)))
        row = census(g, roots, e_max=3, d_max=7).agg(F.count_distinct("root").alias("roots"), F.sum("cnt").alias("work")).select(F.lit(pct).alias("pct"), "roots", "work")
        out = row if out is None else out.unionByName(row)
    return out


def _codes_sql(year: int) -> str:
    graph = sql.census("supply_slice", _S, 3, "7", select="SELECT DISTINCT code FROM census")
    return f"SELECT code FROM ({graph.replace('= 1999', f'= {year}')})"


def _year_codes(s, d, year):
    g = builders.supply_slice(s, d, year=year)
    return census(g, g.nodes.where("label = 'S'"), e_max=3, d_max=7).select("code").distinct()


@query("codes_of_both_years", f"{_codes_sql(1999)} INTERSECT {_codes_sql(1998)}")
def _both_years(s, d):
    return _year_codes(s, d, 1999).intersect(_year_codes(s, d, 1998))


@query("codes_of_one_year", f"SELECT '1999' AS year, code FROM ({_codes_sql(1999)} EXCEPT {_codes_sql(1998)}) UNION ALL SELECT '1998', code FROM ({_codes_sql(1998)} EXCEPT {_codes_sql(1999)})")
def _one_year(s, d):
    a, b = _year_codes(s, d, 1999), _year_codes(s, d, 1998)
    return a.exceptAll(b).select(F.lit("1999").alias("year"), "code").unionByName(b.exceptAll(a).select(F.lit("1998").alias("year"), "code"))


@query("explain_code_sql", sql.census("supply_slice", _S, 2, select="SELECT code, CAST(string_split(n, ':')[1] AS INTEGER) AS lab, string_split(n, ':')[2] AS counts, CAST(list_sum(list_transform(string_split(string_split(n, ':')[2], ','), lambda c: CAST(c AS INTEGER))) AS INTEGER) AS degree FROM (SELECT code, unnest(string_split(code, '|')) AS n FROM (SELECT DISTINCT code FROM census))"))
def _explain_sql(s, d):
    """The table function of the SQL surface."""
    register(s)
    _slice_census(s, d).select("code").distinct().createOrReplaceTempView("codes_to_explain")
    return s.sql("SELECT code, lab, counts, degree FROM codes_to_explain, LATERAL explain_code(code)")


@query("code_functions_sql", sql.census("supply_slice", _S, 2, select="SELECT DISTINCT code, CAST(len(string_split(code, '|')) AS INTEGER) AS n_nodes, n_edges FROM census"))
def _functions_sql(s, d):
    register(s)
    _slice_census(s, d).select("code").distinct().createOrReplaceTempView("codes_to_count")
    return s.sql("SELECT code, code_nodes(code) AS n_nodes, code_edges(code) AS n_edges FROM codes_to_count")


@query("recursive_reach_sql", f"WITH RECURSIVE {sql.graph('geo')}, r(nid, hop) AS (SELECT 1000000000001, 0 UNION SELECT dst, hop + 1 FROM r JOIN arcs ON src = nid WHERE hop < 3) SELECT nid, min(hop) AS hop FROM r GROUP BY nid")
def _reach_sql(s, d):
    create_views(builders.geo(s, d).stored, "geo")
    return recursive_reach(s, "geo", 1000000000001, 3)


@query("edge_list_round_trip", f"WITH {sql.graph('geo')} SELECT u, v, weight FROM edges")
def _edge_list(s, d):
    """Edges written as a CSV list and read again."""
    path = shared_path(s, "edge-list")
    builders.geo(s, d).edges.select("u", "v", "weight").write.option("header", True).csv(path)
    return read_edge_list(s, path)[0]


from . import queries_rank  # noqa: E402,F401  the other half registers itself
