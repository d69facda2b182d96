"""Named queries of ranking, learning, measures, embeddings and the operators around them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .census.encode import explain
from .embed.walks import biased_walks, proximity_embedding, uniform_walks, walk_embedding
from .functions.draws import draw, draw_sql
from .graphs import builders, stats
from .labels import pipeline as label_pipeline
from .learn.models import bayes_ridge, gradient_regression, split_table, vectors
from .learn.select import univariate_f
from .measure import scores
from .oracle import sql
from .queries import query
from .rank import features as R
from .rank import pipeline as rank_pipeline
from .session import shared_path, written
from .sources.tables import load_table
from .streaming import graph_stream

PAPERS = "p AS (SELECT o_orderkey AS paper, c_mktsegment AS venue, CAST(year(o_orderdate) AS INTEGER) AS year, o_orderstatus IN ('F', 'O') AS is_full FROM orders JOIN customer ON o_custkey = c_custkey), a AS (SELECT DISTINCT l_orderkey AS paper, l_partkey AS author, l_suppkey AS entity FROM lineitem)"
REL = f"{PAPERS}, f AS (SELECT a.*, venue, year, count(*) OVER (PARTITION BY a.paper, author) AS places FROM a JOIN p USING (paper) WHERE is_full), n AS (SELECT paper, count(DISTINCT author) AS authors FROM f GROUP BY 1), rel AS (SELECT entity, venue, year, sum(1.0 / authors / places) AS rel FROM f JOIN n USING (paper) GROUP BY 1, 2, 3)"


def _rows(s, d):
    return R.papers(s, d), R.affiliations(s, d), load_table(s, d, "lineitem"), load_table(s, d, "part")


def _rounded(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, 6) for n in names})


@query("relevance", f"WITH {REL} SELECT entity, venue, year, round(rel, 6) AS rel FROM rel")
def _relevance(s, d):
    p, a, _, _ = _rows(s, d)
    return _rounded(R.relevance(p, a), "rel")


def _classic(s, d, *names):
    p, a, lines, _ = _rows(s, d)
    return _rounded(R.classic_features(p, a, lines).where(F.col("name").isin(*names)), "value")


@query("relevance_normalised", f"WITH {REL}, acc AS (SELECT venue, year, count(*) AS accepted FROM p WHERE is_full GROUP BY 1, 2) SELECT entity, venue, year, 'rel_normalised' AS name, round(round(rel / accepted, 9), 6) AS value FROM rel JOIN acc USING (venue, year)")
def _normalised(s, d):
    p, a, lines, _ = _rows(s, d)
    # halves such as 0.0084375 are cleared of the noise of summation first
    found = R.classic_features(p, a, lines).where("name = 'rel_normalised'")
    return found.withColumn("value", F.round(F.round("value", 9), 6))


_COUNTED = "SELECT entity, venue, year, '{0}' AS name, CAST({1} AS DOUBLE) AS value FROM a JOIN p USING (paper) GROUP BY 1, 2, 3"


@query("classic_papers", f"WITH {PAPERS} {_COUNTED.format('papers_full', 'count(DISTINCT paper) FILTER (WHERE is_full)')} UNION ALL {_COUNTED.format('papers_all', 'count(DISTINCT paper)')}")
def _classic_papers(s, d):
    return _classic(s, d, "papers_full", "papers_all")


@query("classic_authors", f"WITH {PAPERS} {_COUNTED.format('authors_full', 'count(DISTINCT author) FILTER (WHERE is_full)')} UNION ALL {_COUNTED.format('authors_short', 'count(DISTINCT author) FILTER (WHERE NOT is_full)')}")
def _classic_authors(s, d):
    return _classic(s, d, "authors_full", "authors_short")


@query("classic_authorship", f"WITH {PAPERS}, j AS (SELECT * FROM a JOIN p USING (paper)), y AS (SELECT author, venue, year, count(DISTINCT paper) AS n FROM j GROUP BY 1, 2, 3), b AS (SELECT venue, min(year) AS first FROM j GROUP BY 1), z AS (SELECT author, venue, year, sum(n) OVER (PARTITION BY author, venue ORDER BY year ROWS UNBOUNDED PRECEDING) / (year - first + 1) AS score FROM y JOIN b USING (venue)) SELECT entity, venue, year, 'authorship' AS name, round(sum(score), 6) AS value FROM (SELECT DISTINCT entity, author, venue, year FROM j) JOIN z USING (author, venue, year) GROUP BY 1, 2, 3")
def _classic_authorship(s, d):
    return _classic(s, d, "authorship")


@query("classic_last_author", f"WITH {PAPERS}, w AS (SELECT l_orderkey AS paper, l_suppkey AS entity, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber DESC, l_partkey DESC, l_suppkey DESC) AS i FROM lineitem) SELECT entity, venue, year, 'last_author' AS name, CAST(count(*) AS DOUBLE) AS value FROM w JOIN p USING (paper) WHERE i = 1 GROUP BY 1, 2, 3")
def _classic_last(s, d):
    return _classic(s, d, "last_author")


TITLES = "t AS (SELECT l_orderkey AS paper, p_name AS title FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS i FROM lineitem) JOIN part ON l_partkey = p_partkey WHERE i = 1), pairs AS (SELECT DISTINCT paper, entity, venue, year FROM a JOIN p USING (paper))"


def _linguistic(s, d, *names):
    p, a, lines, parts = _rows(s, d)
    return _rounded(R.linguistic_features(p, a, lines, parts).where(F.col("name").isin(*names)), "value")


def _mean_sql(name: str, value: str) -> str:
    return f"SELECT entity, venue, year, '{name}' AS name, round(avg({value}), 6) AS value FROM pairs JOIN m USING (paper) GROUP BY 1, 2, 3"


_STOP = ", ".join(f"'{w}'" for w in R.STOP_WORDS)


@query("linguistic_simple", f"WITH {PAPERS}, {TITLES}, m AS (SELECT paper, title, (SELECT count(DISTINCT entity) FROM a WHERE a.paper = t.paper) AS institutions, (SELECT count(DISTINCT p_brand) + count(DISTINCT p_size) FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_orderkey = t.paper) AS keywords FROM t) " + " UNION ALL ".join(_mean_sql(n, v) for n, v in (("institutions", "institutions"), ("keywords", "keywords"), ("title_chars", "length(title)"), ("title_stems", f"len(list_filter(string_split(title, ' '), lambda w: lower(w) NOT IN ({_STOP})))"))))
def _simple(s, d):
    return _linguistic(s, d, "institutions", "keywords", "title_chars", "title_stems")


_ADJ = ", ".join(f"'{w}'" for w in R.ADJECTIVES)


@query("linguistic_pos", f"WITH {PAPERS}, {TITLES}, m AS (SELECT paper, string_split(title, ' ') AS w FROM t) " + " UNION ALL ".join([_mean_sql("share_adjective", f"len(list_filter(w, lambda x: x IN ({_ADJ}))) / len(w)"), _mean_sql("share_noun", f"len(list_filter(w, lambda x: x NOT IN ({_ADJ}))) / len(w)"), *(_mean_sql(f"share_{c}", "0.0") for c in ("verb", "adverb", "number", "punctuation")), _mean_sql("word_count", "len(w)"), _mean_sql("share_distinct", "len(list_distinct(w)) / len(w)")]))
def _pos(s, d):
    return _linguistic(s, d, *[f"share_{c}" for c in R.CLASSES], "word_count", "share_distinct")


@query("linguistic_top_words", f"WITH {PAPERS}, {TITLES}, c AS (SELECT venue, unnest(string_split(lower(title), ' ')) AS word FROM t JOIN p USING (paper) WHERE is_full), k AS (SELECT venue, word, row_number() OVER (PARTITION BY venue ORDER BY count(*) DESC, word) AS place FROM c GROUP BY 1, 2), u AS (SELECT entity, venue, year, unnest(string_split(lower(title), ' ')) AS word FROM pairs JOIN t USING (paper)), n AS (SELECT entity, venue, year, count(*) AS n FROM pairs GROUP BY 1, 2, 3) SELECT entity, venue, year, 'top_word_' || place AS name, round(count(*) / any_value(n), 6) AS value FROM u JOIN k USING (venue, word) JOIN n USING (entity, venue, year) WHERE place <= 20 GROUP BY 1, 2, 3, 4")
def _top(s, d):
    return _linguistic(s, d, *[f"top_word_{i}" for i in range(1, 21)])


_GRID = "g AS (SELECT * FROM (SELECT DISTINCT entity FROM rel), (SELECT DISTINCT venue FROM rel), (SELECT DISTINCT year FROM rel WHERE year <= 2000)), gr AS (SELECT g.*, coalesce(rel, 0.0) AS rel FROM g LEFT JOIN rel USING (entity, venue, year))"
_FRAME = f"{REL}, {_GRID}, v AS (SELECT entity, venue, year + lag AS year, 'rel_lag' || lag AS name, rel AS value FROM rel, (VALUES (1), (2)) l(lag)), frame AS (SELECT gr.entity, gr.venue, gr.year, gr.rel, name, value FROM gr LEFT JOIN v ON gr.entity = v.entity AND gr.venue = v.venue AND gr.year = v.year)"


def _frame(s, d):
    p, a, _, _ = _rows(s, d)
    rel = written(R.relevance(p, a), "relevance")
    return R.lag_frame(rel.select("entity", "venue", "year", F.lit("rel").alias("name"), F.col("rel").alias("value")), rel, 2000, 2)


@query("lag_frame", f"WITH {_FRAME} SELECT entity, venue, year, round(rel, 6) AS rel, name, round(value, 6) AS value FROM frame")
def _lag_frame(s, d):
    return _rounded(_frame(s, d), "rel", "value")


_KEYS = ["entity", "venue", "year"]


@query("univariate_f", f"WITH {_FRAME}, w AS (SELECT DISTINCT entity, venue, year, rel FROM frame), x AS (SELECT n.name, w.rel, coalesce(f.value, 0) AS value FROM w CROSS JOIN (SELECT DISTINCT name FROM frame WHERE name IS NOT NULL) n LEFT JOIN frame f ON f.entity = w.entity AND f.venue = w.venue AND f.year = w.year AND f.name = n.name), c AS (SELECT name, corr(value, rel) AS r, count(*) AS n FROM x GROUP BY 1) SELECT name, round(r, 6) AS r, round(r * r / (1 - r * r) * (n - 2), 4) AS f_score, CAST(row_number() OVER (ORDER BY r * r DESC) AS INTEGER) AS place FROM c")
def _univariate(s, d):
    frame = written(_frame(s, d), "frame")
    found = univariate_f(frame.where("name is not null").select(*_KEYS, "name", "value"), frame.select(*_KEYS, "rel").distinct(), _KEYS)
    return found.select("name", F.round("r", 6).alias("r"), F.round("f_score", 4).alias("f_score"), "place")


@query("linreg_1d", f"WITH {_FRAME}, x AS (SELECT w.rel, coalesce(f.value, 0) AS value FROM (SELECT DISTINCT entity, venue, year, rel FROM frame) w LEFT JOIN frame f ON f.entity = w.entity AND f.venue = w.venue AND f.year = w.year AND f.name = 'rel_lag1') SELECT round(regr_slope(rel, value), 5) AS slope, round(regr_intercept(rel, value), 5) AS intercept FROM x")
def _linreg(s, d):
    from .learn.models import linear

    frame = written(_frame(s, d), "frame")
    names = s.createDataFrame([("rel_lag1", 1)], "name string, place int")
    fitted = linear(vectors(frame, names, _KEYS))
    return s.createDataFrame([(round(float(fitted.coefficients[0]), 5), round(float(fitted.intercept), 5))], "slope double, intercept double")


_PERSIST = f"{REL}, {_GRID}, y AS (SELECT a.entity, a.venue, round(a.rel, 9) AS rel, round(b.rel, 9) AS pred FROM gr a JOIN gr b ON a.entity = b.entity AND a.venue = b.venue AND b.year = 1999 WHERE a.year = 2000), k AS (SELECT *, row_number() OVER (PARTITION BY venue ORDER BY pred DESC, entity) AS i, row_number() OVER (PARTITION BY venue ORDER BY rel DESC, entity) AS j FROM y), scored AS (SELECT venue, sum(rel / log2(i + 1)) FILTER (WHERE i <= 20) / sum(rel / log2(j + 1)) FILTER (WHERE j <= 20) AS ndcg FROM k GROUP BY 1)"


def _persistence(s, d):
    p, a, _, _ = _rows(s, d)
    rel = written(R.relevance(p, a), "relevance")
    grid = R.lag_frame(rel.select("entity", "venue", "year", F.lit("rel").alias("name"), F.col("rel").alias("value")), rel, 2000, 1).where("year = 2000")
    return scores.ndcg_at(grid.select("entity", "venue", F.round("rel", 9).alias("rel"), F.round(F.coalesce("value", F.lit(0.0)), 9).alias("pred")), ["venue"])


@query("ndcg20_last_year", f"WITH {_PERSIST} SELECT venue, round(ndcg, 6) AS ndcg FROM scored")
def _ndcg(s, d):
    return _rounded(_persistence(s, d), "ndcg")


@query("ndcg_mean", f"WITH {_PERSIST} SELECT round(avg(ndcg), 6) AS mean, round(1.96 * stddev_samp(ndcg) / sqrt(count(*)), 6) AS half_width, count(*) AS n FROM scored")
def _ndcg_mean(s, d):
    return _rounded(scores.confidence_95(_persistence(s, d), [], "ndcg"), "mean", "half_width")


_SPLIT = f"SELECT rep, pct, nid, label, i <= floor(n * pct / 100) AS is_train FROM (SELECT CAST(rep AS INTEGER) AS rep, nid, label, row_number() OVER (PARTITION BY rep, label ORDER BY {draw_sql('1', 'rep', 'nid')}, nid) AS i, count(*) OVER (PARTITION BY rep, label) AS n FROM nodes, range(5) r(rep)), (VALUES (10), (50), (90)) q(pct)"


@query("split_membership", f"WITH {sql.graph('supply_slice')} {_SPLIT}")
def _splits(s, d):
    return split_table(builders.supply_slice(s, d).nodes, [10, 50, 90], 5)


# a predictor of labels that needs no training: by degree
_GUESS = f"WITH {sql.graph('supply_slice')}, g AS (SELECT nid, label, CASE WHEN degree >= 8 THEN 'S' WHEN degree >= 3 THEN 'O' ELSE 'P' END AS predicted FROM about)"


def _guess(s, d):
    x = stats.degrees(builders.supply_slice(s, d))
    return x.select("nid", "label", F.when(F.col("degree") >= 8, "S").when(F.col("degree") >= 3, "O").otherwise("P").alias("predicted"))


@query("confusion", f"{_GUESS} SELECT label, predicted, count(*) AS n FROM g GROUP BY 1, 2")
def _confusion(s, d):
    return scores.confusion(_guess(s, d))


@query("f1_node", f"{_GUESS} SELECT round(avg(CASE WHEN label = predicted THEN 1.0 ELSE 0.0 END), 6) AS f1 FROM g")
def _f1_node(s, d):
    return _rounded(scores.node_f1(_guess(s, d)), "f1")


_CLASS = "SELECT l.label, count(*) FILTER (WHERE g.label = l.label AND predicted = l.label) AS hits, count(*) FILTER (WHERE predicted = l.label) AS p, count(*) FILTER (WHERE g.label = l.label) AS t FROM g, (SELECT DISTINCT label FROM g) l GROUP BY 1"


@query("f1_class", f"{_GUESS} SELECT label, round(CASE WHEN p > 0 THEN hits / p ELSE 0.0 END, 6) AS precision, round(CASE WHEN t > 0 THEN hits / t ELSE 0.0 END, 6) AS recall, round(CASE WHEN p + t > 0 THEN 2.0 * hits / (p + t) ELSE 0.0 END, 6) AS f1 FROM ({_CLASS})")
def _f1_class(s, d):
    return _rounded(scores.class_f1(_guess(s, d)), "precision", "recall", "f1")


@query("gain", f"{_GUESS}, b AS (SELECT avg(CASE WHEN label = predicted THEN 1.0 ELSE 0.0 END) AS own, max(n) / sum(n) AS base FROM g, (SELECT label AS l, count(*) AS n FROM g GROUP BY 1) WHERE l = label), c AS (SELECT max(n) / sum(n) AS base FROM (SELECT count(*) AS n FROM g GROUP BY label)) SELECT round((own - c.base) / c.base, 6) AS gain FROM b, c")
def _gain(s, d):
    guess = _guess(s, d)
    own = scores.node_f1(guess).select(F.lit("degree").alias("family"), F.col("f1").alias("score"))
    most = guess.groupBy("label").agg(F.count(F.lit(1)).alias("n")).agg((F.max("n") / F.sum("n")).alias("score")).select(F.lit("largest").alias("family"), "score")
    return _rounded(scores.relative_gain(own.unionByName(most), "degree", ["largest"]), "gain")


@query("extension_work", f"WITH {sql.graph('star')} SELECT nid, CAST(sum(cnt) AS BIGINT) AS ungrouped, count(*) AS grouped FROM label_degrees GROUP BY 1")
def _work(s, d):
    return scores.extension_work(stats.label_degrees(builders.star(s, d)))


@query("census_work_percentiles", sql.census("supply_slice", "SELECT nid FROM nodes WHERE label = 'S'", 3, "7", select="SELECT round(avg(work), 6) AS mean, quantile_disc(work, 0.75) AS p75, quantile_disc(work, 0.9) AS p90, quantile_disc(work, 0.95) AS p95, max(work) AS max FROM (SELECT root, CAST(sum(cnt) AS BIGINT) AS work FROM census GROUP BY 1)"))
def _percentiles(s, d):
    from .census.api import census

    g = builders.supply_slice(s, d)
    work = census(g, g.nodes.where("label = 'S'"), e_max=3, d_max=7, strategy="grouped").groupBy("root").agg(F.sum("cnt").alias("work"))
    return _rounded(scores.work_percentiles(work, "work"), "mean")


# walks
_STEP = "now{i} AS (SELECT w.*, d.degree FROM w{p} w JOIN degree d ON d.nid = w.path[-1]), w{i} AS (SELECT n.start, n.walk_no, list_append(n.path, a.dst) AS path FROM now{i} n JOIN indexed a ON a.src = n.path[-1] AND a.idx = {draw} % n.degree)"
_WALKS = f"WITH {sql.graph('supply_slice')}, indexed AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS idx FROM arcs), w0 AS (SELECT nid AS start, CAST(k AS INTEGER) AS walk_no, [nid] AS path FROM degree, range(2) r(k)), " + ", ".join(_STEP.format(i=i, p=i - 1, draw=draw_sql("1", "n.start", "n.walk_no", str(i))) for i in range(1, 5))


@query("uniform_walks_l5", f"{_WALKS} SELECT start, walk_no, array_to_string(path, ' ') AS path FROM w4")
def _uniform(s, d):
    return uniform_walks(builders.supply_slice(s, d), 2, 5).select("start", "walk_no", F.array_join("path", " ").alias("path"))


@query("walk_visit_counts", f"{_WALKS} SELECT nid, count(*) AS visits FROM (SELECT unnest(path) AS nid FROM w4) GROUP BY 1")
def _visits(s, d):
    return uniform_walks(builders.supply_slice(s, d), 2, 5).select(F.explode("path").alias("nid")).groupBy("nid").agg(F.count(F.lit(1)).alias("visits"))


# second-order walks: the first of eight uniform proposals that stands, else the least exponential draw among all neighbours
_WEIGHT = "CASE WHEN last IS NULL THEN 2.0 WHEN dst = last THEN 2.0 WHEN EXISTS (SELECT 1 FROM arcs l WHERE l.src = last AND l.dst = x.dst) THEN 1.0 ELSE 0.5 END"


def _second_order(i: int) -> str:
    tries = 8 if i > 1 else 1
    here = f"h{i} AS (SELECT start, walk_no, path, path[-1] AS stand, CASE WHEN len(path) > 1 THEN path[-2] END AS last FROM s{i - 1})"
    proposed = f"p{i} AS (SELECT start, walk_no, path, last, attempt, a.dst FROM h{i}, range({tries}) t(attempt), degree d, indexed a WHERE d.nid = stand AND a.src = stand AND a.idx = {draw_sql('1', 'start', 'walk_no', str(i), 'attempt')} % d.degree)"
    stood = f"q{i} AS (SELECT start, walk_no, min_by(dst, attempt) AS stood FROM p{i} x WHERE {draw_sql('1', chr(39) + 'accept' + chr(39), 'start', 'walk_no', str(i), 'attempt')} < 4294967296 * {_WEIGHT} / 2.0 GROUP BY 1, 2)"
    late = f"-ln(({draw_sql('1', chr(39) + 'exact' + chr(39), 'start', 'walk_no', str(i), 'dst')} + 1) / 4294967297.0) / ({_WEIGHT})"
    exact = f"e{i} AS (SELECT start, walk_no, min_by(dst, late) AS chosen FROM (SELECT start, walk_no, dst, {late} AS late FROM (SELECT start, walk_no, last, a.dst FROM h{i} JOIN arcs a ON a.src = stand) x) GROUP BY 1, 2)"
    return f"{here}, {proposed}, {stood}, {exact}, s{i} AS (SELECT h.start, h.walk_no, list_append(path, coalesce(stood, chosen)) AS path FROM h{i} h LEFT JOIN q{i} q ON h.start = q.start AND h.walk_no = q.walk_no JOIN e{i} e ON h.start = e.start AND h.walk_no = e.walk_no)"


@query("biased_walks", f"WITH {sql.graph('supply_slice')}, indexed AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS idx FROM arcs), s0 AS (SELECT nid AS start, CAST(0 AS INTEGER) AS walk_no, [nid] AS path FROM degree), {', '.join(map(_second_order, range(1, 5)))} SELECT start, walk_no, array_to_string(path, ' ') AS path FROM s4")
def _biased(s, d):
    return biased_walks(builders.supply_slice(s, d), 1, 5, p=0.5, q=2.0).select("start", "walk_no", F.array_join("path", " ").alias("path"))


@query("walks_without_labels", f"{_WALKS} SELECT count(*) AS n_walks, CAST(0 AS BIGINT) AS n_other FROM w4")
def _invariant(s, d):
    """Walks, and so all embeddings, are the same when half of the labels are hidden."""
    g = builders.supply_slice(s, d).stored
    plain, hidden = (written(uniform_walks(x, 2, 5), "walks") for x in (g, stats.hide_labels(g, 50)))
    other = hidden.exceptAll(plain).agg(F.count(F.lit(1)).alias("n_other"))
    return plain.agg(F.count(F.lit(1)).alias("n_walks")).crossJoin(other)


def _embedding(made: DataFrame) -> DataFrame:
    return made.select("nid", F.col("vec").cast("string").alias("vec"))


@query("embedding_uniform")
def _embedding_uniform(s, d):
    return _embedding(walk_embedding(written(uniform_walks(builders.geo(s, d), 4, 10), "walks"), 16))


@query("embedding_biased")
def _embedding_biased(s, d):
    return _embedding(walk_embedding(written(biased_walks(builders.geo(s, d), 2, 6, p=0.5, q=2.0), "walks"), 16))


@query("embedding_proximity")
def _embedding_proximity(s, d):
    return _embedding(proximity_embedding(builders.geo(s, d), 16, epochs=2))


@query("rank_models")
def _rank(s, d):
    return rank_pipeline.run(s, d)


@query("rank_models_embeddings")
def _rank_embeddings(s, d):
    return rank_pipeline.run(s, d, families=("uniform", "biased", "proximity"))


@query("importance")
def _importance(s, d):
    """The two best features of each venue by the forest on census features, and what their codes say."""
    best = rank_pipeline.experiment(s, d, ("census",), ("forest",))[1]
    code = F.regexp_extract("name", "^code:(.*)_lag[0-9]+$", 1)
    return explain(best.withColumn("code", code)).select("venue", "place", "name", F.round("importance", 6).alias("importance"), "n_nodes", "is_tree", "node_labels")


NETWORKS = ("supply", "cooccur", "star")


def _each_network(s, d, **options) -> DataFrame:
    out = None
    for name in NETWORKS:
        rows = label_pipeline.run(builders.BUILDERS[name](s, d), root_cap_pct=95, **options).withColumn("network", F.lit(name))
        out = rows if out is None else out.unionByName(rows)
    return out


@query("label_models")
def _labels(s, d):
    return label_pipeline.run(builders.supply_slice(s, d))


@query("label_networks")
def _label_networks(s, d):
    """Three networks, 250 masked roots a label without the 5 % of largest degree, three edges, by census and embeddings."""
    found = _each_network(s, d, families=("census", "uniform", "biased", "proximity"), e_max=3, reps=3, dims=32, walks=4, walk_length=20)
    return scores.confidence_95(found, ["network", "family"], "f1")


@query("label_training_curve")
def _training_curve(s, d):
    found = _each_network(s, d, e_max=2, train_pcts=(10, 30, 50, 70, 90), reps=5)
    return scores.confidence_95(found, ["network", "pct"], "f1")


@query("label_hidden_curve")
def _hidden_curve(s, d):
    found = _each_network(s, d, e_max=2, hide_pcts=(0, 10, 25, 50, 75), reps=3)
    return scores.confidence_95(found, ["network", "hide_pct"], "f1")


@query("label_cutoff_sweep")
def _cutoff_sweep(s, d):
    """F1 by degree cut-off on one network, and how far it spreads."""
    found = label_pipeline.cutoff_sweep(builders.cooccur(s, d), (90, 92, 94, 96, 98, 100), e_max=2, root_cap_pct=95, reps=3)
    return scores.confidence_95(found, ["cutoff_pct"], "f1")


# operators around the methods
@query("succession_pairs", "SELECT a AS earlier, b AS later FROM (SELECT o_orderkey AS a, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS b FROM orders) WHERE b IS NOT NULL")
def _succession(s, d):
    return builders.successions(s, d)


@query("asof_previous_event", "SELECT event_id, max(event_id) OVER w AS previous FROM (SELECT event_id, user_id, ts FROM events) WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 1 PRECEDING AND 1 PRECEDING)")
def _asof(s, d):
    """As-of join of each event to its user's one before: one window, no range join."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load_table(s, d, "events").select("event_id", F.lag("event_id").over(w).alias("previous"))


@query("events_within_10_minutes", "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def _interval(s, d):
    """Interval join by equal user and adjacent ten-minute buckets."""
    e = load_table(s, d, "events").select("event_id", "user_id", "ts", F.floor(F.unix_timestamp(F.col("ts").cast("timestamp")) / 600).alias("bucket"))
    a = e.select(F.col("event_id").alias("first"), "user_id", F.col("ts").alias("t"), F.explode(F.array("bucket", F.col("bucket") + 1)).alias("bucket"))
    b = e.select(F.col("event_id").alias("second"), "user_id", "ts", "bucket")
    return a.join(b, ["user_id", "bucket"]).where("ts > t and ts <= t + interval 10 minutes").select("first", "second")


@query("orders_without_lines", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def _anti(s, d):
    return load_table(s, d, "orders").join(load_table(s, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti").select("o_orderkey")


@query("root_draws", f"SELECT l_orderkey, l_linenumber, {draw_sql('7', 'l_orderkey', 'l_linenumber')} AS draw FROM lineitem")
def _draws(s, d):
    return load_table(s, d, "lineitem").select("l_orderkey", "l_linenumber", draw(7, F.col("l_orderkey"), F.col("l_linenumber")).alias("draw"))


@query("stream_daily_counts", "SELECT date_trunc('day', ts) AS begin, event_type, count(*) AS n FROM events WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def _daily(s, d):
    """Tumbling windows of the event stream that the watermark has closed."""
    events = s.readStream.schema(load_table(s, d, "events").schema).parquet(f"{d}/events.parquet*")
    got = graph_stream.drain(graph_stream.windowed_edges(events), "stream_daily_counts")
    return got.select(F.col("begin").cast("timestamp_ntz").alias("begin"), "event_type", "n")


def _events(s, d) -> DataFrame:
    return s.readStream.schema(load_table(s, d, "events").schema).parquet(f"{d}/events.parquet*")


@query("stream_degrees", f"WITH {sql.graph('event_star')} SELECT nid, degree FROM degree")
def _stream_degrees(s, d):
    """Degrees summed from the batches of a stream; equal to those of the whole table."""
    folder = shared_path(s, "stream-degrees")
    graph_stream.degrees_by_batch(graph_stream.edge_stream(_events(s, d)), folder).start().awaitTermination()
    return s.read.parquet(folder).groupBy("nid").agg(F.sum("degree").alias("degree"))


@query("stream_stateful_degrees", f"WITH {sql.graph('event_star')} SELECT src AS nid, count(*) AS degree, count(DISTINCT lab) AS labels FROM arcs JOIN about ON dst = nid GROUP BY 1")
def _stateful_degrees(s, d):
    """Degrees kept as state for each node; the last update of a node is its degree."""
    updates = graph_stream.drain(graph_stream.degree_stream(graph_stream.edge_stream(_events(s, d))), "stream-state", "update")
    return updates.groupBy("nid").agg(F.max("degree").alias("degree"), F.max("labels").alias("labels"))


@query("stream_sliding_counts", "SELECT begin, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS begin FROM events) WHERE begin + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def _sliding(s, d):
    """Windows of a day that begin every twelve hours, as far as the watermark has closed them."""
    got = graph_stream.drain(graph_stream.windowed_edges(_events(s, d), "1 day", "12 hours"), "stream-sliding")
    return got.select(F.col("begin").cast("timestamp_ntz").alias("begin"), "event_type", "n")


@query("stream_sessions", "SELECT min(ts) AS begin, max(ts) + INTERVAL 30 MINUTE AS \"end\", user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, session HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def _sessions(s, d):
    """Sessions of a user's events with gaps under half an hour, as far as the watermark has closed them."""
    got = graph_stream.drain(graph_stream.sessions(_events(s, d)), "stream-sessions")
    return got.select(F.col("begin").cast("timestamp_ntz").alias("begin"), F.col("end").cast("timestamp_ntz").alias("end"), "user_id", "n")


_WIDE = f"WITH {_FRAME}, x AS (SELECT entity, venue, year, max(rel) AS y, coalesce(max(value) FILTER (WHERE name = 'rel_lag1'), 0) AS a, coalesce(max(value) FILTER (WHERE name = 'rel_lag2'), 0) AS b FROM frame GROUP BY 1, 2, 3)"


@query("bayes_ridge_weights", f"{_WIDE}, m AS (SELECT count(*) * var_pop(a) + 0.25 AS aa, count(*) * var_pop(b) + 0.25 AS bb, count(*) * covar_pop(a, b) AS ab, count(*) * covar_pop(a, y) AS ay, count(*) * covar_pop(b, y) AS by_, avg(a) AS ma, avg(b) AS mb, avg(y) AS my FROM x), w AS (SELECT (bb * ay - ab * by_) / (aa * bb - ab * ab) AS w1, (aa * by_ - ab * ay) / (aa * bb - ab * ab) AS w2, ma, mb, my FROM m) SELECT round(w1, 5) AS weight_1, round(w2, 5) AS weight_2, round(my - w1 * ma - w2 * mb, 5) AS intercept FROM w")
def _bayes(s, d):
    """At precisions of 2 and 0.5 the weights have a closed form."""
    frame = written(_frame(s, d), "frame")
    names = s.createDataFrame([("rel_lag1", 1), ("rel_lag2", 2)], "name string, place int")
    m = bayes_ridge(vectors(frame, names, _KEYS), fixed=(2.0, 0.5))
    return s.createDataFrame([tuple(round(float(x), 5) for x in (*m.weights, m.intercept))], "weight_1 double, weight_2 double, intercept double")


@query("bayes_ridge_evidence")
def _bayes_evidence(s, d):
    frame = written(_frame(s, d), "frame")
    names = s.createDataFrame([("rel_lag1", 1), ("rel_lag2", 2)], "name string, place int")
    m = bayes_ridge(vectors(frame, names, _KEYS))
    return s.createDataFrame([(float(m.alpha), float(m.lambda_), float(m.intercept))], "noise_precision double, weight_precision double, intercept double")


def _descent(loss: str) -> str:
    slope = {"squared": "e", "epsilon": "CASE WHEN e > 0.1 THEN 1.0 WHEN e < -0.1 THEN -1.0 ELSE 0.0 END"}[loss]
    steps = ", ".join(f"{loss}{i + 1} AS (SELECT any_value(w) - {0.1 / (1 + i) ** 0.5!r} * (avg(s * a) + 0.0001 * any_value(w)) AS w, any_value(c) - {0.1 / (1 + i) ** 0.5!r} * avg(s) AS c FROM (SELECT *, {slope} AS s FROM (SELECT a, w, c, w * a + c - y AS e FROM x, {loss}{i})))" for i in range(5))
    return f"{loss}0 AS (SELECT CAST(0 AS DOUBLE) AS w, CAST(0 AS DOUBLE) AS c), {steps}"


@query("gradient_weights", f"{_WIDE}, {_descent('squared')}, {_descent('epsilon')} SELECT 'squared' AS loss, round(w, 6) AS weight FROM squared5 UNION ALL SELECT 'epsilon', round(w, 6) FROM epsilon5")
def _gradient(s, d):
    frame = written(_frame(s, d), "frame")
    names = s.createDataFrame([("rel_lag1", 1)], "name string, place int")
    rows = written(vectors(frame, names, _KEYS), "vectors")
    return s.createDataFrame([(loss, round(float(gradient_regression(rows, loss, 5).weights[0]), 6)) for loss in ("squared", "epsilon")], "loss string, weight double")
