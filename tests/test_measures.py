"""Measures and learners on worked examples."""

import math

import numpy as np
import pytest

from typedcensus.learn.models import evidence, predict_label, split_table
from typedcensus.learn.select import univariate_f
from typedcensus.measure import scores
from typedcensus.rank import features as R


def test_ndcg(spark):
    rows = spark.createDataFrame([("v", 1, 2.0, 3.0), ("v", 2, 3.0, 2.0), ("v", 3, 1.0, 0.0)], "venue string, entity long, pred double, rel double")
    assert scores.ndcg_at(rows, ["venue"], 2).first().ndcg == pytest.approx((2 + 3 / math.log2(3)) / (3 + 2 / math.log2(3)))
    assert scores.ndcg_at(rows.withColumn("pred", rows.rel), ["venue"]).first().ndcg == 1.0
    assert scores.ndcg_at(rows.withColumn("rel", rows.rel * 0), ["venue"]).first().ndcg == 0.0


def test_f1(spark):
    rows = spark.createDataFrame([("A", "A"), ("A", "B"), ("B", "B"), ("B", "B")], "label string, predicted string")
    assert scores.node_f1(rows).first().f1 == 0.75
    assert scores.macro_f1(rows).first().f1 == pytest.approx((2 / 3 + 4 / 5) / 2)


def test_relevance(spark):
    papers = spark.createDataFrame([(1, "v", 2000, True), (2, "v", 2000, False)], "paper long, venue string, year int, is_full boolean")
    places = spark.createDataFrame([(1, 1, 1), (1, 2, 1), (1, 2, 2), (2, 1, 1)], "paper long, author long, entity long")
    assert {r.entity: r.rel for r in R.relevance(papers, places).collect()} == {1: 0.75, 2: 0.25}


def test_intervals_gain_and_percentiles(spark):
    rows = spark.createDataFrame([("a", 1.0), ("a", 3.0)], "k string, x double")
    r = scores.confidence_95(rows, ["k"], "x").first()
    assert (r["mean"], r.n) == (2.0, 2) and r.half_width == pytest.approx(1.96 * math.sqrt(2) / math.sqrt(2))
    gain = scores.relative_gain(spark.createDataFrame([("us", 0.9), ("b", 0.5), ("c", 0.6)], "family string, score double"), "us", ["b", "c"])
    assert gain.first().gain == pytest.approx(0.5)
    p = scores.work_percentiles(spark.range(1, 101).selectExpr("id as x"), "x").first()
    assert (p.p75, p.p90, p.p95, p.max) == (75, 90, 95, 100)


def test_splits_are_exact(spark):
    roots = spark.range(30).selectExpr("id as nid", "if(id < 20, 'a', 'b') as label")
    got = split_table(roots, [10, 90], 2).where("is_train").groupBy("rep", "pct", "label").count().collect()
    assert {(r.rep, r.pct, r.label): r["count"] for r in got} == {(i, p, x): n * p // 100 for i in (0, 1) for p in (10, 90) for x, n in (("a", 20), ("b", 10))}


def test_univariate_selection_counts_absent_as_zero(spark):
    rng = np.random.default_rng(1)
    x, z = rng.integers(0, 3, 60).astype(float), rng.random(60)
    y = x + rng.random(60)
    targets = spark.createDataFrame([(i, float(v)) for i, v in enumerate(y)], "entity long, rel double")
    rows = [(i, "x", float(v)) for i, v in enumerate(x) if v] + [(i, "z", float(v)) for i, v in enumerate(z)]
    got = {r["name"]: r for r in univariate_f(spark.createDataFrame(rows, "entity long, name string, value double"), targets, ["entity"]).collect()}
    assert got["x"].r == pytest.approx(np.corrcoef(x, y)[0, 1]) and got["x"].place == 1
    assert got["z"].r == pytest.approx(np.corrcoef(z, y)[0, 1])


def test_evidence_at_fixed_precisions_is_ridge():
    rng = np.random.default_rng(2)
    x, y = rng.random((50, 3)), rng.random(50)
    x, y = x - x.mean(0), y - y.mean()
    w, _, _ = evidence(x.T @ x, x.T @ y, y @ y, 50, fixed=(2.0, 3.0))
    assert w == pytest.approx(np.linalg.solve(x.T @ x + 1.5 * np.eye(3), x.T @ y))


def test_argmax_ties_go_by_name(spark):
    rows = spark.createDataFrame([(1, "a", "b", 0.5), (1, "a", "a", 0.5), (1, "a", "c", 0.1)], "root long, label string, name string, prob double")
    assert predict_label(rows).first().predicted == "a"
