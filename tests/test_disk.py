"""Shuffle files of finished queries do not stay on disk."""

import time

from typedcensus.rank import pipeline
from typedcensus.session import CLEANUP, short_lived_shuffles, written


def shuffle_files(spark):
    files = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return sum(files.apply(i).getName().startswith("shuffle_") for i in range(files.size()))


def settled(spark, most):
    for _ in range(50):
        if shuffle_files(spark) <= most:
            break
        time.sleep(0.1)
    return shuffle_files(spark)


def test_shuffles_go_when_their_query_ends(spark):
    rows = lambda: spark.range(1000).selectExpr("id % 7 as a", "id").groupBy("a").count()
    before, was = shuffle_files(spark), spark.conf.get(CLEANUP)
    with short_lived_shuffles(spark), short_lived_shuffles(spark):
        found = written(rows(), "lean")
        assert settled(spark, before) <= before
        twice = rows()
        assert twice.count() == found.count() == 7 and twice.count() == 7
    assert spark.conf.get(CLEANUP) == was


def test_the_ranking_pipeline_leaves_no_shuffles_of_its_features(spark, monkeypatch):
    seen = []

    def stop(*args):
        seen.append(settled(spark, before))
        raise RuntimeError("enough")

    monkeypatch.setattr(pipeline, "predict", stop)
    before = shuffle_files(spark)
    try:
        pipeline.experiment(spark, "/root/testdata/sf0.001", ("census",), ("linear",), venues=["BUILDING"], first_year=1998)
    except RuntimeError as error:
        assert str(error) == "enough"
    assert len(seen) == 1 and seen[0] <= before
