"""Measures: discounted gain of rankings, F1 of label predictions, intervals, gains, work."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ndcg_at(predictions: DataFrame, keys: list[str], n: int = 20) -> DataFrame:
    """keys, ndcg of rows (keys, entity, pred, rel): gain of the predicted top n by that of the true top n; ties go by entity, 0 if there is nothing to gain."""
    by_pred = Window.partitionBy(*keys).orderBy(F.desc("pred"), "entity")
    by_rel = Window.partitionBy(*keys).orderBy(F.desc("rel"), "entity")
    ranked = predictions.withColumn("i", F.row_number().over(by_pred)).withColumn("j", F.row_number().over(by_rel))
    top = ranked.where((F.col("i") <= n) | (F.col("j") <= n))
    gain = F.sum(F.when(F.col("i") <= n, F.col("rel") / F.log2(F.col("i") + 1)))
    best = F.sum(F.when(F.col("j") <= n, F.col("rel") / F.log2(F.col("j") + 1)))
    return top.groupBy(*keys).agg(F.coalesce(F.when(best > 0, gain / best), F.lit(0.0)).alias("ndcg"))


def mean_by(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    return rows.groupBy(*keys).agg(F.avg(value).alias(f"mean_{value}"))


def confidence_95(rows: DataFrame, keys: list[str], value: str) -> DataFrame:
    """keys, mean, half_width, n: 1.96 standard errors about the mean."""
    half = 1.96 * F.stddev_samp(value) / F.sqrt(F.count(F.lit(1)))
    return rows.groupBy(*keys).agg(F.avg(value).alias("mean"), F.coalesce(half, F.lit(0.0)).alias("half_width"), F.count(F.lit(1)).alias("n"))


def confusion(predictions: DataFrame) -> DataFrame:
    return predictions.groupBy("label", "predicted").agg(F.count(F.lit(1)).alias("n"))


def node_f1(predictions: DataFrame, keys: tuple[str, ...] = ()) -> DataFrame:
    """The mean F1 of single nodes: with one label each, the share of right ones."""
    return predictions.groupBy(*keys).agg(F.avg(F.when(F.col("label") == F.col("predicted"), 1.0).otherwise(0.0)).alias("f1"))


def class_f1(predictions: DataFrame) -> DataFrame:
    """label, precision, recall, f1 of each label that occurs as truth or prediction."""
    sides = predictions.select(F.explode(F.array(F.struct(F.col("label").alias("label"), F.lit(1).alias("t"), F.lit(0).alias("p")), F.struct(F.col("predicted").alias("label"), F.lit(0).alias("t"), F.lit(1).alias("p")))).alias("s"), (F.col("label") == F.col("predicted")).cast("int").alias("hit")).select("s.*", "hit")
    sums = sides.groupBy("label").agg(F.sum("t").alias("truths"), F.sum("p").alias("predictions"), F.sum(F.col("t") * F.col("hit")).alias("hits"))

    def share(a, b):
        return F.when(b > 0, a / b).otherwise(0.0)

    precision, recall = share(F.col("hits"), F.col("predictions")), share(F.col("hits"), F.col("truths"))
    return sums.select("label", precision.alias("precision"), recall.alias("recall"), share(2.0 * F.col("hits"), F.col("predictions") + F.col("truths")).alias("f1"))


def macro_f1(predictions: DataFrame) -> DataFrame:
    return class_f1(predictions).agg(F.avg("f1").alias("f1"))


def micro_f1(predictions: DataFrame) -> DataFrame:
    return node_f1(predictions)


def relative_gain(scores: DataFrame, family: str, baselines: list[str]) -> DataFrame:
    """gain of a family's score over the best baseline's; rows (family, score)."""
    own = F.max(F.when(F.col("family") == family, F.col("score")))
    best = F.max(F.when(F.col("family").isin(baselines), F.col("score")))
    return scores.agg(((own - best) / best).alias("gain"))


def work_percentiles(rows: DataFrame, value: str, keys: tuple[str, ...] = ()) -> DataFrame:
    """mean, p75, p90, p95, max of a column, say subgraphs or seconds per root."""
    p = [F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY {value})").alias(f"p{int(q * 100)}") for q in (0.75, 0.9, 0.95)]
    return rows.groupBy(*keys).agg(F.avg(value).alias("mean"), *p, F.max(value).alias("max"))


def stability(scores: DataFrame, key: str, value: str) -> DataFrame:
    return scores.groupBy(key).agg(F.min(value).alias("low"), F.max(value).alias("high"), (F.max(value) - F.min(value)).alias("spread"))


def extension_work(label_degrees: DataFrame) -> DataFrame:
    """nid, ungrouped, grouped: code updates for a node's neighbours, one by one and by label."""
    return label_degrees.groupBy("nid").agg(F.sum("cnt").alias("ungrouped"), F.count(F.lit(1)).alias("grouped"))
