"""Readers and writers: tables, edge lists, partitioned outputs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

EDGE_LIST = T.StructType([T.StructField("u", T.LongType()), T.StructField("v", T.LongType()), T.StructField("weight", T.LongType()), T.StructField("_corrupt", T.StringType())])


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edge_list(spark: SparkSession, path: str, fmt: str = "csv", header: bool = True) -> tuple[DataFrame, DataFrame]:
    """(edges, rejected) of a CSV or JSON edge list with columns u, v, weight; weight is 1 where it is missing."""
    reader = spark.read.schema(EDGE_LIST).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt")
    rows = reader.option("header", header).csv(path, enforceSchema=False) if fmt == "csv" else reader.json(path)
    bad = "_corrupt is not null or u is null or v is null"
    return rows.where(f"not ({bad})").selectExpr("u", "v", "coalesce(weight, 1) as weight"), rows.where(bad)


def write_arcs(arcs: DataFrame, table: str, buckets: int) -> None:
    """Arcs bucketed by source and sorted by label, so that later joins on the source need no shuffle of them."""
    arcs.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src", "dst_lab", "dst").saveAsTable(table)


def write_census(census: DataFrame, path: str) -> None:
    census.write.mode("overwrite").partitionBy("n_edges").parquet(path)


def write_features(features: DataFrame, path: str) -> None:
    features.write.mode("overwrite").parquet(path)
