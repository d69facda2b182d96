"""The engine's functions in SQL: table functions, aggregates and scalar functions registered with a session."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..graphs.model import TypedGraph


class ExplainCode:
    """A row for each node of a code: its label place, its counts and their sum."""

    def eval(self, code: str):
        for node in code.split("|") if code else []:
            lab, counts = node.split(":")
            yield int(lab), counts, sum(map(int, counts.split(",")))


def register(spark: SparkSession) -> None:
    """explain_code(code) as a table function, ndcg(pred, rel) as an aggregate, code_nodes and code_edges as SQL functions."""
    spark.udtf.register("explain_code", F.udtf(ExplainCode, returnType="lab int, counts string, degree int"))

    @F.pandas_udf("double")
    def ndcg(pred: pd.Series, rel: pd.Series) -> float:
        top = rel[pred.sort_values(ascending=False, kind="stable").index].tolist()[:20]
        best = sorted(rel, reverse=True)[:20]
        total = sum(x / math.log2(i + 2) for i, x in enumerate(best))
        return sum(x / math.log2(i + 2) for i, x in enumerate(top)) / total if total else 0.0

    spark.udf.register("ndcg", ndcg)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION code_nodes(code STRING) RETURNS INT RETURN size(split(code, '[|]'))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION code_edges(code STRING) RETURNS INT RETURN CAST(aggregate(flatten(transform(split(code, '[|]'), n -> split(split(n, ':')[1], ','))), 0, (a, x) -> a + CAST(x AS INT)) / 2 AS INT)")


def create_views(g: TypedGraph, prefix: str = "graph") -> None:
    g.labelled.createOrReplaceTempView(f"{prefix}_nodes")
    g.edges.createOrReplaceTempView(f"{prefix}_edges")
    g.arcs.createOrReplaceTempView(f"{prefix}_arcs")


def recursive_reach(spark: SparkSession, prefix: str, root: int, hops: int):
    """nid, hop: nodes within some hops of a root by one recursive statement; for small graphs, as it can't merge across rounds."""
    return spark.sql(f"WITH RECURSIVE reach(nid, hop) AS (SELECT CAST({root} AS BIGINT), 0 UNION ALL SELECT a.dst, r.hop + 1 FROM reach r JOIN {prefix}_arcs a ON a.src = r.nid WHERE r.hop < {hops}) SELECT nid, min(hop) AS hop FROM reach GROUP BY nid")
