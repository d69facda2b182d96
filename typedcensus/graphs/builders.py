"""Typed graphs over the given tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.draws import draw
from ..sources.tables import load_table
from .model import SLICE, TypedGraph, node_id


def _pairs(rows: DataFrame, u, v) -> DataFrame:
    return rows.select(u.alias("u"), v.alias("v"))


def _union(*parts: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def slice_lines(spark: SparkSession, sf_dir: str, segment: str | None = None, year: int | None = None) -> DataFrame:
    """Distinct (order, part, supplier) of lines whose order's customer is in the segment and whose order is of the year."""
    orders = load_table(spark, sf_dir, "orders")
    if year is not None:
        orders = orders.where((F.col("o_orderdate") >= F.lit(f"{year}-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit(f"{year + 1}-01-01").cast("timestamp_ntz")))
    if segment is not None:
        customers = load_table(spark, sf_dir, "customer").where(F.col("c_mktsegment") == segment)
        orders = orders.join(customers, orders.o_custkey == customers.c_custkey, "left_semi")
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey, "left_semi")


def supply_slice(spark: SparkSession, sf_dir: str, segment: str = "BUILDING", year: int = 1999) -> TypedGraph:
    """Suppliers, parts and orders of one segment and year."""
    rows = slice_lines(spark, sf_dir, segment, year)
    s, p, o = node_id("S", "l_suppkey"), node_id("P", "l_partkey"), node_id("O", "l_orderkey")
    return TypedGraph.from_pairs(_union(_pairs(rows, s, p), _pairs(rows, p, o)), ["O", "P", "S"])


def slice_triangles(spark: SparkSession, sf_dir: str, segment: str = "BUILDING", year: int = 1999) -> TypedGraph:
    """The slice's orders, parts and suppliers, all three of a line linked to each other."""
    rows = slice_lines(spark, sf_dir, segment, year)
    s, p, o = node_id("S", "l_suppkey"), node_id("P", "l_partkey"), node_id("O", "l_orderkey")
    return TypedGraph.from_pairs(_union(_pairs(rows, s, p), _pairs(rows, p, o), _pairs(rows, s, o)), ["O", "P", "S"])


def supply_slices(spark: SparkSession, sf_dir: str, venues: list[str], years: list[int]) -> tuple[TypedGraph, DataFrame]:
    """The graphs of all segments and years as one graph of separate parts, and the slices: slice, venue, year. One plan, whatever the number of slices."""
    slices = spark.createDataFrame([(1 + i * len(years) + j, v, y) for i, v in enumerate(venues) for j, y in enumerate(years)], "slice long, venue string, year int")
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", F.year("o_orderdate").alias("year"))
    customers = load_table(spark, sf_dir, "customer").select("c_custkey", F.col("c_mktsegment").alias("venue"))
    of = orders.join(customers, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(slices), ["venue", "year"]).select("o_orderkey", "slice")
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    rows = lines.join(of, F.col("l_orderkey") == F.col("o_orderkey"))
    s, p, o = (node_id(letter, key) + F.col("slice") * F.lit(SLICE) for letter, key in (("S", "l_suppkey"), ("P", "l_partkey"), ("O", "l_orderkey")))
    return TypedGraph.from_pairs(_union(_pairs(rows, s, p), _pairs(rows, p, o)), ["O", "P", "S"]), slices


def successions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(earlier, later) consecutive orders of a customer, by date and key."""
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return orders.withColumn("later", F.lead("o_orderkey").over(w)).where("later is not null").select(F.col("o_orderkey").alias("earlier"), "later")


def supply(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Suppliers, parts and orders, and each order linked to its customer's next one."""
    rows = slice_lines(spark, sf_dir)
    s, p, o = node_id("S", "l_suppkey"), node_id("P", "l_partkey"), node_id("O", "l_orderkey")
    following = successions(spark, sf_dir)
    return TypedGraph.from_pairs(_union(_pairs(rows, s, p), _pairs(rows, p, o), _pairs(following, node_id("O", "earlier"), node_id("O", "later"))), ["O", "P", "S"])


def cooccur(spark: SparkSession, sf_dir: str, begin: str = "1998-01-01", end: str = "1998-04-01") -> TypedGraph:
    """Parts, suppliers, customers and days that meet in an order of a quarter; weight is the number of orders."""
    orders = load_table(spark, sf_dir, "orders").where((F.col("o_orderdate") >= F.lit(begin).cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit(end).cast("timestamp_ntz")))
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    who = _union(
        lines.select("l_orderkey", node_id("P", "l_partkey").alias("n")),
        lines.select("l_orderkey", node_id("S", "l_suppkey").alias("n")),
        orders.select(F.col("o_orderkey").alias("l_orderkey"), node_id("C", "o_custkey").alias("n")),
        orders.select(F.col("o_orderkey").alias("l_orderkey"), node_id("D", F.date_format("o_orderdate", "yyyyMMdd")).alias("n")),
    ).distinct()
    pairs = who.select("l_orderkey", F.col("n").alias("u")).join(who.select("l_orderkey", F.col("n").alias("v")), "l_orderkey").where("u < v").select("u", "v")
    return TypedGraph.from_pairs(pairs, ["C", "D", "P", "S"])


def star(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Orders linked to their parts, suppliers, customer, day, and the brand and size of their parts."""
    lines = load_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    orders = load_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    parts = load_table(spark, sf_dir, "part").select("p_partkey", draw(F.concat("p_brand", F.lit("~"), F.col("p_size").cast("string"))).alias("kind"))
    o = node_id("O", "l_orderkey")
    kinds = lines.join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return TypedGraph.from_pairs(
        _union(
            _pairs(lines, o, node_id("P", "l_partkey")),
            _pairs(lines, o, node_id("S", "l_suppkey")),
            _pairs(orders, node_id("O", "o_orderkey"), node_id("C", "o_custkey")),
            _pairs(orders, node_id("O", "o_orderkey"), node_id("D", F.date_format("o_orderdate", "yyyyMMdd"))),
            _pairs(kinds, o, node_id("K", "kind")),
        ),
        ["C", "D", "K", "O", "P", "S"],
    )


def event_pairs(events: DataFrame) -> DataFrame:
    """Edges of an event to its user, type, property and hour; works on batches and streams."""
    ends = F.array(
        node_id("U", "user_id"),
        node_id("T", draw(F.col("event_type"))),
        node_id("K", F.get_json_object("props", "$.k")),
        node_id("H", F.date_format("ts", "yyyyMMddHH")),
    )
    return events.select(node_id("E", "event_id").alias("u"), F.explode(ends).alias("v")).where("v is not null")


def event_star(spark: SparkSession, sf_dir: str) -> TypedGraph:
    return TypedGraph.from_pairs(event_pairs(load_table(spark, sf_dir, "events")), ["E", "H", "K", "T", "U"])


def geo(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Regions, their nations, and the nations' suppliers: a forest."""
    nations, suppliers = load_table(spark, sf_dir, "nation"), load_table(spark, sf_dir, "supplier")
    return TypedGraph.from_pairs(_union(_pairs(nations, node_id("R", "n_regionkey"), node_id("N", "n_nationkey")), _pairs(suppliers, node_id("N", "s_nationkey"), node_id("S", "s_suppkey"))), ["N", "R", "S"])


def lexicon(spark: SparkSession, sf_dir: str, most: int = 50) -> TypedGraph:
    """Documents and their lower-cased words of document frequency 2 to `most`, and the documents' source and language. The bound is the graph's definition: words in more documents are no nodes."""
    docs = load_table(spark, sf_dir, "documents")
    words = docs.select("doc_id", F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}\p{N}]+"))).alias("word")).where("word <> ''")
    frequent = words.groupBy("word").count().where(F.col("count").between(2, most)).select("word")
    x = node_id("X", "doc_id")
    return TypedGraph.from_pairs(_union(_pairs(words.join(frequent, "word"), x, node_id("W", draw(F.col("word")))), _pairs(docs, x, node_id("K", draw(F.col("source")))), _pairs(docs, x, node_id("T", draw(F.col("lang"))))), ["K", "T", "W", "X"])


def weblinks(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Pages, their hosts, and the paths they link to."""
    pages = load_table(spark, sf_dir, "pages")
    g = node_id("G", "page_id")
    hosts = _pairs(pages.withColumn("host", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1)).where("host <> ''"), g, node_id("H", draw(F.col("host"))))
    links = pages.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).alias("href"))
    return TypedGraph.from_pairs(_union(hosts, _pairs(links, g, node_id("K", draw(F.col("href"))))), ["G", "H", "K"])


BUILDERS = {"supply": supply, "supply_slice": supply_slice, "cooccur": cooccur, "star": star, "event_star": event_star, "geo": geo, "lexicon": lexicon, "weblinks": weblinks}
