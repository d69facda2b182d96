"""Relevance of suppliers by market segment and year, and the features engineered for it.

An order is a paper, its parts are authors, suppliers are institutions, the
customer's segment is the venue; orders of status F or O are full papers. A long
feature table has entity, venue, year, name, value.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.tables import load_table

FULL = ("F", "O")
#: Words of titles by part of speech; fixed values of the tagger, with suffix rules for the rest.
ADJECTIVES = ("blue", "cold", "hot", "large", "new", "old", "red", "small")
VERBS = ("is", "are", "was", "be", "has", "have", "do", "make", "use", "run")
STOP_WORDS = ("a", "an", "and", "as", "at", "by", "for", "from", "in", "is", "of", "on", "or", "the", "to", "with")
CLASSES = ("noun", "verb", "adjective", "adverb", "number", "punctuation")


def papers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """paper, venue, year, is_full."""
    orders, customers = load_table(spark, sf_dir, "orders"), load_table(spark, sf_dir, "customer")
    return orders.join(customers, orders.o_custkey == customers.c_custkey).select(F.col("o_orderkey").alias("paper"), F.col("c_mktsegment").alias("venue"), F.year("o_orderdate").alias("year"), F.col("o_orderstatus").isin(*FULL).alias("is_full"))


def affiliations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """paper, author, entity, distinct."""
    return load_table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("paper"), F.col("l_partkey").alias("author"), F.col("l_suppkey").alias("entity")).distinct()


def relevance(papers: DataFrame, affiliations: DataFrame) -> DataFrame:
    """entity, venue, year, rel: a full paper's one vote is split evenly over its authors, an author's part over the author's affiliations."""
    a = affiliations.join(papers.where("is_full"), "paper")
    per_author = a.groupBy("paper", "author").agg(F.count(F.lit(1)).alias("places"))
    per_paper = per_author.groupBy("paper").agg(F.count(F.lit(1)).alias("authors"))
    shares = a.join(per_author, ["paper", "author"]).join(per_paper, "paper")
    return shares.groupBy("entity", "venue", "year").agg(F.sum(1.0 / F.col("authors") / F.col("places")).alias("rel"))


def classic_features(papers: DataFrame, affiliations: DataFrame, lines: DataFrame) -> DataFrame:
    """The eight engineered features of an entity, venue and year, in long form."""
    a = affiliations.join(papers, "paper")
    keys = ["entity", "venue", "year"]
    rel = relevance(papers, affiliations)
    accepted = papers.where("is_full").groupBy("venue", "year").agg(F.count(F.lit(1)).alias("accepted"))
    normalised = rel.join(F.broadcast(accepted), ["venue", "year"]).select(*keys, F.lit("rel_normalised").alias("name"), (F.col("rel") / F.col("accepted")).alias("value"))
    full, short = F.col("is_full"), ~F.col("is_full")

    def distinct(column: str, where: Column | None = None) -> Column:
        return F.count_distinct(F.col(column) if where is None else F.when(where, F.col(column))).cast("double")

    counts = a.groupBy(*keys).agg(distinct("paper", full).alias("papers_full"), distinct("paper").alias("papers_all"), distinct("author", full).alias("authors_full"), distinct("author", short).alias("authors_short"))
    counted = counts.unpivot(keys, ["papers_full", "papers_all", "authors_full", "authors_short"], "name", "value")
    last = Window.partitionBy("l_orderkey").orderBy(F.desc("l_linenumber"), F.desc("l_partkey"), F.desc("l_suppkey"))
    last_line = lines.withColumn("i", F.row_number().over(last)).where("i = 1").select(F.col("l_orderkey").alias("paper"), F.col("l_suppkey").alias("entity"))
    last_author = last_line.join(papers, "paper").groupBy(*keys).agg(F.count(F.lit(1)).cast("double").alias("value")).select(*keys, F.lit("last_author").alias("name"), "value")
    return rel.select(*keys, F.lit("rel").alias("name"), F.col("rel").alias("value")).unionByName(normalised).unionByName(counted).unionByName(last_author).unionByName(authorship(a))


def authorship(a: DataFrame) -> DataFrame:
    """For an entity's authors of a venue and year: each author's papers in the venue so far, per year since the venue's first, summed."""
    first = a.groupBy("venue").agg(F.min("year").alias("first"))
    yearly = a.groupBy("author", "venue", "year").agg(F.count_distinct("paper").alias("n"))
    so_far = Window.partitionBy("author", "venue").orderBy("year").rowsBetween(Window.unboundedPreceding, 0)
    score = yearly.withColumn("so_far", F.sum("n").over(so_far)).join(F.broadcast(first), "venue").select("author", "venue", "year", (F.col("so_far") / (F.col("year") - F.col("first") + 1)).alias("score"))
    pairs = a.select("entity", "author", "venue", "year").distinct()
    return pairs.join(score, ["author", "venue", "year"]).groupBy("entity", "venue", "year").agg(F.sum("score").alias("value")).select("entity", "venue", "year", F.lit("authorship").alias("name"), "value")


def titles(lines: DataFrame, parts: DataFrame) -> DataFrame:
    """paper, title: the name of the part of its first line, by line number, part and supplier."""
    first = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return lines.withColumn("i", F.row_number().over(first)).where("i = 1").join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("paper"), F.col("p_name").alias("title"))


def stem(word: Column) -> Column:
    """A light suffix stemmer: -ing, -ed, -es and -s go if three letters stay."""
    return F.regexp_replace(F.lower(word), r"^(.{3,}?)(ing|ed|es|s)$", "$1")


def tag(word: Column) -> Column:
    """A word's class, by lists and suffixes."""
    w = F.lower(word)
    return F.when(w.rlike(r"^[^\p{L}\p{N}]+$"), "punctuation").when(w.rlike(r"^[0-9]+([.,][0-9]+)*$"), "number").when(w.isin(*ADJECTIVES) | w.rlike("(ous|ful|ive|able|al|ic)$"), "adjective").when(w.rlike("ly$"), "adverb").when(w.isin(*VERBS) | w.rlike("(ize|ise|ify)$"), "verb").otherwise("noun")


def linguistic_features(papers: DataFrame, affiliations: DataFrame, lines: DataFrame, parts: DataFrame, top: int = 20) -> DataFrame:
    """Means over an entity's papers of a venue and year: counts of institutions, keywords, title characters and title stems; shares of word classes, words and distinct words; occurrences of the venue's `top` title words."""
    title = titles(lines, parts)
    institutions = affiliations.groupBy("paper").agg(F.count_distinct("entity").alias("institutions"))
    keywords = lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).groupBy(F.col("l_orderkey").alias("paper")).agg((F.count_distinct("p_brand") + F.count_distinct("p_size")).alias("keywords"))
    words = F.filter(F.split("title", r"\s+"), lambda w: w != "")
    about = title.join(institutions, "paper").join(keywords, "paper").withColumn("words", words)
    n = F.greatest(F.size("words"), F.lit(1))

    def share(kind: str) -> Column:
        return (F.size(F.filter("words", lambda w: tag(w) == kind)) / n).alias(f"share_{kind}")

    stems = F.size(F.transform(F.filter("words", lambda w: ~F.lower(w).isin(*STOP_WORDS)), stem))
    measured = about.select("paper", F.col("institutions").cast("double"), F.col("keywords").cast("double"), F.length("title").cast("double").alias("title_chars"), stems.cast("double").alias("title_stems"), *[share(c) for c in CLASSES], F.size("words").cast("double").alias("word_count"), (F.size(F.array_distinct("words")) / n).alias("share_distinct"))
    names = [c for c in measured.columns if c != "paper"]
    pairs = affiliations.select("paper", "entity").distinct().join(papers.select("paper", "venue", "year"), "paper")
    keys = ["entity", "venue", "year"]
    means = pairs.join(measured, "paper").groupBy(*keys).agg(*[F.avg(c).alias(c) for c in names]).unpivot(keys, names, "name", "value")
    return means.unionByName(top_word_features(pairs, title.join(papers.where("is_full"), "paper"), title, top))


def top_words(titled: DataFrame, top: int) -> DataFrame:
    """venue, word, place of the most frequent lower-cased title words; ties by word."""
    counts = titled.select("venue", F.explode(F.split(F.lower("title"), r"\s+")).alias("word")).where("word <> ''").groupBy("venue", "word").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("venue").orderBy(F.desc("n"), "word")
    return counts.withColumn("place", F.row_number().over(w)).where(F.col("place") <= top).select("venue", "word", "place")


def top_word_features(pairs: DataFrame, accepted: DataFrame, title: DataFrame, top: int) -> DataFrame:
    """Mean occurrences of each of the venue's top words in an entity's titles, named by place."""
    book = top_words(accepted, top)
    n_papers = pairs.groupBy("entity", "venue", "year").agg(F.count(F.lit(1)).alias("n_papers"))
    used = pairs.join(title, "paper").select("entity", "venue", "year", F.explode(F.split(F.lower("title"), r"\s+")).alias("word")).join(F.broadcast(book), ["venue", "word"])
    sums = used.groupBy("entity", "venue", "year", "place").agg(F.count(F.lit(1)).alias("n"))
    return sums.join(n_papers, ["entity", "venue", "year"]).select("entity", "venue", "year", F.concat(F.lit("top_word_"), F.col("place").cast("string")).alias("name"), (F.col("n") / F.col("n_papers")).alias("value"))


def lag_frame(features: DataFrame, targets: DataFrame, target_year: int, lags: int = 3) -> DataFrame:
    """entity, venue, year, rel, name, value: features of the `lags` years before each target year up to target_year, named by lag; a feature that is absent is 0 and has no row.

    The grid has every entity of the targets in every venue and year, with rel 0 where there is none.
    """
    entities, venues, years = (targets.select(c).distinct() for c in ("entity", "venue", "year"))
    grid = entities.crossJoin(F.broadcast(venues)).crossJoin(F.broadcast(years)).where(F.col("year") <= target_year)
    grid = grid.join(targets, ["entity", "venue", "year"], "left").withColumn("rel", F.coalesce("rel", F.lit(0.0)))
    shifted = features.select("entity", "venue", F.explode(F.sequence(F.lit(1), F.lit(lags))).alias("lag"), "name", "value", F.col("year").alias("seen")).select("entity", "venue", (F.col("seen") + F.col("lag")).alias("year"), F.concat("name", F.lit("_lag"), F.col("lag").cast("string")).alias("name"), "value")
    return grid.join(shifted, ["entity", "venue", "year"], "left")
