"""N-gram Jaccard join: MinHash LSH forest, then exact verification.

Each distinct text has a set of word 5-grams and a MinHash path in each of
several tries: a level is 16 bits of one minimum. The tries are sorted: paths are
dealt to ranges and sorted in them, so that texts with a common prefix stand
side by side, however many they are. The length of the prefixes follows from the
threshold, the tries and the target recall alone: the longest at which a pair at
the threshold is met with that recall, whatever the data. Texts that share a
prefix are candidates; they form components, within which members are compared
exactly, in blocks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import verify as sets
from .common import SPACES, byte_tables, grams, hashed_words, materialise, mix, text_steps, text_table
from .components import connected_components

#: Levels of a trie at most, 16 bits each.
DEPTH = 8


def depth_for(threshold: float, tries: int, depth: int, recall: float) -> int:
    """The longest prefix, at most `depth`, that a pair at the threshold shares in some trie with the target recall."""
    for d in range(depth, 1, -1):
        if 1 - (1 - threshold**d) ** tries >= recall:
            return d
    return 1


def shingles(data: np.ndarray, offsets: np.ndarray, k: int, tables) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the word k-grams of all rows, and their rows; a row of fewer words, but not none, has one."""
    words, row, _ = hashed_words(data, offsets, *tables)
    found = grams(words, k)
    whole = row[: len(found)] == row[k - 1 : k - 1 + len(found)]
    found, of = found[whole], row[: len(whole)][whole]
    counts = np.bincount(row, minlength=len(offsets) - 1)
    few = np.flatnonzero((counts > 0) & (counts < k))
    if len(few):
        first = np.concatenate([[0], np.cumsum(counts)])
        extra = np.array([grams(words[first[r] : first[r + 1]], int(counts[r]))[0] for r in few], np.uint64)
        found, of = np.concatenate([found, extra]), np.concatenate([of, few])
        order = np.argsort(of, kind="stable")
        found, of = found[order], of[order]
    return found, of


def _levels(own: np.ndarray, multipliers: np.ndarray, tries: int) -> np.ndarray:
    """The paths of a set, a row for each trie: 16 bits of a minimum at each level. Minima are taken of 32-bit hashes, which are the quicker ones."""
    a, b = multipliers[0][:, None], multipliers[1][:, None]
    high = (own >> np.uint64(32)).astype(np.uint32)
    least = np.full(multipliers.shape[1], np.uint32(0xFFFFFFFF))
    for at in range(0, len(high), 4096):
        least = np.minimum(least, (high[None, at : at + 4096] * a + b).min(axis=1))
    return (mix(least.astype(np.uint64) + np.uint64(1)) >> np.uint64(48)).astype(np.uint16).reshape(tries, -1)


def _hashed(docs: DataFrame) -> DataFrame:
    """doc_id, ha, hb (a 128-bit hash of the text) and text; null is empty."""
    rows = text_table(docs).withColumn("text", F.coalesce("text", F.lit("")))
    return rows.select("doc_id", F.xxhash64(F.lit(3), "text").alias("ha"), F.xxhash64(F.lit(5), "text").alias("hb"), "text")


def signatures(docs: DataFrame, k: int, tries: int, depth: int, seed: int = 11) -> DataFrame:
    """doc_id, ha, hb (a 128-bit hash of the text), n (distinct k-grams), paths (two longs a trie, empty without words; levels from `depth` on are 0)."""
    multipliers = (mix(np.arange(seed, seed + 2 * tries * depth, dtype=np.uint64)) >> np.uint64(32)).astype(np.uint32).reshape(2, -1)
    multipliers[0] |= np.uint32(1)

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = byte_tables(SPACES, lower=True)
        for batch, data, offsets in text_steps(batches):
            found, of = shingles(data, offsets, k, tables)
            n_rows = batch.num_rows
            first = np.searchsorted(of, np.arange(n_rows + 1))
            sizes = np.zeros(n_rows, np.int64)
            paths = np.zeros((n_rows, tries, DEPTH), ">u2")
            for r in np.flatnonzero(first[1:] > first[:-1]).tolist():
                own = np.unique(found[first[r] : first[r + 1]])
                sizes[r] = len(own)
                paths[r, :, :depth] = _levels(own, multipliers, tries)
            filled = sizes > 0
            starts = np.concatenate([[0], np.cumsum(np.where(filled, 2 * tries, 0))]).astype(np.int32)
            # the first level in the highest bits, four levels in a long
            longs = paths[filled].reshape(-1).view(">i8").astype(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(starts), pa.array(longs))
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "ha": batch.column(1), "hb": batch.column(2), "n": pa.array(sizes), "paths": lists})

    return _hashed(docs).mapInArrow(sign, "doc_id long, ha long, hb long, n long, paths array<long>")


def prefix_links(forest: DataFrame, depth: int) -> DataFrame:
    """Rows (u, v) that connect all nodes that share a prefix of this depth in some trie. forest: node, paths.

    Rows (trie, prefix, node) are dealt to ranges and sorted, so a prefix that very
    many nodes share is spread over tasks. Along the sorted rows each node is
    linked to the first of its prefix; what a prefix's stretches in different
    ranges begin with is linked as well.
    """
    bits = [min(64, max(0, 16 * depth - 64 * part)) for part in (0, 1)]
    masks = [F.lit((-1 << (64 - b)) if b else 0).cast("long") for b in bits]
    # a path is the two longs at 2 * trie and after it
    pairs = F.transform(F.sequence(F.lit(0), F.size("paths") - 2, F.lit(2)), lambda i: F.struct(F.get("paths", i).alias("hi"), F.get("paths", i + 1).alias("lo")))
    paths = forest.select("node", F.posexplode(pairs).alias("trie", "path"))
    rows = paths.select("trie", F.col("path.hi").bitwiseAND(masks[0]).alias("hi"), F.col("path.lo").bitwiseAND(masks[1]).alias("lo"), "node")
    ordered = rows.repartitionByRange("trie", "hi", "lo", "node").sortWithinPartitions("trie", "hi", "lo", "node")

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, head, edge = None, None, []
        for batch in batches:
            if not batch.num_rows:
                continue
            trie, hi, lo, node = (batch.column(i).to_numpy() for i in range(4))
            new = np.append(True, (trie[1:] != trie[:-1]) | (hi[1:] != hi[:-1]) | (lo[1:] != lo[:-1]))
            now = (int(trie[0]), int(hi[0]), int(lo[0]))
            if last is None:
                edge.append((*now, int(node[0])))
            new[0] = now != last
            heads = node[np.maximum.accumulate(np.where(new, np.arange(len(node)), 0))]
            if not new[0]:
                heads[: int(np.argmax(new)) if new.any() else len(heads)] = head
            yield pa.RecordBatch.from_pydict({"trie": pa.nulls(int((~new).sum()), pa.int32()), "hi": pa.nulls(int((~new).sum()), pa.int64()), "lo": pa.nulls(int((~new).sum()), pa.int64()), "u": pa.array(node[~new]), "v": pa.array(heads[~new])})
            last, head = (int(trie[-1]), int(hi[-1]), int(lo[-1])), int(heads[-1])
        if last is not None:
            edge.append((*last, head))
            columns = list(zip(*edge))
            yield pa.RecordBatch.from_pydict({"trie": pa.array(columns[0], pa.int32()), "hi": pa.array(columns[1], pa.int64()), "lo": pa.array(columns[2], pa.int64()), "u": pa.array(columns[3], pa.int64()), "v": pa.nulls(len(edge), pa.int64())})

    found = materialise(ordered.mapInArrow(walk, "trie int, hi long, lo long, u long, v long"), "near-prefixes")
    ends = found.where("v is null")
    # two rows for each range, whatever the ranges hold
    across = ends.join(ends.groupBy("trie", "hi", "lo").agg(F.min("u").alias("head")), ["trie", "hi", "lo"]).where("u <> head").select("u", F.col("head").alias("v"))
    return found.where("v is not null").select("u", "v").distinct().unionByName(across)


def shingle_sets(rows: DataFrame, k: int) -> DataFrame:
    """The rows with the distinct k-grams of their text, elements, in its place. Rows that repeat the node before them are left out."""
    kept = rows.drop("text").schema
    names = kept.names

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = byte_tables(SPACES, lower=True)
        for batch, data, offsets in text_steps(batches):
            found, of = shingles(data, offsets, k, tables)
            first = np.searchsorted(of, np.arange(batch.num_rows + 1))
            own = [np.unique(found[a:b]) for a, b in zip(first[:-1], first[1:])]
            starts = np.concatenate([[0], np.cumsum([len(o) for o in own])]).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(starts), pa.array(np.concatenate(own).view(np.int64)))
            node = batch.column("node").to_numpy()
            out = pa.RecordBatch.from_pydict({**{c: batch.column(c) for c in names}, "elements": lists})
            yield out.filter(pa.array(np.append(True, node[1:] != node[:-1])))

    return rows.mapInArrow(gather, T.StructType([*kept.fields, T.StructField("elements", T.ArrayType(T.LongType()))]))


def _judged(docs: DataFrame, threshold: float, k: int, tries: int, recall: float) -> tuple[DataFrame, DataFrame]:
    """The signed rows (doc_id, ha, hb), and for each different text (ha, hb) its class, links and copies, and the one row that stands for the class."""
    depth = depth_for(threshold, tries, DEPTH, recall)
    rows = materialise(signatures(docs, k, tries, depth).withColumn("row", F.monotonically_increasing_id()), "near-signatures")
    # one row stands for each text: its copies' paths are the same
    grouped = rows.groupBy("ha", "hb").agg(F.min("row").alias("node"), F.min("doc_id").alias("least_id"), F.count(F.lit(1)).alias("n_copies"))
    nodes = materialise(grouped, "near-texts")
    forest = materialise(rows.where("n > 0").select(F.col("row").alias("node"), "n", "paths").join(nodes.select("node"), "node", "left_semi"), "near-forest")
    members = connected_components(prefix_links(forest, depth), "near-candidates").join(forest.select("node", "n"), "node")
    tasks = sets.with_tasks(members, "n").select("node", "tasks")
    # the candidates' texts are fetched once, each from the row of its least doc_id
    wanted = nodes.join(tasks, "node").select(F.col("ha").alias("wa"), F.col("hb").alias("wb"), "least_id", "node", "tasks")
    hashed = _hashed(docs)
    texts = hashed.join(wanted, (hashed.ha == F.col("wa")) & (hashed.hb == F.col("wb")) & hashed.doc_id.eqNullSafe(F.col("least_id"))).select("node", "tasks", "text")
    place = F.struct(F.col("node").alias("a"), F.lit(0).cast("long").alias("b")).alias("place")
    found = materialise(sets.verify(sets.explode_tasks(shingle_sets(texts, k).select("tasks", "node", place, "elements")), threshold), "near-links")
    links = found.where("v is null").groupBy(F.col("u").alias("node")).agg(F.sum("n_links").alias("n_links"))
    labels = connected_components(found.where("v is not null").select("u", "v"), "near-classes")
    # the head of a class is its row of least doc_id; rows without one come last
    place = F.struct(F.col("least_id").isNull().alias("none"), "least_id", "ha", "hb")
    heads = nodes.join(labels, "node").groupBy("component").agg(F.min(place).alias("head"))
    known = nodes.join(labels.join(heads, "component"), "node", "left").join(links, "node", "left").withColumn("head", F.coalesce("head", place))
    class_id = F.coalesce("head.least_id", "head.ha").alias("class_id")
    keeps = ((F.col("head.ha") == F.col("ha")) & (F.col("head.hb") == F.col("hb"))).alias("keeps")
    return rows.select("doc_id", "ha", "hb"), known.select("ha", "hb", class_id, F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links"), "n_copies", "least_id", keeps)


def near_classes(docs: DataFrame, threshold: float = 0.8, k: int = 5, tries: int = 16, recall: float = 0.998) -> DataFrame:
    """doc_id, class_id, n_links, n_copies for each document row.

    class_id is the least doc_id among all documents that links connect; n_links
    counts the different texts that this text is linked to, n_copies the rows
    with this very text. Texts are told apart by a 128-bit hash, never by doc_id:
    equal texts are one node from the start, different texts of one doc_id are
    two. Null texts are empty; texts without words link to nothing but their own
    copies. Rows with a null doc_id belong to the class of their text; a class
    without any doc_id has a hash of a text as its id. An empty table gives no
    rows. Other columns, whatever their names, are not read.
    """
    rows, known = _judged(docs, threshold, k, tries, recall)
    return rows.join(known, ["ha", "hb"]).select("doc_id", "class_id", "n_links", "n_copies")


def one_of_each_class(docs: DataFrame, threshold: float = 0.8, k: int = 5, tries: int = 16, recall: float = 0.998) -> DataFrame:
    """One row of docs for each class, that of its least doc_id, with all columns as they are.

    Of rows that share doc_id and text one stays; rows without doc_id stay only
    where their class has no other. Only rows that go are looked up, so a table
    with few copies is not dealt anew but for the join.
    """
    rows, known = _judged(docs, threshold, k, tries, recall)
    judged = rows.join(known, ["ha", "hb"]).withColumn("stays", F.col("keeps") & F.col("doc_id").eqNullSafe(F.col("least_id")))
    counted = judged.groupBy("doc_id", "ha", "hb", "stays").agg(F.count(F.lit(1)).alias("times")).where("not stays or times > 1")
    goes = materialise(counted.select(F.col("doc_id").alias("gone_id"), F.col("ha").alias("ga"), F.col("hb").alias("gb"), "stays"), "near-gone")
    text = F.coalesce(docs["text"].cast("string"), F.lit(""))
    marked = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs["doc_id"].cast("long").alias("doc_id"), F.xxhash64(F.lit(3), text).alias("ha"), F.xxhash64(F.lit(5), text).alias("hb"))
    met = marked.join(goes, (F.col("ha") == F.col("ga")) & (F.col("hb") == F.col("gb")) & F.col("doc_id").eqNullSafe(F.col("gone_id")), "left")
    once = met.where("stays").dropDuplicates(["doc_id", "ha", "hb"])
    return met.where("stays is null").select("row.*").unionByName(once.select("row.*"))
