"""Benchmark decontamination by winnowing.

A passage of `window` words that a document shares with a benchmark item holds
window - k + 1 k-grams; both sides keep the least k-gram hash of every such
run, so each shared passage has at least one kept hash in common. Kept hashes
are joined, and each hit is extended word by word to the whole shared run; runs
of at least `window` words count. Items of fewer words count as a whole.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_tables, grams, grams_of, hashed_words, materialise, text_steps, text_table

#: Words are runs of digits, letters and anything outside ASCII; A-Z count as a-z.
_GAPS = bytes([*range(0x00, 0x30), *range(0x3A, 0x61), *range(0x7B, 0x80)])
#: Bytes of benchmark texts that one pass over the documents holds in each worker; a larger benchmark takes more passes.
BLOCK_BYTES = 8 << 20


def winnow(hashes: np.ndarray, span: int) -> np.ndarray:
    """The least hash of each run of `span` hashes, by its first place."""
    least, have = hashes, 1
    while have < span:
        step = min(have, span - have)
        least = np.minimum(least[:-step], least[step:])
        have += step
    return least


class BenchmarkIndex:
    """Winnowed fingerprints of benchmark items, and their windows for extending hits; arrays only, so it ships as it is.

    A window of fewer than `window` words is a whole item of so many words.
    """

    def __init__(self, items: list[tuple[str, str]], window: int, k: int):
        tables = byte_tables(_GAPS, lower=True)
        self.window, self.k, self.span = window, k, window - k + 1
        coded = [text.encode("utf-8", "surrogatepass") for _, text in items]
        data = np.frombuffer(b"".join(coded), np.uint8)
        offsets = np.concatenate([[0], np.cumsum([len(c) for c in coded])]).astype(np.int64)
        self.names = [name for name, _ in items]
        self.words, row, _ = hashed_words(data, offsets, *tables)
        counts = np.bincount(row, minlength=len(items))
        hashes = grams(self.words, k)
        least = winnow(hashes, self.span) if len(hashes) >= self.span else hashes[:0]
        self.kept = np.unique(least[row[: len(least)] == row[window - 1 : window - 1 + len(least)]])
        #: Words of a window to (sorted hashes, where each first begins, items of hash i: owners[first[i]:first[i + 1]]).
        self.windows: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]] = {}
        for n in sorted({window, *counts[(counts > 0) & (counts < window)].tolist()}):
            found = grams(self.words, n)
            same = row[: len(found)] == row[n - 1 : n - 1 + len(found)]
            at = np.flatnonzero(same & ((counts[row[: len(found)]] == n) if n < window else True))
            if not len(at):
                continue
            order = np.lexsort((row[at], found[at]))
            hashes, owner = found[at][order], row[at][order]
            new = np.append(True, (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1]))
            values, first, place = np.unique(hashes[new], return_index=True, return_inverse=True)[:3]
            begins = np.zeros(len(values), np.int64)
            begins[place[::-1]] = at[order][new][::-1]
            self.windows[n] = (values, begins, np.append(first, int(new.sum())), owner[new])

    def matched(self, words: np.ndarray, at: np.ndarray, hashes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """Of the windows of n words that begin at these places: those that items have, and the number of each. Words are compared one by one."""
        values, begins = self.windows[n][:2]
        number = np.searchsorted(values, hashes)
        number[number == len(values)] = 0
        ok = values[number] == hashes
        at, number = at[ok], number[ok]
        for j in range(n):
            same = words[at + j] == self.words[begins[number] + j]
            at, number = at[same], number[same]
        return at, number

    def scan(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, dict[int, tuple[list[tuple[int, int]], list[int]]]]:
        """Words of each row, and for rows that are hit their spans of hit words and their items.

        A row's window is looked at where its least k-gram hash is a kept one, as
        it is in every window that an item has too. Hits that overlap or touch
        make one span.
        """
        words, row, _ = hashed_words(data, offsets, *byte_tables(_GAPS, lower=True))
        counts = np.bincount(row, minlength=len(offsets) - 1)
        first = np.concatenate([[0], np.cumsum(counts)])
        edges = np.zeros(len(words) + 1, np.int64)
        of_row, of_item = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for n, (_, _, owned, owners) in self.windows.items():
            if n == self.window:
                hashes = grams(words, self.k)
                least = winnow(hashes, self.span) if len(hashes) >= self.span else hashes[:0]
                at = np.flatnonzero((row[: len(least)] == row[n - 1 : n - 1 + len(least)]) & _member(least, self.kept))
                found = window_hashes(words, at, n)
            else:
                found = grams(words, n)
                at = np.flatnonzero(row[: len(found)] == row[n - 1 : n - 1 + len(found)])
                found = found[at]
            at, number = self.matched(words, at, found, n)
            np.add.at(edges, at, 1)
            np.add.at(edges, at + n, -1)
            # each window of a row counts once, and then each item
            pairs = np.unique(np.stack([row[at], number]), axis=1) if len(at) else np.zeros((2, 0), np.int64)
            for x in range(0, pairs.shape[1], 4096):
                r, w = pairs[:, x : x + 4096]
                size = owned[w + 1] - owned[w]
                places = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size) + np.repeat(owned[w], size)
                met = np.unique(np.stack([np.repeat(r, size), owners[places]]), axis=1)
                of_row.append(met[0])
                of_item.append(met[1])
        hit = np.cumsum(edges)[:-1] > 0
        # a span ends with its row
        begins = hit & np.append(True, ~hit[:-1] | (row[1:] != row[:-1]))[: len(hit)]
        ends = hit & np.append(~hit[1:] | (row[1:] != row[:-1]), True)[: len(hit)]
        found: dict[int, tuple[list, list]] = defaultdict(lambda: ([], []))
        for a, b in zip(np.flatnonzero(begins).tolist(), np.flatnonzero(ends).tolist()):
            r = int(row[a])
            found[r][0].append((a - int(first[r]), b + 1 - int(first[r])))
        met = np.unique(np.stack([np.concatenate(of_row), np.concatenate(of_item)]), axis=1)
        for r, n in met.T.tolist():
            found[r][1].append(n)
        return counts, dict(found)


def window_hashes(words: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """The hashes of the runs of n words that begin at these places; as grams() has them."""
    return grams_of([words[at + j] for j in range(n)])


def _member(values: np.ndarray, kept: np.ndarray) -> np.ndarray:
    if not len(kept) or not len(values):
        return np.zeros(len(values), bool)
    found = np.searchsorted(kept, values)
    found[found == len(kept)] = 0
    return kept[found] == values


def find_overlaps(docs: DataFrame, items: list[tuple[str, str]], window: int, k: int) -> DataFrame:
    """One pass over the documents for one block of items: n_words, spans of hit words, item ids, and the documents' columns but the text."""
    keys = [c for c in docs.columns if c != "text"]
    span_type = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))
    shared = docs.sparkSession.sparkContext.broadcast(BenchmarkIndex(items, window, k))

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = shared.value
        for batch, data, offsets in text_steps(batches):
            counts, found = index.scan(data, offsets)
            spans, names = [[] for _ in counts], [[] for _ in counts]
            for r, (runs, of) in found.items():
                spans[r] = [{"start": a, "end": b} for a, b in runs]
                names[r] = sorted({index.names[n] for n in of})
            yield pa.RecordBatch.from_pydict({**{c: batch.column(c) for c in keys}, "n_words": pa.array(counts, pa.int64()), "spans": pa.array(spans, span_type), "items": pa.array(names, pa.list_(pa.string()))})

    return docs.mapInArrow(find, ", ".join(f"{c} long" for c in keys) + ", n_words long, spans array<struct<start: long, end: long>>, items array<string>")


def item_blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[list[tuple[str, str]]]:
    """The benchmark's items in blocks of about block_bytes, as its measured size asks; at least one block."""
    items = benchmark.select(F.coalesce(F.col("item_id").cast("string"), F.lit("")).alias("name"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    blocks = max(1, -(-size // block_bytes))
    part = F.pmod(F.xxhash64("name", "text"), F.lit(blocks))
    for b in range(blocks):
        yield [tuple(r) for r in items.where(part == b).collect()]


def clean_documents(docs: DataFrame, benchmark: DataFrame, window: int = 10, k: int = 5, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """The rows of docs, all columns as they are, whose texts share no window with the benchmark; narrow, a filter for each block.

    Null and empty texts and texts of gaps only share nothing and stay, as do
    repeated rows that are clean; an empty benchmark removes nothing.
    """

    def flag(items: list[tuple[str, str]]):
        shared = docs.sparkSession.sparkContext.broadcast(BenchmarkIndex(items, window, k))

        def shares(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
            index = shared.value
            for batch in batches:
                out = []
                for _, data, offsets in text_steps(iter([pa.RecordBatch.from_arrays([batch], ["text"])])):
                    counts, found = index.scan(data, offsets)
                    out += [r in found for r in range(len(counts))]
                yield pa.array(out, pa.bool_())

        return F.arrow_udf(shares, "boolean")

    for items in item_blocks(benchmark, block_bytes):
        docs = docs.where(~flag(items)(docs["text"].cast("string")))
    return docs


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 10, k: int = 5, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, n_words, spans (hit words as [start, end)), items and contaminated, a row for each document row.

    The benchmark is measured first. Up to block_bytes of it go to the workers in
    one pass over the documents; a larger one is split into blocks of whole items
    by a hash of the item, with a pass each over the documents, written once with
    a number for each row; what the passes find is put together by that number, so
    a result never depends on the block size.

    Null texts have no words; items without words are never hit; a null item_id
    is written as an empty string. Rows of documents stay apart whatever they
    share, null or repeated doc_ids too. An empty benchmark hits nothing. Other
    columns are not read.
    """
    docs = text_table(docs)
    blocks = list(item_blocks(benchmark, block_bytes))
    if len(blocks) > 1:
        docs = materialise(docs.withColumn("row", F.monotonically_increasing_id()), "numbered-documents")
    passes = [find_overlaps(docs, items, window, k) for items in blocks]
    found = passes[0]
    if len(passes) > 1:
        found = reduce(DataFrame.unionByName, passes).groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.max("n_words").alias("n_words"), F.flatten(F.collect_list("spans")).alias("spans"), F.array_distinct(F.flatten(F.collect_list("items"))).alias("items")).drop("row")
    return found.withColumn("contaminated", F.size("spans") > 0)


def contamination_digest(docs: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated, a row for each document row.

    As contamination() has nulls, repeats, empty tables and clashing columns:
    null texts have no words, and no row is merged with another. Equal item_ids
    count as one item.
    """
    found = contamination(docs, benchmark, **options)
    # spans of several passes may overlap: sort them, and count each word once
    merged = F.aggregate(F.array_sort("spans"), F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("upto")), lambda a, s: F.struct((a.n + F.greatest(F.lit(0).cast("long"), s.end - F.greatest(s.start, a.upto))).alias("n"), F.greatest(a.upto, s.end).alias("upto")), lambda a: a.n)
    return found.select("doc_id", "n_words", merged.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), "contaminated")


def items_digest(names: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()
