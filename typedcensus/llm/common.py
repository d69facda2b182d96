"""Shared pieces: scratch tables in the shared folder, and vectorised word hashing over Arrow buffers."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

#: Bytes of text that one vectorised step works on; bounds the temporaries of a Python worker.
STEP_BYTES = 1 << 20
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share, as the cluster names it. A local master may do without one: it gets a temporary folder."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.conf.get("spark.master", "").split("[")[0] == "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not hasattr(spark, "_typedcensus_scratch"):
        spark._typedcensus_scratch = "file://" + tempfile.mkdtemp(prefix="typedcensus-")
    return spark._typedcensus_scratch


def new_folder(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage: write to the shared folder once, and read it from there."""
    spark = df.sparkSession
    path = new_folder(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_table(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Only the two columns an operator reads, whatever else the table has."""
    return docs.select(docs[key].cast("long").alias(key), docs[text].cast("string").alias(text))


def text_steps(batches: Iterator[pa.RecordBatch], text: str = "text", step_bytes: int = STEP_BYTES) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of the batches with the UTF-8 bytes of the text column and the rows' offsets in them; null is empty."""
    for batch in batches:
        if not batch.num_rows:
            continue
        column = batch.column(batch.schema.get_field_index(text)).cast(pa.large_string()).fill_null("")
        column = pa.concat_arrays([column]) if column.offset == 0 else pa.concat_arrays([column, pa.array([], pa.large_string())])
        _, offsets, data = column.buffers()
        offsets = np.frombuffer(offsets, np.int64, len(column) + 1, column.offset * 8)
        data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
        at = 0
        while at < len(column):
            to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + step_bytes, "right")) - 1)
            yield batch.slice(at, to - at), data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
            at = to


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_powers: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse, modulo 2**64."""
    have = _powers.get("up")
    if have is None or len(have) < n:
        size = 1 << max(12, (n - 1).bit_length())
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            out = np.ones(size, np.uint64)
            out[1:] = np.uint64(base)
            _powers[name] = np.multiply.accumulate(out)
    return _powers["up"], _powers["down"]


def hashed_words(data: np.ndarray, offsets: np.ndarray, fold: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """64-bit hashes of the words, the row of each, and each one's first byte.

    fold maps bytes (to lower case, say). A word is a maximal run of bytes of one
    kind; bytes of kind 0 separate words, and rows end words too.
    """
    if not len(data):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    kinds = kind[data]
    inside = kinds > 0
    starts = inside.copy()
    starts[1:] &= kinds[1:] != kinds[:-1]
    edges = offsets[1:-1]
    edges = edges[edges < len(data)]
    starts[edges] |= inside[edges]
    ends = inside.copy()
    ends[:-1] &= kinds[1:] != kinds[:-1]
    edges = edges[edges > 0]
    ends[edges - 1] |= inside[edges - 1]
    first, last = np.flatnonzero(starts), np.flatnonzero(ends)
    up, down = powers(len(data) + 1)
    sums = np.cumsum((fold[data].astype(np.uint64) + np.uint64(1)) * up[: len(data)])
    value = sums[last] - np.where(first > 0, sums[first - 1], np.uint64(0))
    value = mix(value * down[first] + (last - first + 1).astype(np.uint64))
    return value, np.searchsorted(offsets, first, "right") - 1, first


def byte_tables(gaps: bytes, lower: bool) -> tuple[np.ndarray, np.ndarray]:
    fold, kind = np.arange(256, dtype=np.uint8), np.ones(256, np.uint8)
    if lower:
        fold[ord("A") : ord("Z") + 1] += 32
    kind[list(gaps)] = 0
    return fold, kind[fold]


#: Words are maximal runs of anything but these six characters.
SPACES = b" \t\n\r\x0b\x0c"


def grams_of(columns: list[np.ndarray]) -> np.ndarray:
    """A hash of each row of word hashes, given column by column."""
    out = np.zeros(len(columns[0]), np.uint64)
    for column in columns:
        out = out * np.uint64(_BASE) + column
    return mix(out)


def grams(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of the k-grams that begin at each word, len(words) - k + 1 of them; rows are not regarded."""
    n = len(words) - k + 1
    return grams_of([words[j : j + n] for j in range(k)]) if n > 0 else np.zeros(0, np.uint64)
