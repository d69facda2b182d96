"""Quality classifier: naive Bayes log-count ratios as features of a linear support vector machine.

Texts become sets of word and mark unigrams and bigrams, hashed to 40 bits in
vectorised steps. Each feature is scaled by the log ratio of its smoothed counts
in the two classes, and a hinge-loss model is fitted on the scaled indicators by
dual coordinate descent. Margins become probabilities by a logistic curve fitted
on margins of held-back folds. Features are counted on the executors; the driver
gets feature numbers only, at most BUDGET of them. Scoring is one narrow pass.
"""

from __future__ import annotations

import hashlib
import math
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import SPACES, grams, hashed_words, materialise, mix, text_steps, text_table

#: Labelled documents to learn from, at most, and features of these in all, at most.
SAMPLE, BUDGET = 2000, 4_000_000
#: Features kept, the most frequent of the sample.
FEATURES = 1 << 17
_BITS = 40


def _kinds() -> np.ndarray:
    """Bytes by kind: 0 white space, 1 letters, digits and all beyond ASCII, 2 marks."""
    kind = np.full(256, 2, np.uint8)
    kind[list(SPACES)] = 0
    kind[list(b"0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ_abcdefghijklmnopqrstuvwxyz")] = 1
    kind[0x80:] = 1
    return kind


def _distinct(row: np.ndarray, value: np.ndarray) -> np.ndarray:
    packed = np.sort((row.astype(np.uint64) << np.uint64(_BITS)) | (value >> np.uint64(64 - _BITS)))
    return packed[np.append(True, packed[1:] != packed[:-1])] if len(packed) else packed


def row_features(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct features of each row as (row, 40-bit hash), by row: unigrams, bigrams, and coarse facts as indicators."""
    kind, fold = _kinds(), np.arange(256, dtype=np.uint8)
    n_rows = len(offsets) - 1
    words, row, first = hashed_words(data, offsets, fold, kind)
    ends = np.append(first[1:], len(data)) if len(first) else first
    pairs = grams(words, 2)
    whole = row[:-1] == row[1:] if len(row) else np.zeros(0, bool)
    single, double = _distinct(row, mix(words)), _distinct(row[: len(pairs)][whole], mix(pairs[whole]))
    n_words = np.bincount(row, minlength=n_rows)
    divisor = np.maximum(n_words, 1)

    def per_row(flags: np.ndarray) -> np.ndarray:
        return np.bincount(row, weights=flags, minlength=n_rows) / divisor

    def within(flags: np.ndarray) -> np.ndarray:
        # how many bytes of each word's stretch are flagged
        sums = np.concatenate([[0], np.cumsum(flags)])
        return sums[ends] - sums[first]

    upper = (data >= ord("A")) & (data <= ord("Z"))
    lower = (data >= ord("a")) & (data <= ord("z"))
    digit = (data >= ord("0")) & (data <= ord("9"))
    letters = kind[data] == 1
    in_words = within(letters)
    facts = [
        per_row((within(upper) > 0) & (within(lower) == 0)),
        per_row(kind[data[first]] == 2),
        per_row((in_words > 0) & (within(digit) == in_words)),
        1 - np.bincount((single >> np.uint64(_BITS)).astype(np.int64), minlength=n_rows) / divisor,
        np.diff(np.concatenate([[0], np.cumsum(data == 10)])[offsets]) / divisor,
    ]
    coarse = [np.minimum(20, np.floor(20 * f + 0.5)) for f in facts]
    coarse += [np.floor(np.log2(divisor)), np.minimum(20, np.diff(offsets) // divisor)]
    facts = [_distinct(np.arange(n_rows), mix(c.astype(np.uint64) + np.uint64(1000 * (k + 1)))) for k, c in enumerate(coarse)]
    packed = np.concatenate([single, double, *facts])
    # by row, and in it by hash, so that equal texts have equal sums
    packed.sort()
    return (packed >> np.uint64(_BITS)).astype(np.int64), (packed & np.uint64((1 << _BITS) - 1)).astype(np.int64)


def _bytes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    coded = [t.encode("utf-8", "surrogatepass") for t in texts]
    return np.frombuffer(b"".join(coded), np.uint8), np.concatenate([[0], np.cumsum([len(c) for c in coded])]).astype(np.int64)


@dataclass
class Model:
    """Sorted feature hashes with their weights, the bias, and the logistic curve from margin to score."""

    known: np.ndarray
    weights: np.ndarray
    bias: float
    slope: float
    shift: float

    def numbers(self, features: np.ndarray) -> np.ndarray:
        """The place of each feature among the known ones, or -1."""
        if not len(self.known):
            return np.full(len(features), -1)
        at = np.minimum(np.searchsorted(self.known, features), len(self.known) - 1)
        return np.where(self.known[at] == features, at, -1)

    def scores(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        row, feature = row_features(data, offsets)
        at = self.numbers(feature)
        used = at >= 0
        margin = self.bias + np.bincount(row[used], weights=self.weights[at[used]], minlength=len(offsets) - 1)
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -60, 60)))

    def score(self, text: str) -> float:
        return float(self.scores(*_bytes([text]))[0])


def dual_coordinate_descent(rows: list[np.ndarray], scale: np.ndarray, y: np.ndarray, cost: float, rounds: int, seed: int) -> tuple[np.ndarray, float]:
    """Hinge-loss weights over scaled indicators (rows have feature numbers) and the bias, a feature that is always 1.

    Each dual variable in turn is moved to its optimum within [0, cost] with the others held.
    """
    w, bias, alpha = np.zeros(len(scale)), 0.0, np.zeros(len(rows))
    squares = np.array([float((scale[r] ** 2).sum()) + 1 for r in rows])
    order = np.random.default_rng(seed)
    for _ in range(rounds):
        moved = 0.0
        for i in order.permutation(len(rows)):
            r = rows[i]
            s = scale[r]
            gradient = y[i] * (float(w[r] @ s) + bias) - 1
            new = min(max(alpha[i] - gradient / squares[i], 0.0), cost)
            step = (new - alpha[i]) * y[i]
            if step:
                w[r] += step * s
                bias += step
                moved = max(moved, abs(step))
                alpha[i] = new
        if moved < 1e-3 * cost:
            break
    return w, bias


def logistic_curve(margins: np.ndarray, positive: np.ndarray) -> tuple[float, float]:
    """Slope and shift of the logistic curve of greatest likelihood, by Newton steps on slightly softened targets."""
    n1, n0 = positive.sum(), (~positive).sum()
    target = np.where(positive, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    a, b = 1.0, 0.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a * margins + b, -60, 60)))
        g = np.array([((p - target) * margins).sum() + 1e-6 * a, (p - target).sum()])
        v = p * (1 - p) + 1e-9
        h = np.array([[(v * margins**2).sum() + 1e-6, (v * margins).sum()], [(v * margins).sum(), v.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-8:
            break
    return float(max(a, 1e-6)), float(b)


def fit_rows(known: np.ndarray, rows: list[np.ndarray], labels: list[int], cost: float = 0.1, smoothing: float = 1.0, rounds: int = 12, folds: int = 3, seed: int = 7) -> Model:
    """Fit on rows of numbers of known features. With one class only, the score is that class's smoothed share for every text."""
    y = np.where(np.array(labels, int) == 1, 1.0, -1.0)
    n1, n0 = int((y > 0).sum()), int((y < 0).sum())
    if not n1 or not n0:
        share = (n1 + 1) / (n1 + n0 + 2)
        return Model(np.zeros(0, np.int64), np.zeros(0), 0.0, 1.0, math.log(share / (1 - share)))

    def ratios(chosen: np.ndarray) -> np.ndarray:
        p, q = np.full(len(known), smoothing), np.full(len(known), smoothing)
        for i in chosen:
            (p if y[i] > 0 else q)[rows[i]] += 1
        # Bernoulli counts: each class by its own number of texts
        n = max(1, int((y[chosen] > 0).sum()))
        m = max(1, len(chosen) - n)
        return np.log((p / (n + 2 * smoothing)) / (q / (m + 2 * smoothing)))

    def train(chosen: np.ndarray) -> tuple[np.ndarray, float]:
        scale = ratios(chosen)
        w, bias = dual_coordinate_descent([rows[i] for i in chosen], scale, y[chosen], cost, rounds, seed)
        return w * scale, bias

    fold = np.random.default_rng(seed).permutation(len(rows)) % folds
    margins = np.zeros(len(rows))
    for k in range(folds):
        if len(set(y[fold != k])) == 2:
            w, bias = train(np.flatnonzero(fold != k))
            margins[fold == k] = [w[rows[i]].sum() + bias for i in np.flatnonzero(fold == k)]
    w, bias = train(np.arange(len(rows)))
    slope, shift = logistic_curve(margins, y > 0)
    kept = w != 0
    return Model(known[kept], w[kept], bias, slope, shift)


def fit(texts: list[str], labels: list[int], most_features: int = FEATURES, least_count: int = 3, **options) -> Model:
    """Fit on texts in memory, with the features that learn() would keep of them."""
    row, feature = row_features(*_bytes(texts))
    found, counts = np.unique(feature, return_counts=True)
    chosen = np.lexsort((found, -counts))[:most_features]
    known = np.sort(found[chosen[counts[chosen] >= least_count]])
    at = Model(known, np.zeros(0), 0.0, 1.0, 0.0).numbers(feature)
    bounds = np.searchsorted(row[at >= 0], np.arange(len(texts) + 1))
    return fit_rows(known, [at[at >= 0][a:b] for a, b in zip(bounds[:-1], bounds[1:])], labels, **options)


def usable_labels(labels: DataFrame) -> DataFrame:
    """doc_id, quality outside the held-out fifth. Labels that are null, or that contradict each other for one doc_id, are left out."""
    usable = labels.select(labels.doc_id.cast("long").alias("doc_id"), labels.quality.cast("int").alias("quality")).where("doc_id is not null and quality is not null and crc32(cast(doc_id as string)) % 5 <> 0")
    return usable.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.max("quality").alias("other")).where("quality = other").select("doc_id", "quality")


def training_features(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """doc_id, quality, features (distinct, sorted) of at most `sample` labelled documents, least by a hash of doc_id.

    Ids are chosen on the label table alone; then only the chosen texts are read. Of texts that share a doc_id the least counts.
    """
    chosen = usable_labels(labels).orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(sample)
    rows = text_table(docs).join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "quality").agg(F.min("text").alias("text"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in text_steps(batches):
            row, feature = row_features(data, offsets)
            starts = np.searchsorted(row, np.arange(batch.num_rows + 1)).astype(np.int32)
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "quality": batch.column(1), "features": pa.ListArray.from_arrays(pa.array(starts), pa.array(feature))})

    return rows.select("doc_id", "quality", "text").mapInArrow(count, "doc_id long, quality int, features array<long>")


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, most_features: int = FEATURES, least_count: int = 3, budget: int = BUDGET, **options) -> Model:
    """A model of the sample. What reaches the driver is bounded: `most_features` counts, and `budget` feature numbers, rows in order of the hash of doc_id."""
    rows = materialise(training_features(docs, labels, sample), "quality-sample")
    counts = rows.select(F.explode("features").alias("feature")).groupBy("feature").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least_count)
    known = np.sort(counts.orderBy(F.desc("n"), "feature").limit(most_features).select("feature").toArrow().column(0).to_numpy())
    shared = docs.sparkSession.sparkContext.broadcast(known)

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = Model(shared.value, np.zeros(0), 0.0, 1.0, 0.0)
        for batch in batches:
            lists = batch.column(2)
            at = use.numbers(lists.flatten().to_numpy()).astype(np.int32)
            used = np.concatenate([[0], np.cumsum(at >= 0)])
            offsets = lists.offsets.to_numpy()
            starts = used[offsets - offsets[0]].astype(np.int32)
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0), "quality": batch.column(1), "numbers": pa.ListArray.from_arrays(pa.array(starts), pa.array(at[at >= 0]))})

    numbered = materialise(rows.mapInArrow(number, "doc_id long, quality int, numbers array<int>"), "quality-numbers")
    sizes = sorted((hashlib.md5(str(r["doc_id"]).encode()).digest(), r["doc_id"], r["n"]) for r in numbered.select("doc_id", F.size("numbers").alias("n")).collect())
    total = np.cumsum([n for _, _, n in sizes])
    if len(total) and total[-1] > budget:
        numbered = numbered.where(F.col("doc_id").isin([i for (_, i, _), t in zip(sizes, total.tolist()) if t <= budget]))
    table = numbered.toArrow().combine_chunks()
    place = {i: at for at, (_, i, _) in enumerate(sizes)}
    order = sorted(range(len(table)), key=lambda j: place[table["doc_id"][j].as_py()])
    lists = table["numbers"]
    return fit_rows(known, [lists[j].values.to_numpy() for j in order], [table["quality"][j].as_py() for j in order], **options)


def score_documents(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """All columns of docs with score (0 to 1) and predicted (1 from the threshold on); narrow, whole texts.

    A null text is scored as an empty one. Columns named score or predicted are replaced.
    """
    shared = docs.sparkSession.sparkContext.broadcast((model.known, model.weights, model.bias, model.slope, model.shift))

    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        use = Model(*shared.value)
        for batch in batches:
            steps = text_steps(iter([pa.RecordBatch.from_arrays([batch], ["text"])]))
            yield pa.array(np.concatenate([use.scores(data, offsets) for _, data, offsets in steps] or [np.zeros(0)]), pa.float64())

    scored = F.arrow_udf(score, "double")
    return docs.withColumn("score", scored(docs["text"].cast("string"))).withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def likely_good(docs: DataFrame, model: Model, threshold: float = 0.3) -> DataFrame:
    """The rows of docs that the model does not reject, with all columns as they are, those named score or predicted too."""
    rows = score_documents(docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs["text"].alias("text")), model, threshold)
    return rows.where("predicted = 1").select("row.*")


def quality_scores(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for each document row.

    A null doc_id is not held out and teaches nothing; a null or empty text is
    scored as one without features; repeated rows get a row each, with equal
    scores. Without usable labels, or with those of one class, all scores are
    that class's smoothed share. An empty table gives no rows. Other columns,
    whatever their names, are not read.
    """
    rows = text_table(docs)
    scored = score_documents(rows, learn(rows, labels, sample), threshold)
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted")


def held_out(doc_id: int) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 5 == 0
