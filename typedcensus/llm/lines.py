"""Line dedup: an exact set-similarity join over lines.

A line is the set of its words. Words are ordered by rarity over all documents,
and only a prefix of each line's rarest words is indexed: two lines of the asked
similarity share a word there. Pairs that share one must also pass filters on
length, on the place of the shared word, and on hashed bitmaps of the words,
whose differing bits never exceed the differing words. What remains is verified
by exact Jaccard similarity, and a line that is similar to an earlier one goes.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import verify as sets
from .common import SPACES, byte_tables, hashed_words, materialise, mix, text_steps, text_table
from .components import connected_components

#: Word counts are kept in this many buckets, a fixed table; words that share one count as equally rare.
BUCKET_BITS = 20
#: Tables that one group of a level adds up, and levels: two million tasks end in one table.
FAN_IN, LEVELS = 128, 3
_HASH_BITS, _RANK_BITS = 36, 7
_LINES = 1 << 20
_NO_ID = -(1 << 63)
#: Lines that share an index word compare pair by pair in one group up to about this many; more are cut into blocks, every two of which are a group.
PAIRWISE = 4096
#: One in so many lines, by hash, tells which words are that frequent; it decides on groups only, never on results.
EVERY = 64
#: Keys with more than one in so many of all lines are settled where the lines are; there can't be more of them than this.
HEAVY = 10_000


def split_rows(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word hashes, the line of each, and the first line of each row (one more at the end). Rows are joined by breaks, so an empty row has one empty line."""
    n = len(offsets) - 1
    joined = np.insert(data, offsets[1:], np.uint8(10)) if n else data
    ends = np.flatnonzero(joined == 10)
    starts = np.concatenate([[0], ends + 1])
    words, line, _ = hashed_words(joined, starts, *byte_tables(SPACES, lower=False))
    row_start = offsets[:-1] + np.arange(n)
    first = np.append(np.searchsorted(starts, row_start), len(ends))
    return words, line, first


def count_words(docs: DataFrame) -> np.ndarray:
    """Words of all documents by hash bucket. Tasks send one fixed table each, in chunks; these are summed in levels, of at most FAN_IN tables a group."""
    buckets, chunks = 1 << BUCKET_BITS, 64

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(buckets, np.int64)
        for _, data, offsets in text_steps(batches):
            words, _, _ = hashed_words(data, offsets, *byte_tables(SPACES, lower=False))
            total += np.bincount((words >> np.uint64(64 - BUCKET_BITS)).astype(np.int64), minlength=buckets)
        if total.any():
            yield pa.RecordBatch.from_pydict({"chunk": pa.array(range(chunks), pa.int32()), "counts": pa.array([c.tobytes() for c in total.reshape(chunks, -1)], pa.binary())})

    def add(table: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(c.as_py(), np.int64) for c in table.column("counts"))
        return pa.table({"team": table.column("team").slice(0, 1), "chunk": table.column("chunk").slice(0, 1), "counts": pa.array([total.tobytes()], pa.binary())})

    rows = text_table(docs).mapInArrow(count, "chunk int, counts binary").select(F.spark_partition_id().alias("team"), "chunk", "counts")
    for _ in range(LEVELS):
        rows = rows.withColumn("team", (F.col("team") / FAN_IN).cast("int")).groupBy("team", "chunk").applyInArrow(add, "team int, chunk int, counts binary")
    out = np.zeros((chunks, buckets // chunks), np.int64)
    for r in rows.select("chunk", "counts").collect():
        out[r["chunk"]] += np.frombuffer(r["counts"], np.int64)
    return out.reshape(-1)


def prefix_size(n: np.ndarray, share: Fraction) -> np.ndarray:
    return n - -(-n * share.numerator // share.denominator) + 1


def line_table(docs: DataFrame, counts: np.ndarray, share: Fraction, least_words: int) -> DataFrame:
    """A row for each line: doc_id, text_hash, line_no, key (a hash of its word set; null below least_words), n, bits, prefix (null and empty where no other word set can be similar)."""
    ranks = np.minimum((1 << _RANK_BITS) - 1, 5 * np.log2(1 + counts)).astype(np.uint8).tobytes()
    shared = docs.sparkSession.sparkContext.broadcast(ranks)

    def prepare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rank_of = np.frombuffer(shared.value, np.uint8)
        one = np.uint64(1)
        low = np.uint64((1 << _HASH_BITS) - 1)
        for batch, data, offsets in text_steps(batches):
            words, line, first = split_rows(data, offsets)
            n_lines = int(first[-1])
            rank = rank_of[(words >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)].astype(np.uint64)
            short = words >> np.uint64(64 - _HASH_BITS)
            doc_of = np.repeat(np.arange(batch.num_rows), np.diff(first))
            line_no = np.arange(n_lines) - first[doc_of]
            for at in range(0, n_lines, _LINES):
                to = min(n_lines, at + _LINES)
                a, b = np.searchsorted(line, [at, to])
                packed = ((line[a:b] - at).astype(np.uint64) << np.uint64(_HASH_BITS + _RANK_BITS)) | (rank[a:b] << np.uint64(_HASH_BITS)) | short[a:b]
                packed.sort()
                if len(packed):
                    packed = packed[np.append(True, packed[1:] != packed[:-1])]
                of = (packed >> np.uint64(_HASH_BITS + _RANK_BITS)).astype(np.int64)
                word = packed & low
                n = np.bincount(of, minlength=to - at)
                starts = np.concatenate([[0], np.cumsum(n)])
                kept = n >= least_words
                # a line of so few words is similar only to its own word set: its key settles it, and it is not indexed
                indexed = kept & (n * (share.denominator - share.numerator) >= share.numerator)
                filled = np.flatnonzero(n)
                key = np.zeros(to - at, np.uint64)
                wide = np.zeros((to - at, 4), np.uint64)
                if len(filled):
                    # the least and greatest whole hash tell lines of one or two words apart by all 64 bits
                    own = np.searchsorted(line[a:b] - at, filled)
                    ends = mix(mix(np.minimum.reduceat(words[a:b], own)) + np.maximum.reduceat(words[a:b], own))
                    key[filled] = mix(np.add.reduceat(mix(word + one), starts[filled]) + n[filled].astype(np.uint64) + ends)
                    slot, bit = (word >> np.uint64(6)) & np.uint64(3), one << (word & np.uint64(63))
                    for s in range(4):
                        wide[filled, s] = np.bitwise_or.reduceat(np.where(slot == s, bit, np.uint64(0)), starts[filled])
                place = np.arange(len(of)) - starts[of]
                p = np.where(indexed, prefix_size(n, share), 0)
                chosen = place < p[of]
                prefix = (word[chosen] >> np.uint64(_HASH_BITS - 32)).astype(np.uint32).view(np.int32)
                narrow = np.bitwise_or.reduce(wide, axis=1).view("V8")
                bits = [(w.tobytes() if m > 64 else v.tobytes()) if k else None for w, v, m, k in zip(wide, narrow, n.tolist(), indexed.tolist())]
                yield pa.RecordBatch.from_pydict({
                    "doc_id": batch.column("doc_id").take(pa.array(doc_of[at:to])),
                    "text_hash": batch.column("text_hash").take(pa.array(doc_of[at:to])),
                    "line_no": pa.array(line_no[at:to], pa.int32()),
                    "key": pa.array(key.view(np.int64), mask=~kept),
                    "n": pa.array(n, pa.int32()),
                    "bits": pa.array(bits, pa.binary()),
                    "prefix": pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(p)]).astype(np.int32)), pa.array(prefix)),
                })

    return docs.select("doc_id", "text_hash", "text").mapInArrow(prepare, "doc_id long, text_hash long, line_no int, key long, n int, bits binary, prefix array<int>")


def spanning(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of each node to the least of its component under the links (u, v): as few as connect the same nodes."""
    nodes, place = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = place[: len(u)], place[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    moved = label != np.arange(len(nodes))
    return nodes[label[moved]], nodes[moved]


def spread(classes: DataFrame) -> DataFrame:
    """Index entries (word, n, place, key, bits) of all lines' prefixes. Those of a frequent word are dealt to blocks: an entry has a row
    for each block that its own one meets, and a hash of word and blocks stands for the word."""
    entries = classes.select(F.posexplode("prefix").alias("place", "word"), "n", "key", "bits")
    sampled = classes.where(F.pmod("key", F.lit(EVERY)) == 0).select(F.explode("prefix").alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("m"))
    frequent = sampled.where(F.col("m") * EVERY > PAIRWISE).select("word", F.ceil(F.col("m") * EVERY / PAIRWISE).cast("int").alias("blocks"))
    frequent = materialise(frequent, "line-frequent")
    if frequent.isEmpty():
        return entries
    own = F.pmod(F.xxhash64("key"), F.col("blocks")).cast("int")
    meets = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.hash("word", F.least(F.col("own"), o), F.greatest(F.col("own"), o)))
    split = entries.join(frequent, "word").withColumn("own", own).select("place", F.explode(meets).alias("word"), "n", "key", "bits")
    return entries.join(frequent, "word", "left_anti").select(*split.columns).unionByName(split)


def candidate_links(entries: DataFrame, share: Fraction) -> DataFrame:
    """Rows (u, v) that connect all lines that share an index word and pass the filters; entries: word, n, place, key, bits."""
    p, q = share.numerator, share.denominator

    def passes(n, place, wide, narrow, i, j) -> np.ndarray:
        small, large = np.minimum(n[i], n[j]), np.maximum(n[i], n[j])
        # a Jaccard similarity of p/q needs this many words in common
        need = -(-(small + large) * p // (p + q))
        ok = (large * p <= small * q) & (1 + np.minimum(n[i] - place[i], n[j] - place[j]) - 1 >= need)
        i, j, need, total = i[ok], j[ok], need[ok], (small + large)[ok]
        long = (n[i] > 64) & (n[j] > 64)
        differ = np.bitwise_count(narrow[i] ^ narrow[j]).astype(np.int64)
        if long.any():
            differ[long] = np.bitwise_count(wide[i[long]] ^ wide[j[long]]).sum(axis=1)
        fine = differ <= total - 2 * need
        out = np.zeros(len(ok), bool)
        out[np.flatnonzero(ok)[fine]] = True
        return out

    def groups(word: np.ndarray, n: np.ndarray, place: np.ndarray, key: np.ndarray, wide: np.ndarray, narrow: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        args = (n, place, wide, narrow)
        new = np.append(True, word[1:] != word[:-1])
        start = np.flatnonzero(new)
        size = np.diff(np.append(start, len(word)))
        first = np.repeat(start, size)
        index = np.arange(len(word))
        us, vs = [], []
        # the hub of a group is its least key: variants of one line share many groups, and so mostly one hub
        group = np.repeat(np.arange(len(start)), size)
        least = np.minimum.reduceat(key, start)
        at_hub = np.flatnonzero(key == least[group])
        hub = at_hub[np.searchsorted(group[at_hub], np.arange(len(start)))][group]
        i = index[index != hub]
        near = np.zeros(len(word), bool)
        ok = passes(*args, hub[i], i)
        us.append(hub[i[ok]])
        vs.append(i[ok])
        near[i[ok]] = True
        near[hub] = True
        last = first + np.repeat(size, size)
        i, shift = index, 1
        while len(i):
            i = i[(i + shift < last[i])]
            # sorted by length: once the other line is too long, all later ones are
            i = i[n[np.minimum(i + shift, len(n) - 1)] * p <= n[i] * q] if len(i) else i
            j = i + shift
            open_pair = ~(near[i] & near[j])
            a, b = i[open_pair], j[open_pair]
            ok = passes(*args, a, b)
            us.append(a[ok])
            vs.append(b[ok])
            shift += 1
        return spanning(key[np.concatenate(us)], key[np.concatenate(vs)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def arrays(batch: pa.RecordBatch):
            at, place, key = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            word, n = at >> 32, at & 0xFFFFFFFF
            bits = batch.column(3).cast(pa.large_binary())
            offsets = np.frombuffer(bits.buffers()[1], np.int64, len(bits) + 1, bits.offset * 8)
            data = np.frombuffer(bits.buffers()[2], np.uint8)[offsets[0] : offsets[-1]]
            cells = np.diff(offsets) // 8
            eights = data.view(np.uint64) if len(data) % 8 == 0 and data.ctypes.data % 8 == 0 else np.frombuffer(data.tobytes(), np.uint64)
            cell = (offsets[:-1] - offsets[0]) // 8
            wide = np.zeros((len(n), 4), np.uint64)
            narrow = eights[cell].copy()
            full = np.flatnonzero(cells == 4)
            wide[full] = eights[cell[full][:, None] + np.arange(4)]
            narrow[full] = np.bitwise_or.reduce(wide[full], axis=1)
            return word, n.astype(np.int64), place.astype(np.int64), key, wide, narrow

        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            now = arrays(batch)
            if held is not None:
                now = tuple(np.concatenate(x) for x in zip(held, now))
            cut = int(np.searchsorted(now[0], now[0][-1]))
            held = tuple(x[cut:] for x in now)
            if cut:
                u, v = groups(*(x[:cut] for x in now))
                yield pa.RecordBatch.from_pydict({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})
        if held is not None:
            u, v = groups(*held)
            yield pa.RecordBatch.from_pydict({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})

    # word and length in one long: a single such key is sorted by radix
    at = F.shiftleft(F.col("word").cast("long"), 32).bitwiseOR(F.col("n").cast("long"))
    dealt = entries.select(at.alias("at"), "place", "key", "bits").repartition(F.shiftright("at", 32)).sortWithinPartitions("at")
    return dealt.mapInArrow(run, "u long, v long")


def line_sets(wanted: DataFrame) -> DataFrame:
    """The word sets of wanted lines. wanted: doc_id, text_hash, text, lines (an array of line_no, node and tasks)."""

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, data, offsets in text_steps(batches):
            words, line, first = split_rows(data, offsets)
            asked = batch.column("lines")
            starts = asked.offsets.to_numpy()
            row = np.repeat(np.arange(batch.num_rows), np.diff(starts))
            inner = asked.flatten()
            number = inner.field("line_no").to_numpy().astype(np.int64)
            at = first[row] + number
            a, b = np.searchsorted(line, at), np.searchsorted(line, at + 1)
            own = [np.unique(words[x:y]) for x, y in zip(a.tolist(), b.tolist())]
            bounds = np.concatenate([[0], np.cumsum([len(o) for o in own])]).astype(np.int32)
            values = np.concatenate(own).view(np.int64) if own else np.zeros(0, np.int64)
            place = pa.StructArray.from_arrays([batch.column(0).take(pa.array(row)), batch.column(1).take(pa.array(row)), pa.array(number)], ["doc_id", "text_hash", "line_no"])
            yield pa.RecordBatch.from_pydict({"node": inner.field("node"), "tasks": inner.field("tasks"), "place": place, "elements": pa.ListArray.from_arrays(pa.array(bounds), pa.array(values))})

    task = wanted.schema["lines"].dataType.elementType["tasks"].dataType
    place = T.StructType().add("doc_id", T.LongType()).add("text_hash", T.LongType()).add("line_no", T.LongType())
    schema = T.StructType().add("node", T.LongType()).add("tasks", task).add("place", place).add("elements", T.ArrayType(T.LongType()))
    return wanted.select("doc_id", "text_hash", "text", "lines").mapInArrow(gather, schema)


def _with_hash(docs: DataFrame) -> DataFrame:
    """doc_id, text_hash, text. A null doc_id is the least of all."""
    text = F.coalesce(docs["text"].cast("string"), F.lit(""))
    return docs.select(F.coalesce(docs["doc_id"].cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text"))


def _judged(docs: DataFrame, threshold: float, least_words: int) -> DataFrame:
    """doc_id, text_hash, n_lines, n_rows, removed for each document; documents are told apart by doc_id and text."""
    share = Fraction(threshold).limit_denominator(10_000)
    docs = _with_hash(docs)
    lines = materialise(line_table(docs, count_words(docs), share, least_words), "lines")
    place = F.struct("doc_id", "text_hash", F.col("line_no").cast("long").alias("line_no"))
    classes = lines.where("key is not null").groupBy("key").agg(F.min(place).alias("first"), F.count(F.lit(1)).alias("times"), F.first("n").alias("n"), F.first("bits").alias("bits"), F.first("prefix").alias("prefix"))
    classes = materialise(classes, "line-classes")
    members = connected_components(candidate_links(spread(classes), share), "line-candidates").join(classes.select(F.col("key").alias("node"), "first", "n"), "node")
    tasks = sets.with_tasks(members, "n")
    wanted = tasks.groupBy("first.doc_id", "first.text_hash").agg(F.collect_list(F.struct("first.line_no", "node", "tasks")).alias("lines"))
    found = materialise(sets.verify(sets.explode_tasks(line_sets(docs.join(wanted, ["doc_id", "text_hash"]))), threshold), "line-links")
    similar = found.where("v is null and n_earlier > 0").select(F.col("u").alias("key")).distinct().withColumn("similar", F.lit(True))
    # a key that has one line which stays settles nothing, so only the others are looked up
    verdicts = classes.select("key", "first", "times").join(similar, "key", "left").where("times > 1 or similar").withColumn("similar", F.coalesce("similar", F.lit(False)))
    verdicts = materialise(verdicts, "line-verdicts")
    total = classes.agg(F.sum("times")).first()[0] or 0
    rows = lines.select("doc_id", "text_hash", "line_no", "key", place.alias("place"))
    goes = F.col("similar") | (F.col("place") != F.col("first"))
    heavy = F.col("times") * HEAVY > total
    met = rows.join(F.broadcast(verdicts.where(heavy).select("key", "first", "similar")), "key", "left")
    rest = rows.join(verdicts.where(~heavy), "key").where(goes)
    marks = met.select("doc_id", "text_hash", "line_no", F.coalesce(goes, F.lit(False)).alias("goes")).unionByName(rest.select("doc_id", "text_hash", "line_no", F.lit(True).alias("goes")))
    removed = F.array_sort(F.collect_set(F.when(F.col("goes"), F.col("line_no")))).alias("removed")
    return marks.groupBy("doc_id", "text_hash").agg((F.max("line_no") + 1).cast("long").alias("n_lines"), removed)


def repeated_lines(docs: DataFrame, threshold: float = 0.8, least_words: int = 1) -> DataFrame:
    """doc_id, n_lines, removed (sorted line numbers from 0) for each document.

    A line goes if a line of an earlier place, by doc_id, hash of the text and
    line number, has a Jaccard similarity of at least the threshold; whether that
    one stays does not matter, so the result is the same in any order of work.
    Lines of fewer than least_words distinct words always stay; with 1 only lines
    without words do. A null text is one empty line. Documents are told apart by
    doc_id and text: different texts of one doc_id have a row each, and rows that
    repeat both have one row and no line against each other. A null doc_id comes
    before all others. An empty table gives no rows. Other columns, whatever their
    names, are not read.
    """
    found = _judged(docs, threshold, least_words)
    return found.select(F.nullif("doc_id", F.lit(_NO_ID)).alias("doc_id"), "n_lines", "removed")


def without_repeated_lines(docs: DataFrame, threshold: float = 0.8, least_words: int = 1) -> DataFrame:
    """docs with repeated lines taken out of text and n_chars to match; other columns, whatever their names, are as they were.

    Documents that lose all their words go, those without any stay as they are.
    Of rows that repeat doc_id and text one stays: the lines of the others have
    all been there before.
    """
    found = _judged(docs, threshold, least_words).where(F.size("removed") > 0).select(F.col("doc_id").alias("of_id"), F.col("text_hash").alias("of_text"), "removed")
    hashed = _with_hash(docs)
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.coalesce(docs["doc_id"].cast("long"), F.lit(_NO_ID)).alias("doc_id"), F.coalesce(docs["text"].cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("text_hash", F.xxhash64("text"))
    again = hashed.groupBy("doc_id", "text_hash").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("doc_id").alias("of_id"), F.col("text_hash").alias("of_text"), F.lit(True).alias("again"))
    verdicts = materialise(found.join(again, ["of_id", "of_text"], "full"), "line-removed")
    met = rows.join(verdicts, (F.col("doc_id") == F.col("of_id")) & (F.col("text_hash") == F.col("of_text")), "left").drop("of_id", "of_text")
    worded = r"[^ \t\n\r\x0B\f]"
    several = F.coalesce(F.col("again"), F.lit(False)) & F.col("text").rlike(worded)
    met = met.where(~several).unionByName(met.where(several).dropDuplicates(["doc_id", "text_hash"]))
    pieces = F.split("text", "\n", -1)
    kept = F.array_except(F.sequence(F.lit(0), F.size(pieces) - 1), "removed")
    shorter = F.array_join(F.transform(kept, lambda i: F.get(pieces, i)), "\n")
    met = met.withColumn("shorter", F.when(F.col("removed").isNotNull(), shorter)).where(F.col("shorter").isNull() | F.col("shorter").rlike(worded))
    changed = {"text": F.col("shorter"), "n_chars": F.length("shorter").cast("long")}
    return met.select(*[F.coalesce(changed[c], F.col("row")[c]).alias(c) if c in changed else F.col("row")[c].alias(c) for c in docs.columns])
