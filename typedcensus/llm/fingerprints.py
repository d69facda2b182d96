"""Document fingerprints: one-permutation MinHash with optimal densification and packed low-order bits.

DataFrame functions only. Each word shingle is hashed once; the hash's top bits
name its bin and the least hash of a bin is the bin's value. An empty bin takes
the value of another bin, which it finds by probing bins in an order of its own
that is the same for every document. Of each value only the low-order bits are
kept, and the share of equal bins is corrected for chance agreement.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import partitions, text_table

#: Probes by each empty bin's own sequence; the few bins left after them take the next full bin in their own order of all bins.
ROUNDS = 12


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[ \t\n\r\x0B\f]+"), lambda w: w != "")


def shingle_hashes(words: Column, k: int = 5) -> Column:
    """A 64-bit hash of each run of k words; a shorter text is one shingle, a text without words has none."""
    n = F.size(words)
    columns = [words] + [F.slice(words, F.lit(j + 1), F.greatest(n - j, F.lit(0))) for j in range(1, k)]
    whole = F.slice(F.arrays_zip(*columns), F.lit(1), F.greatest(n - (k - 1), F.lit(1)))
    return F.when(n == 0, F.array().cast("array<bigint>")).otherwise(F.transform(whole, lambda s: F.xxhash64(s)))


def _let(value: Column, body) -> Column:
    """body(value) with value computed once: the lambda of a transform over a one-element array binds it."""
    return F.get(F.transform(F.array(value), body), 0)


def _shift(bins: int) -> int:
    return 64 - (bins - 1).bit_length()


def bin_minima(hashes: Column, bins: int = 256) -> Column:
    """The least hash of each bin, in bin order. An empty bin has the bin's greatest hash, whose value bits are all ones.

    These greatest hashes join the others, all are sorted, and the first of each
    bin is kept: no lookup, no array updates. The top bits name the bin.
    """
    shift = _shift(bins)
    greatest = [((b - bins // 2) << shift) | ((1 << shift) - 1) for b in range(bins)]

    def firsts(ordered: Column) -> Column:
        pairs = F.arrays_zip(ordered.alias("h"), F.concat(F.array(F.bitwise_not(F.get(ordered, 0))), F.slice(ordered, F.lit(1), F.size(ordered) - 1)).alias("before"))
        return F.transform(F.filter(pairs, lambda p: F.shiftrightunsigned(p["h"].bitwiseXOR(p["before"]), shift) != 0), lambda p: p["h"])

    return _let(F.sort_array(F.concat(hashes, F.lit(greatest).cast("array<bigint>"))), firsts)


def densify(minima: Column, bins: int = 256) -> Column:
    """Each bin's value, in bin order, with the empty ones filled by optimal densification.

    Bin and attempt are hashed to the bin that is probed; a probe that meets a
    full bin settles the empty one. What ROUNDS attempts leave open takes the
    full bin that is least in the open bin's own random order of all bins. At
    least one bin must be full.
    """
    mask = (1 << _shift(bins)) - 1
    ones = F.lit(mask).cast("bigint")

    def empty(h: Column) -> Column:
        return h.bitwiseAND(ones) == ones

    def moved(h: Column, v: Column) -> Column:
        return (h - ones).bitwiseOR(v.bitwiseAND(ones))

    def fill(given: Column, pending: Column) -> Column:
        def attempt(acc: Column, n: Column) -> Column:
            tried = F.transform(acc.open, lambda h: F.struct(h.alias("h"), F.get(given, F.pmod(F.xxhash64(h, n), F.lit(bins)).cast("int")).alias("v")))
            return _let(tried, lambda t: F.struct(F.transform(F.filter(t, lambda p: empty(p.v)), lambda p: p.h).alias("open"), F.concat(acc.done, F.transform(F.filter(t, lambda p: ~empty(p.v)), lambda p: moved(p.h, p.v))).alias("done")))

        probed = F.aggregate(F.sequence(F.lit(1), F.lit(ROUNDS)), F.struct(pending.alias("open"), F.array().cast("array<bigint>").alias("done")), lambda acc, n: F.when(F.size(acc.open) == 0, acc).otherwise(attempt(acc, n)))

        def finish(got: Column, full: Column) -> Column:
            rest = F.transform(got.open, lambda h: moved(h, F.array_min(F.transform(full, lambda v: F.struct(F.xxhash64(h, F.lit(0), v.bitwiseOR(ones)).alias("rank"), v.alias("v")))).v))
            return F.sort_array(F.concat(full, got.done, rest))

        return _let(probed, lambda got: _let(F.filter(given, lambda h: ~empty(h)), lambda full: finish(got, full)))

    return _let(minima, lambda given: _let(F.filter(given, empty), lambda pending: F.when(F.size(pending) == 0, given).otherwise(fill(given, pending))))


def signature(text: Column, bins: int = 256, bits: int = 8, k: int = 5) -> Column:
    """The low-order bits of each bin as an array<smallint>; null for a text without words."""
    low = F.lit((1 << bits) - 1).cast("bigint")
    kept = _let(words_of(text), lambda w: F.when(F.size(w) > 0, densify(bin_minima(shingle_hashes(w, k), bins), bins)))
    return F.transform(kept, lambda v: v.bitwiseAND(low).cast("smallint"))


def packed(sig: Column, bits: int = 8) -> Column:
    """A signature as hex: its bits in bin order, four to a digit; the empty string for a text without words."""
    digits = bits // 4
    return F.coalesce(F.array_join(F.transform(sig, lambda v: F.lpad(F.hex(v.cast("long")), digits, "0")), ""), F.lit(""))


def likeness(a: Column, b: Column, bits: int = 8) -> Column:
    """The Jaccard estimate of two signatures: bins that agree by chance, one in 2**bits, are taken off. Two empty texts are alike."""
    chance = 2.0**-bits
    agreed = F.aggregate(F.zip_with(a, b, lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda n, x: n + x) / F.size(a)
    estimate = F.greatest(F.lit(0.0), (agreed - F.lit(chance)) / F.lit(1 - chance))
    return F.when(a.isNull() & b.isNull(), 1.0).when(a.isNull() | b.isNull(), 0.0).otherwise(estimate)


def fingerprints(docs: DataFrame, bins: int = 256, bits: int = 8, k: int = 5) -> DataFrame:
    """doc_id, text, signature and fingerprint of every row; narrow, one pass."""
    with_sig = text_table(docs).withColumn("text", F.coalesce("text", F.lit(""))).withColumn("signature", signature(F.col("text"), bins, bits, k))
    return with_sig.withColumn("fingerprint", packed(F.col("signature"), bits))


def _bounds_below(bounds: list[int], key: Column) -> Column:
    """How many of the sorted bounds are below the key, by one look at every n-th bound and one between two of these, n their root."""
    n = int(len(bounds) ** 0.5) + 1
    coarse, whole = F.lit(bounds[n - 1 :: n] or bounds[-1:]).cast("array<bigint>"), F.lit(bounds).cast("array<bigint>")
    skipped = F.size(F.filter(coarse, lambda b: b < key)) * n if len(bounds) >= n else F.lit(0)
    return skipped + F.size(F.filter(F.slice(whole, skipped + 1, F.lit(n)), lambda b: b < key))


def with_next(docs: DataFrame, columns: list[str], prepare, per_partition: int = 4) -> DataFrame:
    """Each row with its successor's columns, by descending doc_id; the last row is followed by the first.

    Rows are dealt to ranges of doc_id by approximate quantiles (a bounded list),
    and each range also gets a copy of the row that follows its last one, so no
    range needs another and no task sees all rows. prepare adds columns before
    the only shuffle. Ties go by text; null doc_ids come last.
    """
    spark = docs.sparkSession
    key = F.coalesce("doc_id", F.lit(-(1 << 63)))
    ranges = max(2, per_partition * partitions(spark))
    bounds = docs.select(F.percentile_approx(key, [i / ranges for i in range(1, ranges)], 10_000)).first()[0]
    bounds = sorted(set(bounds or []))
    dealt = docs.withColumn("key", key).withColumn("part", _bounds_below(bounds, F.col("key")) if bounds else F.lit(0))
    # a range's first row has its greatest key and, of these, the least hash: one aggregation of numbers, texts stay where they are
    first = F.max(F.struct("key", F.bitwise_not(F.xxhash64("text")).alias("turned"))).alias("first")
    tops = {r["part"]: (r["first"]["key"], ~r["first"]["turned"]) for r in dealt.groupBy("part").agg(first).collect()}
    parts = sorted(tops)
    if not parts:
        dealt = dealt.withColumn("ghost", F.lit(False))
    else:
        follower = [(tops[p][0], tops[p][1], parts[(i + 1) % len(parts)]) for i, p in enumerate(parts)]
        lookup = F.broadcast(spark.createDataFrame(follower, "key long, text_hash long, goes_to int"))
        ghosts = dealt.join(lookup, (dealt.key == lookup.key) & (F.xxhash64(dealt.text) == lookup.text_hash)).select(dealt.doc_id, dealt.text, dealt.key, lookup.goes_to.alias("part"), F.lit(True).alias("ghost"))
        ghosts = ghosts.dropDuplicates(["part"])
        dealt = dealt.withColumn("ghost", F.lit(False)).unionByName(ghosts)
    order = Window.partitionBy("part").orderBy("ghost", F.col("key").desc(), F.xxhash64("text"), "text")
    ready = prepare(dealt)
    following = F.lead(F.struct(*columns)).over(order)
    return ready.withColumn("following", following).where(~F.col("ghost")).drop("ghost", "key", "part")


def edited_fingerprints(docs: DataFrame, bins: int = 256, bits: int = 8, k: int = 5) -> DataFrame:
    """Fingerprints of every text and of its edited text, whose last third is taken from the next document.

    Null texts are empty; a text without words has an empty fingerprint, alike
    only to others of its kind. A table of one row follows itself. Repeated rows
    are kept, ordered by text. Other columns are not read.
    """

    def prepare(rows: DataFrame) -> DataFrame:
        return rows.withColumn("signature", signature(F.col("text"), bins, bits, k))

    rows = with_next(text_table(docs).withColumn("text", F.coalesce("text", F.lit(""))), ["text", "signature"], prepare)
    third = F.floor(F.length("text") / 3).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.length("text") - third), F.substring(F.coalesce("following.text", F.lit("")), F.lit(1), third))
    rows = rows.withColumn("edited", edited).withColumn("edited_signature", signature(F.col("edited"), bins, bits, k))
    return rows.select(
        "doc_id",
        F.length("text").cast("long").alias("n_chars"),
        F.sha2(F.col("edited"), 256).alias("edited_sha256"),
        packed(F.col("signature"), bits).alias("fingerprint"),
        packed(F.col("edited_signature"), bits).alias("edited_fingerprint"),
        likeness(F.col("signature"), F.col("edited_signature"), bits).alias("near_edited"),
        likeness(F.col("signature"), F.col("following.signature"), bits).alias("near_next"),
    )
