"""Secret scans: known forms, and sliding-window Shannon entropy per character class over candidate strings.

DataFrame functions only, and no shuffle. Places are code points, ends exclusive.
A candidate is a maximal run of its class's characters. While a window slides
over it, the counts of the entering and the leaving character change by one and
the sum of c*log2(c) follows; windows over the threshold join to spans unless an
allow-list pattern matches the candidate.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_table
from .fingerprints import _let

#: The known forms, in their order. Name, pattern, a cheaper pattern that every match contains, group whose length counts, least length.
FORMS = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", r"(?i)passw|secret|token|api_?key", 2, 12),
    ("access", r"AKIA[A-Z0-9]{14,}", r"AKIA", 0, 18),
    ("hex", r"[0-9a-f]{16,}", r"[0-9a-f]{16}", 0, 16),
)
# The last two state the least length in the pattern: a shorter maximal run has no longer match within it, so
# the spans are those of the open pattern with short matches dropped. A failing assignment may hide a later one, so it can't.


@dataclass(frozen=True)
class CharacterClass:
    name: str
    characters: str
    pattern: str
    window: int
    bits: float
    fold: bool = False


#: Random strings of these windows have about 3.5 and 4.3 bits; words and their compounds stay well below.
CLASSES = (
    CharacterClass("entropy_hex", "0123456789abcdef", "0-9A-Fa-f", 20, 3.0, fold=True),
    CharacterClass("entropy_base64", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-", "A-Za-z0-9+/_=-", 24, 4.0),
)
#: Candidates that are no secrets: UUIDs, letters only, digits only, ascending alphabets, paths of words, and stated examples.
ALLOW = (
    r"^[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}$",
    r"^[A-Za-z=_/+-]*$",
    r"^[0-9=_/+-]*$",
    r"(?i:abcdefghij|0123456789)",
    r"(?i:example|placeholder|xxxxxx)",
)


def matches(text: Column, pattern: str) -> Column:
    """array<struct<start, found>> of the leftmost non-overlapping matches: what lies between them gives the places."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)

    # arrays grow by copying, so places are summed up within blocks of matches, from the sums of the blocks before
    def upto(pairs: Column, at: Column) -> Column:
        empty = F.array().cast("array<struct<start:int,found:string>>")
        return F.aggregate(pairs, F.struct(at.alias("at"), empty.alias("out")), lambda a, p: F.struct((a.at + p.gap + F.length(p.found)).alias("at"), F.concat(a.out, F.array(F.struct((a.at + p.gap).alias("start"), p.found.alias("found")))).alias("out")), lambda a: a.out)

    def blocks_before(blocks: Column) -> Column:
        sums = F.transform(blocks, lambda b: F.aggregate(b, F.lit(0), lambda n, p: n + p.gap + F.length(p.found)))
        return F.aggregate(sums, F.array(F.lit(0)), lambda a, n: F.concat(a, F.array(F.element_at(a, -1) + n)))

    def place(all_found: Column) -> Column:
        pairs = F.zip_with(all_found, F.slice(between, F.lit(1), F.size(all_found)), lambda m, gap: F.struct(F.length(gap).alias("gap"), m.alias("found")))
        cut = _let(pairs, lambda all_pairs: F.transform(F.sequence(F.lit(1), F.size(all_found), F.lit(BLOCK)), lambda i: F.slice(all_pairs, i, F.lit(BLOCK))))
        placed = _let(cut, lambda blocks: F.flatten(F.zip_with(blocks, F.slice(blocks_before(blocks), F.lit(1), F.size(blocks)), upto)))
        return F.when(F.size(all_found) > 0, placed).otherwise(F.array().cast("array<struct<start:int,found:string>>"))

    return _let(found, place)


#: Matches that are placed in one go.
BLOCK = 256
_NONE = "array<struct<start:int,kind:int,end:int>>"


def form_spans(text: Column) -> Column:
    """array<struct<start, kind, end>> of the known forms, kind by its place in FORMS; failing matches are dropped, and use up their text."""
    def of(kind: int, pattern: str, hint: str, group: int, least: int) -> Column:
        kept = F.filter(matches(text, pattern), lambda m: F.length(F.regexp_extract(m.found, pattern, group)) >= least)
        spans = F.transform(kept, lambda m: F.struct(m.start.alias("start"), F.lit(kind).alias("kind"), (m.start + F.length(m.found)).alias("end")))
        hinted = F.contains(text, F.lit(hint)) if hint.isalnum() else text.rlike(hint)
        return F.when(hinted, spans).otherwise(F.array().cast(_NONE))

    return F.concat(*[of(kind, *form[1:]) for kind, form in enumerate(FORMS)])


def windows_over(candidate: Column, c: CharacterClass) -> Column:
    """array<struct<from, to>>: stretches of the candidate all of whose windows are over the threshold, joined where they overlap or touch."""
    w = c.window
    weight = F.lit([0.0] + [n * math.log2(n) for n in range(1, w + 2)])
    # a window has log2(w) - sum / w bits
    most = w * (math.log2(w) - c.bits) + 1e-9
    letters = F.split(F.lower(candidate) if c.fold else candidate, "")
    codes = F.transform(letters, lambda x: F.instr(F.lit(c.characters), x) - 1)
    spans = "array<struct<from:int,to:int>>"

    def slide(code: Column) -> Column:
        def step(a: Column, i: Column) -> Column:
            enters, leaves = F.get(code, i), F.coalesce(F.when(i >= w, F.get(code, i - w)), F.lit(-1))
            came = F.get(a.counts, enters)
            went = F.when(leaves >= 0, F.get(a.counts, leaves) + F.when(leaves == enters, 1).otherwise(0))
            total = a.total + F.get(weight, came + 1) - F.get(weight, came) + F.when(went.isNotNull(), F.get(weight, went - 1) - F.get(weight, went)).otherwise(0.0)
            counts = F.transform(a.counts, lambda n, k: n + F.when(k == enters, 1).otherwise(0) - F.when(k == leaves, 1).otherwise(0))

            # the last span is held apart while it grows, so that the others are copied only when it ends
            def close(t: Column) -> Column:
                high = (i >= w - 1) & (t <= most)
                begin = i - (w - 1)
                joins, ends = high & (a.to >= begin), high & (a.to < begin)
                out = F.when(ends & (a.to > 0), F.concat(a.out, F.array(F.struct(a["from"].alias("from"), a.to.alias("to"))))).otherwise(a.out)
                return F.struct(counts.alias("counts"), t.alias("total"), out.alias("out"), F.when(ends, begin).otherwise(a["from"]).alias("from"), F.when(joins | ends, i + 1).otherwise(a.to).alias("to"))

            return _let(total, close)

        start = F.struct(F.lit([0] * len(c.characters)).cast("array<int>").alias("counts"), F.lit(0.0).alias("total"), F.array().cast(spans).alias("out"), F.lit(0).alias("from"), F.lit(0).alias("to"))
        last = lambda a: F.when(a.to > 0, F.concat(a.out, F.array(F.struct(a["from"].alias("from"), a.to.alias("to"))))).otherwise(a.out)
        return F.aggregate(F.sequence(F.lit(0), F.size(code) - 1), start, step, last)

    return _let(codes, slide)


def entropy_spans(text: Column, classes: tuple[CharacterClass, ...] = CLASSES, allow: tuple[str, ...] = ALLOW) -> Column:
    def of(kind: int, c: CharacterClass) -> Column:
        pattern = f"[{c.pattern}]{{{c.window},}}"
        kept = F.filter(matches(text, pattern), lambda m: ~m.found.rlike("|".join(allow)))
        spans = F.transform(kept, lambda m: F.transform(windows_over(m.found, c), lambda s: F.struct((m.start + s["from"]).alias("start"), F.lit(kind).alias("kind"), (m.start + s["to"]).alias("end"))))
        return F.when(text.rlike(f"[{c.pattern}]{{{c.window}}}"), F.flatten(spans)).otherwise(F.array().cast(_NONE))

    return F.concat(*[of(kind, c) for kind, c in enumerate(classes, len(FORMS))])


def span_text(spans: Column, names: list[str]) -> Column:
    """kind:start:end by start, then kind, joined by commas."""
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", F.get(F.lit(names), s.kind), s.start.cast("string"), s.end.cast("string"))), ",")


def find_secrets(docs: DataFrame) -> DataFrame:
    """doc_id, text, base and added: the spans of known forms, and those that entropy adds.

    A null text is empty and has no spans; repeated rows are scanned each for
    itself; an empty table gives no rows. Other columns are not read.
    """
    rows = text_table(docs).withColumn("text", F.coalesce("text", F.lit("")))
    return rows.withColumn("base", form_spans(F.col("text"))).withColumn("added", entropy_spans(F.col("text")))


def _of_kind(k: int):
    return lambda s: s.kind == k


def secrets_digest(docs: DataFrame) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, a row for each document row.

    Null and empty texts have no spans, so zeros and the hash of an empty string;
    repeated rows have a row each, a null doc_id stays null, an empty table gives
    no rows, and other columns, whatever their names, are not read.
    """
    names = [f[0] for f in FORMS] + [c.name for c in CLASSES]
    rows = find_secrets(docs)
    counts = [F.size(F.filter("base", _of_kind(k))).cast("long").alias(f"n_{f[0]}") for k, f in enumerate(FORMS)]
    return rows.select("doc_id", *counts, F.sha2(span_text(F.col("base"), names), 256).alias("base_sha256"), span_text(F.concat("base", "added"), names).alias("spans"))
