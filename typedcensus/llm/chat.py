"""Chat formatting: collapse of cumulative snapshots, then rendering.

DataFrame functions only. A chat is often logged anew after each turn, so a log
holds conversations that are prefixes of longer ones. Every turn gets a hash of
all turns up to it; the hash is a sum by exclusive or of two 64-bit hashes of
(turn number, role, text), so it rolls along in blocks of turns and no
conversation has to be in one task. A conversation whose last hash is the hash
of a proper prefix of another one is dropped by an anti-join; of equal ones the
least conv_id stays. Two lanes of 64 bits keep chance agreement negligible.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

#: Turns that roll in one window; longer conversations are put together from blocks.
BLOCK = 256


def turn_rows(conversations: DataFrame) -> DataFrame:
    """Rows as they count: a null turn is turn 0, null role and text are empty, equal rows of a turn count once."""
    c = conversations
    return c.select(
        c.conv_id.cast("long").alias("conv_id"),
        F.coalesce(c.turn.cast("long"), F.lit(0).cast("long")).alias("turn"),
        F.coalesce(c.role, F.lit("")).alias("role"),
        F.coalesce(c.text, F.lit("")).alias("text"),
    )


def _lanes(*columns: str) -> list[Column]:
    return [F.xxhash64(F.lit(seed), *columns).alias(lane) for seed, lane in ((17, "a"), (71, "b"))]


def prefix_states(turns: DataFrame) -> DataFrame:
    """conv_id, turn, a, b: the rolling hash of all rows of a conversation up to this turn, a row for each turn."""
    hashed = turns.select("conv_id", "turn", *_lanes("turn", "role", "text")).distinct()
    at = hashed.groupBy("conv_id", "turn").agg(F.bit_xor("a").alias("a"), F.bit_xor("b").alias("b"), F.count(F.lit(1)).alias("n"))
    at = at.withColumn("block", F.floor(F.col("turn") / BLOCK).cast("long"))
    inner = Window.partitionBy("conv_id", "block").orderBy("turn").rowsBetween(Window.unboundedPreceding, 0)
    rolled = at.select("conv_id", "block", "turn", *[F.bit_xor(x).over(inner).alias(x) for x in "ab"], F.sum("n").over(inner).alias("n"))
    blocks = at.groupBy("conv_id", "block").agg(F.bit_xor("a").alias("a"), F.bit_xor("b").alias("b"), F.sum("n").alias("n"))
    before = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    ahead = blocks.select("conv_id", "block", *[F.coalesce(F.bit_xor(x).over(before), F.lit(0).cast("long")).alias(f"{x}0") for x in "ab"], F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n0"))
    both = rolled.alias("r").join(ahead.alias("p"), F.col("r.conv_id").eqNullSafe(F.col("p.conv_id")) & (F.col("r.block") == F.col("p.block")))
    return both.select("r.conv_id", "r.turn", F.col("a").bitwiseXOR(F.col("a0")).alias("a"), F.col("b").bitwiseXOR(F.col("b0")).alias("b"), (F.col("n") + F.col("n0")).alias("n"))


def maximal_conversations(conversations: DataFrame) -> DataFrame:
    """conv_id, n_turns, n_logged of the conversations that stay; n_logged counts equal logs, itself included."""
    states = prefix_states(turn_rows(conversations))
    last = states.groupBy("conv_id").agg(F.max(F.struct("turn", "a", "b", "n")).alias("end"))
    whole = last.select("conv_id", "end.turn", "end.a", "end.b", "end.n")
    distinct = whole.groupBy("a", "b").agg(F.min("conv_id").alias("conv_id"), F.max("n").alias("n_turns"), F.count(F.lit(1)).alias("n_logged"))
    proper = states.alias("s").join(whole.select("conv_id", F.col("turn").alias("end")).alias("w"), F.col("s.conv_id").eqNullSafe(F.col("w.conv_id")) & (F.col("s.turn") < F.col("w.end"))).select("s.a", "s.b").distinct()
    return distinct.join(proper, ["a", "b"], "left_anti").select("conv_id", "n_turns", "n_logged")


def render(turns: DataFrame) -> DataFrame:
    """conv_id and its turns in order, each as <|role|>, a line break, the text, a line break; ties of a turn go by role and text."""
    ordered = F.sort_array(F.collect_set(F.struct("turn", "role", "text")))
    lines = F.transform(ordered, lambda t: F.concat(F.lit("<|"), t.role, F.lit("|>\n"), t.text, F.lit("\n")))
    return turns.groupBy("conv_id").agg(F.array_join(lines, "").alias("rendered"))


def collapse_and_render(conversations: DataFrame) -> DataFrame:
    """conv_id, n_turns, n_logged, rendered: one row for each maximal conversation.

    Rows without conv_id form one conversation. Turn numbers are places: a log
    whose numbers start elsewhere or have gaps is a prefix only of one that has
    the same. An empty table gives no rows; other columns are not read. The
    texts are shuffled once, those of kept conversations only.
    """
    kept = materialise(maximal_conversations(conversations), "chat-kept")
    turns = turn_rows(conversations)
    ours = turns.alias("t").join(kept.select(F.col("conv_id").alias("kept_id")), F.col("t.conv_id").eqNullSafe(F.col("kept_id")), "left_semi")
    text = render(ours)
    return kept.alias("k").join(text.alias("x"), F.col("k.conv_id").eqNullSafe(F.col("x.conv_id"))).select("k.conv_id", "n_turns", "n_logged", "rendered")


ORACLE = """
WITH t AS (
  SELECT DISTINCT CAST(conv_id AS BIGINT) AS conv_id, coalesce(CAST(turn AS BIGINT), 0) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
), c AS (
  SELECT conv_id, list({'turn': turn, 'role': role, 'text': text} ORDER BY turn, role, text) AS turns, max(turn) AS last FROM t GROUP BY conv_id
), p AS (
  SELECT DISTINCT sha256(CAST(list_filter(turns, lambda x: x.turn <= u.cut) AS VARCHAR)) AS prefix
  FROM c, unnest(list_distinct(list_transform(turns, lambda x: x.turn))) AS u(cut) WHERE u.cut < c.last
), w AS (
  SELECT sha256(CAST(turns AS VARCHAR)) AS whole, min(conv_id) AS conv_id, len(any_value(turns)) AS n_turns, count(*) AS n_logged, any_value(turns) AS turns FROM c GROUP BY 1
)
SELECT conv_id, CAST(n_turns AS BIGINT) AS n_turns, n_logged,
       array_to_string(list_transform(turns, lambda x: '<|' || x.role || '|>' || chr(10) || x.text || chr(10)), '') AS rendered
FROM w WHERE whole NOT IN (SELECT prefix FROM p)
"""
