"""Preference formatting of chosen and rejected conversations.

The turns that both conversations share from the first on are rendered once, as the prompt; what
follows in each is a completion, with the spans of its assistant turns as a loss mask. DataFrame
functions only: a conversation's turns meet in one row, nothing larger does.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecfloat.llm._stage import placed, settled, stage

#: The frame of a rendered turn.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"
LEARNED = "assistant"


def preference_pairs(turns: DataFrame) -> DataFrame:
    """chosen, rejected: ids of conversations paired with a neighbour that opens with the same turn.

    Among the conversations of one first turn the first and second by id are a pair, the third and
    fourth, and so on; the one left over of each odd group pairs with the next left over by id, and the
    very last, if any, has a null partner. The smaller id is the chosen one. Every conversation is in
    exactly one pair; turns of a null conv_id belong to none and are left out. Places are counted within
    written ranges of opening and id, so an opening that a third of all conversations share is spread
    over many tasks, whatever its ids look like.
    """
    rows = turns.where("conv_id is not null")
    opening = F.min(F.struct(F.col("turn").isNull(), "turn", F.col("role").isNull(), "role", F.col("text").isNull(), "text"))
    first = rows.groupBy(F.col("conv_id").cast("long").alias("conv")).agg(opening.alias("o"))
    first = first.select("conv", F.xxhash64("o.role", F.coalesce("o.text", F.lit("")), F.col("o.text").isNull()).alias("key"))
    by_key = placed(first, ["key"], ["conv"], "place", "chat-openings")
    pair = F.floor((F.col("place") + 1) / 2).alias("pair")

    def paired(rows: DataFrame, *keys: str) -> DataFrame:
        return rows.groupBy(*keys, pair).agg(F.min("conv").alias("chosen"), F.max("conv").alias("last"), F.count(F.lit(1)).alias("n"))

    by_opening = stage(paired(by_key, "key"), "chat-opened")  # read twice below
    single = by_opening.where("n = 1").select(F.col("chosen").alias("conv"), F.lit(0).alias("all"))
    rest = paired(placed(single, ["all"], ["conv"], "place", "chat-left"), "all")
    both = by_opening.where("n = 2").select("chosen", "last", "n").unionByName(rest.select("chosen", "last", "n"))
    return both.select("chosen", F.when(F.col("n") == 2, F.col("last")).alias("rejected"))


def _rendered(turns: Column) -> Column:
    return F.array_join(F.transform(turns, _frame), "")


def _frame(t: Column) -> Column:
    return F.concat(F.lit(OPEN), F.coalesce(t["role"], F.lit("")), F.lit("\n"), F.coalesce(t["text"], F.lit("")), F.lit(CLOSE))


def _mask(turns: Column) -> Column:
    """start:end of the text of each assistant turn in the rendered completion, code points, comma-joined."""
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<string>").alias("spans"))

    def step(acc: Column, t: Column) -> Column:
        begin = acc["at"] + F.length(F.concat(F.lit(OPEN), F.coalesce(t["role"], F.lit("")), F.lit("\n")))
        end = begin + F.length(F.coalesce(t["text"], F.lit("")))
        span = F.concat_ws(":", begin.cast("string"), end.cast("string"))
        spans = F.when(t["role"] == LEARNED, F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"])
        return F.struct((end + len(CLOSE)).alias("at"), spans.alias("spans"))

    return F.aggregate(turns, start, step, lambda acc: F.array_join(acc["spans"], ","))


def formatted(turns: DataFrame, pairs: DataFrame) -> DataFrame:
    """turns (conv_id, turn, role, text) and pairs (chosen, rejected ids) ->
    chosen_id, rejected_id, prompt_turns, prompt, chosen, rejected, chosen_mask, rejected_mask.

    Turns are taken by number (null first), then role and text; repeated rows are repeated turns. Two
    turns are the same when role and text are, null like null; a null role or text is rendered empty. A
    null rejected id has no turns: its completion and mask are empty. A conversation without turns has none either.
    Extra columns are left out; no pairs, or no turns, give no rows or empty texts.
    """
    own = turns.where("conv_id is not null").groupBy(F.col("conv_id").cast("long").alias("conv")).agg(
        F.array_sort(F.collect_list(F.struct("turn", F.coalesce("role", F.lit("")).alias("r"), F.coalesce("text", F.lit("")).alias("t"), "role", "text"))).alias("turns")
    )
    sides = {x: own.select(F.col("conv").alias(f"{x}_conv"), F.col("turns").alias(f"{x}_turns")) for x in ("chosen", "rejected")}
    both = pairs.select(F.col("chosen").alias("chosen_id"), F.col("rejected").alias("rejected_id"))
    for x, side in sides.items():
        both = both.hint("merge").join(side, F.col(f"{x}_id") == F.col(f"{x}_conv"), "left")
    empty = F.array().cast(own.schema["turns"].dataType)
    both = both.withColumn("c", F.coalesce("chosen_turns", empty)).withColumn("r", F.coalesce("rejected_turns", empty))
    differs = F.zip_with("c", "r", lambda a, b: ~(a["role"].eqNullSafe(b["role"]) & a["text"].eqNullSafe(b["text"])))
    # missing turns of the shorter one come out null and so differ from any turn but a wholly null one
    limit = F.least(F.size("c"), F.size("r"))
    at = F.array_position(differs, True)
    both = both.withColumn("same", F.least(F.when(at == 0, limit).otherwise(at - 1), limit).cast("int"))
    tail = {x: F.slice(F.col(x), F.col("same") + 1, F.greatest(F.size(x), F.lit(1))) for x in "cr"}
    return both.select(
        "chosen_id",
        "rejected_id",
        F.col("same").cast("long").alias("prompt_turns"),
        _rendered(F.slice(F.col("c"), F.lit(1), F.col("same"))).alias("prompt"),
        _rendered(tail["c"]).alias("chosen"),
        _rendered(tail["r"]).alias("rejected"),
        _mask(tail["c"]).alias("chosen_mask"),
        _mask(tail["r"]).alias("rejected_mask"),
    )


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``formatted`` for the ``preference_pairs`` of all conversations, texts as digests; nulls, repeats and empty tables as there."""
    turns = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    out = formatted(turns, settled(spark, lambda: preference_pairs(turns), "chat-pairs"))
    for c in ("prompt", "chosen", "rejected"):
        out = out.withColumn(f"{c}_sha256", F.sha2(F.col(c), 256))
    return out.drop("prompt", "chosen", "rejected")


OP4_SQL = r"""
WITH own AS (
  SELECT conv_id AS conv, list({'turn': turn, 'role': role, 'text': text} ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS turns
  FROM conversations WHERE conv_id IS NOT NULL GROUP BY conv_id
), placed AS (
  SELECT conv, key, (row_number() OVER (PARTITION BY key ORDER BY conv) + 1) // 2 AS pair
  FROM (SELECT conv, {'role': turns[1].role, 'text': turns[1].text} AS key FROM own)
), opened AS (
  SELECT min(conv) AS chosen, max(conv) AS last, count(*) AS n FROM placed GROUP BY key, pair
), alone AS (
  SELECT chosen AS conv, (row_number() OVER (ORDER BY chosen) + 1) // 2 AS pair FROM opened WHERE n = 1
), pairs AS (
  SELECT chosen, last AS rejected FROM opened WHERE n = 2
  UNION ALL SELECT min(conv), CASE count(*) WHEN 2 THEN max(conv) END FROM alone GROUP BY pair
), both_sides AS (
  SELECT chosen AS chosen_id, rejected AS rejected_id, coalesce(a.turns, []) AS c, coalesce(b.turns, []) AS r
  FROM pairs LEFT JOIN own a ON a.conv = chosen LEFT JOIN own b ON b.conv = rejected
), shared AS (
  SELECT *, coalesce(list_min(list_filter(range(1, least(len(c), len(r)) + 1),
      lambda i: c[i].role IS DISTINCT FROM r[i].role OR c[i].text IS DISTINCT FROM r[i].text)) - 1, least(len(c), len(r)))::BIGINT AS same FROM both_sides
), cut AS (
  SELECT chosen_id, rejected_id, same, c[1:same] AS p, c[same + 1:] AS c, r[same + 1:] AS r FROM shared
), framed AS (
  SELECT chosen_id, rejected_id, same,
    list_transform(p, lambda t: '<|im_start|>' || coalesce(t.role, '') || chr(10) || coalesce(t.text, '') || '<|im_end|>' || chr(10)) AS fp,
    list_transform(c, lambda t: '<|im_start|>' || coalesce(t.role, '') || chr(10) || coalesce(t.text, '') || '<|im_end|>' || chr(10)) AS fc,
    list_transform(r, lambda t: '<|im_start|>' || coalesce(t.role, '') || chr(10) || coalesce(t.text, '') || '<|im_end|>' || chr(10)) AS fr,
    list_transform(c, lambda t: coalesce(t.role, '')) AS rc, list_transform(r, lambda t: coalesce(t.role, '')) AS rr
  FROM cut
), placed_turns AS (
  SELECT *, list_transform(range(1, len(fc) + 1), lambda i: coalesce(list_sum(list_transform(fc[1:i - 1], lambda x: length(x))), 0)::BIGINT) AS ac,
            list_transform(range(1, len(fr) + 1), lambda i: coalesce(list_sum(list_transform(fr[1:i - 1], lambda x: length(x))), 0)::BIGINT) AS ar FROM framed
)
SELECT chosen_id, rejected_id, same AS prompt_turns,
  sha256(coalesce(array_to_string(fp, ''), '')) AS prompt_sha256, sha256(coalesce(array_to_string(fc, ''), '')) AS chosen_sha256, sha256(coalesce(array_to_string(fr, ''), '')) AS rejected_sha256,
  coalesce(array_to_string(list_transform(list_filter(range(1, len(fc) + 1), lambda i: rc[i] = 'assistant'), lambda i: (ac[i] + 13 + length(rc[i])) || ':' || (ac[i] + length(fc[i]) - 11)), ','), '') AS chosen_mask,
  coalesce(array_to_string(list_transform(list_filter(range(1, len(fr) + 1), lambda i: rr[i] = 'assistant'), lambda i: (ar[i] + 13 + length(rr[i])) || ':' || (ar[i] + length(fr[i]) - 11)), ','), '') AS rejected_mask
FROM placed_turns
"""
