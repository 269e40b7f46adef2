"""Multi-party chat formatting by perspective rotation, in DataFrame functions only.

For every participant of a conversation the whole dialogue is rendered once with that speaker as the
assistant and the others as named users. `rotate` gives one row per turn and perspective: its rendered segment and
the code-point range of it that training should learn (`learn_from`:`learn_to`; empty for other speakers).
`render` joins the segments of a perspective by (turn, speaker, text) to the dialogue, in parts of `part_turns`
turn numbers, with the masks as code-point ranges of the part; the parts in order are the whole dialogue, so a conversation
of any length needs no task that holds it.

Turns meet their participants by conversation and slice: a conversation has one slice for each `SALT_ROWS` rows, so it
may hold any share of the table, and a slice holds whole parts, so that the turns are shuffled once.

Defined cases: a null speaker reads "unknown"; a null text is empty; a null conversation id is a
conversation of its own; a null turn sorts first; equal turn numbers are ordered by speaker and text, and
stand in one part; rows repeated in full stay repeated; an empty table gives no rows; columns beyond the four
named are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SALT_ROWS = 20_000
PART_TURNS = 64
OPEN, CLOSE = "<|im_start|>", "<|im_end|>\n"  # fixed values: the turn marks of a widely used chat format


def _meet(turns: DataFrame, conv: str, turn: str, speaker: str, text: str, salt_rows: int, part_turns: int) -> DataFrame:
    """Every turn beside every participant of its conversation.

    Rows meet by conversation and slice; a slice holds whole parts, and a conversation has one slice for each salt_rows rows.
    """
    t = turns.select(F.col(conv).alias("conv"), F.col(turn).alias("turn"), F.coalesce(F.col(speaker).cast("string"), F.lit("unknown")).alias("speaker"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("body"))
    # a key without nulls, so that one partitioning serves the join and the rendering
    t = t.withColumns({"key": F.coalesce(F.col("conv").cast("string"), F.lit("")), "none": F.col("conv").isNull(), "part": F.floor(F.coalesce(F.col("turn"), F.lit(-1)) / part_turns)})
    spoke = t.groupBy("key", "none", "speaker").agg(F.count("*").alias("rows"))
    size = spoke.groupBy("key", "none").agg(F.ceil(F.sum("rows") / salt_rows).cast("int").alias("slices"))
    people = spoke.select("key", "none", F.col("speaker").alias("perspective"))
    if (size.agg(F.max("slices")).first()[0] or 1) > 1:
        heavy = size.where("slices > 1")
        t = t.join(heavy, ["key", "none"], "left").withColumn("slice", F.pmod("part", F.coalesce("slices", F.lit(1))).cast("int"))
        people = people.join(size, ["key", "none"]).select("key", "none", "perspective", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"))
    else:
        t, people = t.withColumn("slice", F.lit(0)), people.withColumn("slice", F.lit(0))
    both = t.join(people, ["key", "none", "slice"])
    mine = F.col("speaker") == F.col("perspective")
    head: Column = F.when(mine, F.lit(f"{OPEN}assistant\n")).otherwise(F.concat(F.lit(f"{OPEN}user name="), F.col("speaker"), F.lit("\n")))
    return both.select(
        "key",
        "none",
        "slice",
        "part",
        "conv",
        "perspective",
        "turn",
        "speaker",
        F.when(mine, "assistant").otherwise("user").alias("chat_role"),
        F.concat(head, "body", F.lit(CLOSE)).alias("segment"),
        F.when(mine, F.char_length(head)).otherwise(0).alias("learn_from"),
        F.when(mine, F.char_length(head) + F.char_length("body") + len(CLOSE.rstrip("\n"))).otherwise(0).alias("learn_to"),
    )


def rotate(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", speaker: str = "role", text: str = "text", salt_rows: int = SALT_ROWS) -> DataFrame:
    """(conv, perspective, turn, speaker, chat_role, segment, learn_from, learn_to)."""
    met = _meet(turns, conv, turn, speaker, text, salt_rows, PART_TURNS)
    return met.select(F.col("conv").alias(conv), "perspective", F.col("turn").alias(turn), "speaker", "chat_role", "segment", "learn_from", "learn_to")


def render(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", speaker: str = "role", text: str = "text", part_turns: int = PART_TURNS, salt_rows: int = SALT_ROWS) -> DataFrame:
    """(conv, perspective, part, dialogue, masks): segments of `part_turns` turn numbers joined, masks as from:to code-point ranges of the part, comma-joined.

    Turns are shuffled once, before they are rendered for each participant: a part lies in one slice of its conversation.
    """
    met = _meet(turns, conv, turn, speaker, text, salt_rows, part_turns)
    g = met.groupBy("key", "none", "slice", "perspective", "part").agg(F.first("conv").alias("conv"), F.array_sort(F.collect_list(F.struct("turn", "speaker", "segment", "learn_from", "learn_to"))).alias("x"))
    joined = F.array_join(F.transform("x", lambda e: e["segment"]), "")
    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("m"))
    masks = F.aggregate("x", zero, lambda acc, e: F.struct((acc["at"] + F.char_length(e["segment"])).alias("at"), F.when(e["learn_to"] > 0, F.concat(acc["m"], F.array(F.concat_ws(":", (acc["at"] + e["learn_from"]).cast("string"), (acc["at"] + e["learn_to"]).cast("string"))))).otherwise(acc["m"]).alias("m")), lambda acc: acc["m"])
    return g.select(F.col("conv").alias(conv), "perspective", "part", joined.alias("dialogue"), F.array_join(masks, ",").alias("masks"))


def op1_chat_rotation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return render(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


SQL = """
WITH t AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS body FROM conversations),
p AS (SELECT DISTINCT conv_id, speaker AS perspective FROM t),
b AS (SELECT t.*, perspective, speaker = perspective AS mine,
  CASE WHEN speaker = perspective THEN '<|im_start|>assistant' || chr(10) ELSE '<|im_start|>user name=' || speaker || chr(10) END AS head
  FROM t JOIN p ON t.conv_id IS NOT DISTINCT FROM p.conv_id),
s AS (SELECT *, head || body || '<|im_end|>' || chr(10) AS segment, floor(coalesce(turn, -1) / 64)::BIGINT AS part FROM b),
o AS (SELECT *, coalesce(sum(length(segment)) OVER (PARTITION BY conv_id, perspective, part ORDER BY turn NULLS FIRST, speaker, segment ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS off FROM s)
SELECT conv_id, perspective, part, string_agg(segment, '' ORDER BY turn NULLS FIRST, speaker, segment) AS dialogue,
  coalesce(string_agg((off + length(head))::VARCHAR || ':' || (off + length(head) + length(body) + 10)::VARCHAR, ',' ORDER BY off) FILTER (mine), '') AS masks
FROM o GROUP BY conv_id, perspective, part
"""
