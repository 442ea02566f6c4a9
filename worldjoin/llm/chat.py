"""Operator 9: every participant's view of a conversation, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from worldjoin.llm.common import read
from worldjoin.runtime import table

#: Messages of a rendered piece: a conversation of any length is rendered in pieces of bounded length.
SPAN = 64


def _plain(c: Column) -> Column:
    """Text in which no turn can begin or end: its markers are broken by a space."""
    return F.replace(c, F.lit("<|im_"), F.lit("<| im_"))


def numbered(turns: DataFrame, conv_id: str, turn: str, role: str, text: str) -> DataFrame:
    """(conv, at, m): every message with its place in its conversation, by turn (null first), role and text.

    Rows are range-partitioned by conversation and message, so a conversation may span many tasks; a run of it, the rows of one task, begins
    where its runs before end. Equal messages are told apart by an input row number.
    """
    who = F.coalesce(F.col(role), F.lit("unknown"))
    m = F.struct(F.col(turn).alias("turn"), who.alias("who"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    rows = turns.select(F.col(conv_id).alias("conv"), m.alias("m"), F.monotonically_increasing_id().alias("nth"))
    run = F.monotonically_increasing_id()  # task number and, in the low 33 bits, place in the task
    spread = rows.repartitionByRange("conv", "m", "nth").sortWithinPartitions("conv", "m", "nth")
    spread = table(spread.select("conv", "m", F.shiftright(run, 33).alias("run"), run.bitwiseAND(F.lit((1 << 33) - 1)).alias("place")), "messages")
    runs = spread.groupBy("conv", "run").agg(F.min("place").alias("first"), F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("conv").orderBy("run").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    runs = runs.select(F.col("conv").alias("c"), F.col("run").alias("r"), (before - F.col("first")).alias("shift"))
    return spread.join(runs, F.col("conv").eqNullSafe(F.col("c")) & (F.col("run") == F.col("r"))).select("conv", (F.col("place") + F.col("shift")).alias("at"), "m")


def perspectives(turns: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", span: int = SPAN) -> DataFrame:
    """One row per conversation, speaker and piece: rendered text and masks with that speaker as assistant.

    Columns: conv_id, speaker, piece, n_messages, n_targets, rendered, mask (one digit a message, 1 where
    the speaker talks and the loss counts), target_chars, target_spans (begin-end in characters of `rendered` of each text the
    loss counts, comma-joined). Others become users carrying their name; 'system' keeps its role
    and has no view of its own. Messages go by turn (null first), then role, then text; equal rows stay
    repeated. Piece p holds the messages from p * span on, so pieces in order make the whole dialogue, whatever its turn numbers. A null role is named
    'unknown', a null text is empty, null conv_ids form one conversation. A conversation with only system turns has no rows. Turn
    markers inside texts and names are broken by a space, and line ends in names become spaces, so no message can forge a turn.
    Messages are numbered in range-partitioned runs and gathered by piece, and each piece then meets the list of speakers, so a long
    conversation never meets in one task, also if its turns are null or equal.
    """
    rows = numbered(turns, conv_id, turn, role, text).withColumn("piece", F.floor(F.col("at") / span).cast("long"))
    pieces = rows.groupBy("conv", "piece").agg(F.array_sort(F.collect_list("m")).alias("ms"))
    speakers = rows.select("conv", F.col("m.who").alias("speaker")).where("speaker != 'system'").distinct()
    views = pieces.join(speakers, pieces.conv.eqNullSafe(speakers.conv)).select(pieces.conv, "piece", "speaker", "ms")
    mine = lambda m: m["who"] == F.col("speaker")
    name = lambda m: F.replace(_plain(m["who"]), F.lit("\n"), F.lit(" "))
    head = lambda m: F.when(mine(m), F.lit("assistant")).when(m["who"] == "system", F.lit("system")).otherwise(F.concat(F.lit("user name="), name(m)))
    opening = lambda m: F.concat(F.lit("<|im_start|>"), head(m), F.lit("\n"))
    made = F.transform("ms", lambda m: F.struct(mine(m).alias("mine"), opening(m).alias("head"), _plain(m["text"]).alias("text")))
    closing = "<|im_end|>\n"
    none = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("spans"))

    def walk(a, x):
        begin = a["at"] + F.char_length(x["head"])
        end = begin + F.char_length(x["text"])
        return F.struct((end + len(closing)).alias("at"), F.when(x["mine"], F.concat(a["spans"], F.array(F.concat_ws("-", begin, end)))).otherwise(a["spans"]).alias("spans"))

    return views.select(F.col("conv").alias(conv_id), "speaker", "piece", made.alias("ms")).select(
        conv_id, "speaker", "piece", F.size("ms").cast("long").alias("n_messages"),
        F.size(F.filter("ms", lambda x: x["mine"])).cast("long").alias("n_targets"),
        F.concat_ws("", F.transform("ms", lambda x: F.concat(x["head"], x["text"], F.lit(closing)))).alias("rendered"),
        F.concat_ws("", F.transform("ms", lambda x: F.when(x["mine"], F.lit("1")).otherwise(F.lit("0")))).alias("mask"),
        F.aggregate("ms", F.lit(0).cast("long"), lambda s, x: s + F.when(x["mine"], F.char_length(x["text"])).otherwise(F.lit(0))).alias("target_chars"),
        F.array_join(F.aggregate("ms", none, walk)["spans"], ",").alias("target_spans"),
    )


def op9_chat_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return perspectives(read(spark, sf_dir, "conversations"))


CHAT_SQL = f"""
WITH t AS (SELECT conv_id, turn, coalesce(role, 'unknown') AS who, coalesce(text, '') AS text,
                  row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, 'unknown'), coalesce(text, '')) - 1 AS pos FROM conversations),
s AS (SELECT DISTINCT conv_id, who AS speaker FROM t WHERE who <> 'system'),
v AS (SELECT t.conv_id, s.speaker, CAST(floor(pos / {SPAN}.0) AS BIGINT) AS piece, pos, t.who = s.speaker AS mine, replace(t.text, '<|im_', '<| im_') AS text,
             '<|im_start|>' || CASE WHEN t.who = s.speaker THEN 'assistant' WHEN t.who = 'system' THEN 'system' ELSE 'user name=' || replace(replace(t.who, '<|im_', '<| im_'), chr(10), ' ') END || chr(10) AS head
      FROM t JOIN s ON t.conv_id IS NOT DISTINCT FROM s.conv_id),
w AS (SELECT *, sum(length(head) + length(text) + 11) OVER (PARTITION BY conv_id, speaker, piece ORDER BY pos) - length(text) - 11 AS since FROM v)
SELECT conv_id, speaker, piece, CAST(count(*) AS BIGINT) AS n_messages, CAST(count(*) FILTER (mine) AS BIGINT) AS n_targets,
       string_agg(head || text || '<|im_end|>' || chr(10), '' ORDER BY pos) AS rendered, string_agg(CASE WHEN mine THEN '1' ELSE '0' END, '' ORDER BY pos) AS mask,
       CAST(coalesce(sum(length(text)) FILTER (mine), 0) AS BIGINT) AS target_chars,
       coalesce(string_agg(CAST(since AS BIGINT) || '-' || CAST(since + length(text) AS BIGINT), ',' ORDER BY pos) FILTER (mine), '') AS target_spans
FROM w GROUP BY ALL
"""
