"""Chat formatting by multi-party perspective rotation.

Every dialogue is rendered once for each of its participants: that speaker is the assistant, all others are users with
their names, system turns stay system turns. Each rendering carries the character spans that count for the loss, the
assistant's words and end marks, so that one dialogue trains a model on every voice in it.

A dialogue is rendered whole. Only one of more than ``PART`` turn numbers is cut into parts of so many, so that no task ever
holds more than a part; its later parts begin with the system turns of its first one, so that none lacks its instructions.
A part is gathered once and rendered for its participants after the shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goldenrec.llm.common import table

#: Turn numbers of a part.
PART = 1024
#: The template: opening mark before the role, its end, and the end of a turn. Fixed values of the chat mark-up language.
OPEN, CLOSE, END = "<|im_start|>", "\n", "<|im_end|>\n"
SYSTEM, NOBODY = "system", "unknown"


def plain(text: Column) -> Column:
    """Text in which no mark of the template can occur: ``<|`` gets a blank between."""
    return F.replace(F.coalesce(text, F.lit("")), F.lit("<|"), F.lit("< |"))


def header(role: Column, perspective: Column) -> Column:
    said = F.when(role == SYSTEM, SYSTEM).when(role == perspective, "assistant").otherwise(F.concat(F.lit("user name="), role))
    return F.concat(F.lit(OPEN), said, F.lit(CLOSE))


def rotate(turns: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", part_turns: int = PART) -> DataFrame:
    """(conv_id, perspective, part, n_turns, rendered, loss_spans) for every participant of every dialogue.

    Turns go by number (null first, in part 0), then role and text; a row repeated as a whole counts once; null roles are speaker
    ``unknown``, line breaks and ``|`` in names become blanks; null texts are empty. A dialogue without any participant but
    the system has no rendering; null conv_ids are one dialogue; an empty table gives none. loss_spans are [start, end)
    in characters of ``rendered``; a part in which the perspective is silent has none.
    """
    name = F.regexp_replace(F.coalesce(F.col(role), F.lit(NOBODY)), r"[\s|<>]+", " ")
    rows = turns.select(F.col(conv_id).alias("conv_id"), F.col(turn).cast("long").alias("turn"), name.alias("role"), plain(F.col(text)).alias("text")).distinct()
    rows = rows.withColumns({"part": F.coalesce(F.floor(F.col("turn") / part_turns), F.lit(0)).cast("long"), "conv": F.coalesce(F.concat(F.lit("c"), F.col("conv_id").cast("string")), F.lit("n"))})
    parts = rows.groupBy("conv", "part").agg(F.first("conv_id").alias("conv_id"), F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    speakers = rows.where(F.col("role") != SYSTEM).groupBy(F.col("conv").alias("of")).agg(F.collect_set("role").alias("speakers"))
    cast = rows.select("conv", "part").distinct().join(speakers, F.col("conv") == F.col("of")).select(F.col("conv").alias("of"), F.col("part").alias("in"), "speakers")
    views = parts.join(cast, (F.col("conv") == F.col("of")) & (F.col("part") == F.col("in"))).withColumn("perspective", F.explode("speakers"))
    later = cast.groupBy(F.col("of").alias("led")).agg(F.min("in").alias("first_part"), F.count(F.lit(1)).alias("n")).where("n > 1")
    lead = parts.join(later, (F.col("conv") == F.col("led")) & (F.col("part") == F.col("first_part"))).select("led", "first_part", F.filter("turns", lambda t: t["role"] == SYSTEM).alias("lead"))
    views = views.join(lead, (F.col("conv") == F.col("led")) & (F.col("part") > F.col("first_part")), "left")
    views = views.withColumn("turns", F.when(F.col("lead").isNull(), F.col("turns")).otherwise(F.concat("lead", "turns")))
    segments = F.transform("turns", lambda t: F.struct(header(t["role"], F.col("perspective")).alias("head"), F.concat(t["text"], F.lit(END)).alias("body"), (t["role"] == F.col("perspective")).alias("own")))
    views = views.withColumn("segments", segments)
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("spans"))

    def step(acc: Column, s: Column) -> Column:
        begin = acc["at"] + F.length(s["head"])
        end = begin + F.length(s["body"])
        span = F.array(F.struct(begin.alias("start"), end.alias("end")))
        return F.struct(end.alias("at"), F.when(s["own"], F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    return views.select(
        "conv_id",
        "perspective",
        "part",
        F.size("segments").alias("n_turns"),
        F.array_join(F.transform("segments", lambda s: F.concat(s["head"], s["body"])), "").alias("rendered"),
        F.aggregate("segments", start, step, lambda acc: acc["spans"]).alias("loss_spans"),
    )


def op6_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    spans = F.transform("loss_spans", lambda s: F.concat_ws("-", s["start"].cast("string"), s["end"].cast("string")))
    return rotate(table(spark, sf_dir, "conversations")).select("conv_id", "perspective", "part", "n_turns", "rendered", F.array_join(spans, " ").alias("loss_spans"))


#: Every turn of every participant's view with its mark-up, joined in order; spans from running lengths.
ORACLE = """
WITH t AS (
  SELECT DISTINCT conv_id, turn, regexp_replace(coalesce(role, 'unknown'), '[\\s|<>]+', ' ', 'g') AS role, replace(coalesce(text, ''), '<|', '< |') AS text FROM conversations
), b AS (SELECT *, CAST(floor(turn / 1024.0) AS BIGINT) AS part FROM t), f AS (SELECT *, min(part) OVER (PARTITION BY conv_id) AS first_part FROM b),
a AS (
  SELECT conv_id, part, turn, role, text FROM b
  UNION ALL SELECT x.conv_id, y.part, x.turn, x.role, x.text FROM f x JOIN (SELECT DISTINCT conv_id, part FROM b) y ON x.conv_id = y.conv_id WHERE x.part = x.first_part AND x.role = 'system' AND y.part > x.part
), p AS (SELECT DISTINCT conv_id, role AS perspective FROM t WHERE role <> 'system'),
s AS (
  SELECT t.conv_id, p.perspective, t.part, t.turn, t.role, t.text, t.role = p.perspective AS own,
    '<|im_start|>' || CASE WHEN t.role = 'system' THEN 'system' WHEN t.role = p.perspective THEN 'assistant' ELSE 'user name=' || t.role END || chr(10) AS head,
    t.text || '<|im_end|>' || chr(10) AS body
  FROM a t JOIN p ON t.conv_id = p.conv_id
), w AS (
  SELECT *, sum(length(head) + length(body)) OVER (PARTITION BY conv_id, perspective, part ORDER BY turn, role, text) AS stop FROM s
)
SELECT conv_id, perspective, part, CAST(count(*) AS INTEGER) AS n_turns, string_agg(head || body, '' ORDER BY turn, role, text) AS rendered,
  coalesce(string_agg(CASE WHEN own THEN CAST(stop - length(body) AS VARCHAR) || '-' || CAST(stop AS VARCHAR) END, ' ' ORDER BY turn, role, text), '') AS loss_spans
FROM w GROUP BY conv_id, perspective, part
"""

QUERIES = {"op6_chat": op6_chat}
ORACLES = {"op6_chat": ORACLE}
