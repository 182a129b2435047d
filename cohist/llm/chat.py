"""Chat formatting by multi-party perspective rotation: each dialogue once per participant, who is then the assistant.

For every participant of a conversation all its turns are rendered in order: the participant's own as ``assistant``, those of the others as ``user``
with their name, context turns (``CONTEXT_ROLES``) as ``system``. Only the participant's own words and their closing mark are trained on. A
result row is one rendered turn with its place in the transcript (``char_start``, ``char_end``) and its trained range
(``mask_start``, ``mask_end``), so a conversation of any length is rows and never one value in one task; ``transcripts``
joins rows into texts for those that need them whole.

Turns are ordered by (turn, hash, role, text). Offsets are sums over blocks of ``BLOCK`` turn numbers and then over the blocks, so a
very long conversation is spread. DataFrame functions only.

Defined cases: exact repeats of a row count once, and other rows with one turn number are kept in the order above; a null turn comes last; a null
conv_id belongs to no conversation and gives no rows; a null role is the participant ``unknown``; a null text is empty; in texts and
names a backslash is doubled and an opening mark broken by one, and line ends in names are written as ``\\n``, so neither can forge a turn and both can be
read back (``unescaped``); a conversation of context turns alone has no perspective
and gives no rows; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

CONTEXT_ROLES = ("system",)
BLOCK = 256
OPEN, NAME, BODY, CLOSE = "<|start|>", " name=", "\n", "<|end|>\n"
UNKNOWN = "unknown"


def escaped(text, name: bool = False):
    """A text, or a participant's name, that holds no mark and (names) no line end."""
    out = F.replace(F.replace(text, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))
    return F.replace(F.replace(out, F.lit("\n"), F.lit("\\n")), F.lit("\r"), F.lit("\\r")) if name else out


def unescaped(text):
    """What ``escaped`` was given."""
    parts = F.regexp_extract_all(text, F.lit(r"(?s)\\.|[^\\]+"), F.lit(0))
    said = lambda x: F.when(x == "\\n", "\n").when(x == "\\r", "\r").when(F.startswith(x, F.lit("\\")), F.substring(x, 2, 1)).otherwise(x)
    return F.array_join(F.transform(parts, said), "")


def _turns(rows: DataFrame) -> DataFrame:
    turns = rows.select(
        F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"),
        F.coalesce("role", F.lit(UNKNOWN)).alias("speaker"), F.coalesce("text", F.lit("")).alias("text"),
    ).filter("conv_id is not null").distinct()
    h = F.xxhash64("speaker", "text")
    block = F.when(F.col("turn").isNotNull(), F.floor(F.col("turn") / BLOCK)).otherwise(F.shiftright(h, 52))
    return turns.withColumns({"h": h, "late": F.col("turn").isNull().cast("int"), "block": block})


def rotate(rows: DataFrame, context_roles: tuple[str, ...] = CONTEXT_ROLES) -> DataFrame:
    """(conv_id, perspective, seq, turn, role, name, content, trained, char_start, char_end, mask_start, mask_end) per perspective and turn."""
    turns = _turns(rows)
    is_context = F.col("speaker").isin(*context_roles) if context_roles else F.lit(False)
    people = turns.filter(~is_context).select(F.col("conv_id").alias("c"), F.col("speaker").alias("perspective")).distinct()
    seen = turns.join(people, turns.conv_id == people.c).drop("c")
    own = F.col("speaker") == F.col("perspective")
    role = F.when(is_context, F.lit("system")).when(own, F.lit("assistant")).otherwise(F.lit("user"))
    head = F.concat(F.lit(OPEN), role, F.when(role == "user", F.concat(F.lit(NAME), escaped(F.col("speaker"), name=True))).otherwise(F.lit("")), F.lit(BODY))
    body = F.concat(escaped(F.col("text")), F.lit(CLOSE))
    seen = seen.withColumns({"role": role, "name": F.when(role == "user", F.col("speaker")), "head": head, "content": F.concat(head, body), "trained": own & ~is_context})
    seen = seen.withColumn("size", F.char_length("content").cast("long"))
    inside = Window.partitionBy("conv_id", "perspective", "late", "block").orderBy("turn", "h", "speaker", "text").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    blocks = seen.groupBy("conv_id", "perspective", "late", "block").agg(F.sum("size").alias("chars"), F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("conv_id", "perspective").orderBy("late", "block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.withColumns({"chars_before": F.coalesce(F.sum("chars").over(before), F.lit(0)), "n_before": F.coalesce(F.sum("n").over(before), F.lit(0))}).drop("chars", "n")
    placed = seen.withColumns({"upto": F.sum("size").over(inside), "place": F.row_number().over(inside)}).join(blocks, ["conv_id", "perspective", "late", "block"])
    end = F.col("chars_before") + F.col("upto")
    start = end - F.col("size")
    return placed.select(
        "conv_id", "perspective", (F.col("n_before") + F.col("place") - 1).alias("seq"), "turn", "role", "name", "content", "trained",
        start.alias("char_start"), end.alias("char_end"),
        F.when(F.col("trained"), start + F.char_length("head")).alias("mask_start"), F.when(F.col("trained"), end).alias("mask_end"),
    )


def transcripts(rotated: DataFrame, max_chars: int = 1 << 24) -> DataFrame:
    """(conv_id, perspective, text, masks array<struct<start, end>>) of the transcripts of at most ``max_chars``; longer ones stay rows."""
    size = rotated.groupBy("conv_id", "perspective").agg(F.max("char_end").alias("size")).filter(F.col("size") <= max_chars).drop("size")
    held = rotated.join(size, ["conv_id", "perspective"], "left_semi")
    whole = held.groupBy("conv_id", "perspective").agg(F.array_sort(F.collect_list(F.struct("seq", "content", "mask_start", "mask_end"))).alias("t"))
    masks = F.transform(F.filter("t", lambda x: x["mask_start"].isNotNull()), lambda x: F.struct(x["mask_start"].alias("start"), x["mask_end"].alias("end")))
    return whole.select("conv_id", "perspective", F.array_join(F.transform("t", lambda x: x["content"]), "").alias("text"), masks.alias("masks"))


#: The hash that orders rows of one turn number cannot be had in SQL; the tables at hand have one row per turn.
ORACLE_SQL = """
WITH t AS (
  SELECT DISTINCT conv_id, turn, coalesce(role, 'unknown') AS speaker, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL
), r AS (
  SELECT t.*, p.speaker AS perspective,
         CASE WHEN t.speaker = 'system' THEN 'system' WHEN t.speaker = p.speaker THEN 'assistant' ELSE 'user' END AS role
  FROM t JOIN (SELECT DISTINCT conv_id, speaker FROM t WHERE speaker <> 'system') p USING (conv_id)
), s AS (
  SELECT *, '<|start|>' || role || CASE WHEN role = 'user' THEN ' name=' || replace(replace(replace(replace(speaker, chr(92), chr(92) || chr(92)), '<|', '<' || chr(92) || '|'), chr(10), chr(92) || 'n'), chr(13), chr(92) || 'r') ELSE '' END || chr(10) AS head FROM r
), c AS (
  SELECT *, head || replace(replace(text, chr(92), chr(92) || chr(92)), '<|', '<' || chr(92) || '|') || '<|end|>' || chr(10) AS content FROM s
), w AS (
  SELECT *, row_number() OVER o - 1 AS seq, CAST(sum(length(content)) OVER o AS BIGINT) AS char_end
  FROM c WINDOW o AS (PARTITION BY conv_id, perspective ORDER BY turn, speaker, text ROWS UNBOUNDED PRECEDING)
)
SELECT conv_id, perspective, seq, turn, role, CASE WHEN role = 'user' THEN speaker END AS name, content, role = 'assistant' AS trained,
       char_end - length(content) AS char_start, char_end,
       CASE WHEN role = 'assistant' THEN char_end - length(content) + length(head) END AS mask_start,
       CASE WHEN role = 'assistant' THEN char_end END AS mask_end
FROM w
"""
