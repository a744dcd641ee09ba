"""Chat formatting by multi-party perspective rotation, in DataFrame functions only.

Every participant of a dialogue (a distinct role other than system) gets a
rendering in which it is the assistant: its turns appear under `assistant` and are
to be learnt, system turns stay system, and every other participant's turns
appear as named user turns. A rendering is ordered by turn; with it come the
spans (start, end in code points) of the learnt contents, end marker included.

No text or name can forge a marker: in texts a backslash is put between `<` and `|`
(one more where backslashes stand there already), in names also between `|` and `>`.
Taking one away again gives the text back.

A dialogue is rendered in pieces of PIECE consecutive turn numbers, and a piece whose
numbers repeat in parts of PIECE rows, so that a huge dialogue is many bounded
rows. Spans count from the start of the whole rendering: the pieces' lengths are
summed apart from their texts. The texts in order of `piece`, `part` are the rendering.

Defined results: a null role is the participant 'unknown', a null text an empty turn. Equal turn
numbers (a null one comes first) are ordered by role and text as rendered; repeated rows are repeated turns. A null conv_id is a
dialogue of its own. A dialogue of system turns only has no rendering. Other columns play no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import small_or_plain

PIECE = 1024
OPEN, CLOSE = "<|", "|>\n"
END = "<|end|>\n"
NO_TURN = -(1 << 62)  # the piece of turns without number


def _no_marker(text: Column, name: bool = False) -> Column:
    """The text with a backslash inside whatever could be read as a marker's start (in names also: its end)."""
    opened = F.regexp_replace(text, r"<(\\*)\|", r"<\\$1|")
    return F.regexp_replace(opened, r"\|(\\*)>", r"|\\$1>") if name else opened


def _in_parts(t: DataFrame, piece: int) -> DataFrame:
    """t with `part`: 0, but in pieces of more than `piece` rows the place in their order over `piece`."""
    over = t.groupBy("c", "piece").agg(F.count("*").alias("rows")).where(F.col("rows") > piece).select("c", "piece")
    n = over.count()
    if not n:
        return t.withColumn("part", F.lit(0).cast("long"))
    many = small_or_plain(over, n)
    place = F.row_number().over(Window.partitionBy("c", "piece").orderBy("turn", "role", "text"))
    cut = t.join(many, ["c", "piece"], "left_semi").withColumn("part", F.floor((place - 1) / piece))
    return t.join(many, ["c", "piece"], "left_anti").withColumn("part", F.lit(0).cast("long")).unionByName(cut)


def rotate(turns: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", piece: int = PIECE) -> DataFrame:
    """(conv_id, perspective, piece, part, n_turns, rendered, spans) for each participant and piece."""
    # a struct is a key that equals itself also where its field is null
    t = turns.select(F.struct(F.col(f"`{conv_id}`").alias("conv_id")).alias("c"), F.col(f"`{turn}`").cast("long").alias("turn"), F.coalesce(F.col(f"`{role}`").cast("string"), F.lit("unknown")).alias("role"), _no_marker(F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))).alias("text"))
    t = _in_parts(t.withColumn("piece", F.coalesce(F.floor(F.col("turn") / piece), F.lit(NO_TURN).cast("long"))), piece)
    speakers = t.where("role <> 'system'").select("c", F.col("role").alias("perspective")).distinct()
    mine = F.col("role") == F.col("perspective")
    header = F.when(mine, F.lit("assistant")).when(F.col("role") == "system", F.lit("system")).otherwise(F.concat(F.lit("user name="), _no_marker(F.col("role"), True)))
    head = F.concat(F.lit(OPEN), header, F.lit(CLOSE))

    key = ["c", "perspective", "piece", "part"]
    sums = t.groupBy("c", "piece", "part", "role").agg(F.sum(F.length("text") + len(END)).alias("chars"), F.count("*").alias("turns"))
    sizes = sums.join(speakers, "c").groupBy(*key).agg(F.sum(F.col("chars") + F.col("turns") * F.length(head)).alias("size"))
    before = Window.partitionBy("c", "perspective").orderBy("piece", "part").rowsBetween(Window.unboundedPreceding, -1)
    bases = sizes.select(*key, F.coalesce(F.sum("size").over(before), F.lit(0)).cast("long").alias("base"))

    line = F.struct("turn", "role", "text", head.alias("head"), mine.alias("mine"))
    grouped = t.join(speakers, "c").groupBy(*key).agg(F.sort_array(F.collect_list(line)).alias("lines")).join(bases, key)
    start = F.struct(F.col("base").alias("at"), F.array().cast("array<struct<start:long,end:long>>").alias("spans"))

    def step(s, x):
        after_head = s["at"] + F.length(x["head"])
        end = after_head + F.length(x["text"]) + len(END)
        spans = F.when(x["mine"], F.concat(s["spans"], F.array(F.struct(after_head.alias("start"), end.alias("end"))))).otherwise(s["spans"])
        return F.struct(end.alias("at"), spans.alias("spans"))

    rendered = F.array_join(F.transform("lines", lambda x: F.concat(x["head"], x["text"], F.lit(END))), "")
    return grouped.select("c.conv_id", "perspective", "piece", "part", F.size("lines").cast("long").alias("n_turns"), rendered.alias("rendered"), F.aggregate("lines", start, step)["spans"].alias("spans"))


def op4_chat_rotation(spark, sf_dir: str) -> DataFrame:
    out = rotate(spark.read.parquet(f"{sf_dir}/conversations.parquet"))
    text = F.array_join(F.transform("spans", lambda s: F.concat(s["start"].cast("string"), F.lit("-"), s["end"].cast("string"))), ",")
    return out.select("conv_id", "perspective", "piece", "part", "n_turns", "rendered", text.alias("learnt_spans"))


OP4_SQL = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, 'unknown') AS role, regexp_replace(coalesce(text, ''), '<(\\*)\|', '<\\\1|', 'g') AS text,
    coalesce(turn // 1024, -4611686018427387904) AS piece FROM conversations
), c AS (
  SELECT *, CASE WHEN count(*) OVER (PARTITION BY conv_id, piece) > 1024 THEN (row_number() OVER (PARTITION BY conv_id, piece ORDER BY turn NULLS FIRST, role, text) - 1) // 1024 ELSE 0 END AS part,
    regexp_replace(regexp_replace(role, '<(\\*)\|', '<\\\1|', 'g'), '\|(\\*)>', '|\\\1>', 'g') AS named FROM t
),
p AS (SELECT DISTINCT conv_id, role AS perspective FROM t WHERE role <> 'system'),
m AS (
  SELECT c.conv_id, p.perspective, turn, role, text, piece, part, role = perspective AS mine,
    '<|' || CASE WHEN role = perspective THEN 'assistant' WHEN role = 'system' THEN 'system' ELSE 'user name=' || named END || '|>' || chr(10) AS head,
    text || '<|end|>' || chr(10) AS body
  FROM c JOIN p ON c.conv_id IS NOT DISTINCT FROM p.conv_id
), o AS (
  SELECT *, coalesce(sum(length(head) + length(body)) OVER (PARTITION BY conv_id, perspective ORDER BY piece, part, turn NULLS FIRST, role, text ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS base FROM m
)
SELECT conv_id, perspective, piece, part, count(*) AS n_turns, string_agg(head || body, '' ORDER BY turn NULLS FIRST, role, text) AS rendered,
  coalesce(string_agg(CASE WHEN mine THEN (base + length(head))::BIGINT::VARCHAR || '-' || (base + length(head) + length(body))::BIGINT::VARCHAR END, ',' ORDER BY turn NULLS FIRST, role, text), '') AS learnt_spans
FROM o GROUP BY conv_id, perspective, piece, part
"""
