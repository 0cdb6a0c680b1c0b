"""Chat formatting by prefix-target expansion.

Every assistant turn becomes an example of its own: all earlier turns are its context and only the
reply's text lies under the loss mask. Turns after the last reply go to a closing example without a
loss span, so that the examples of a conversation always hold all its turns.

A turn is written ``<|turn|>role<|body|>text<|end|>``. Control strings inside roles and texts are
escaped with a backslash and can be restored exactly.

Edge cases: null roles and texts count as empty; rows are ordered by (turn, role, text) with null
turns first, so repeated rows and ties have one order and each stays; an empty text yields an empty
loss span; an empty table yields no examples; columns other than the four named ones are ignored.
An example holds a whole conversation by definition, so a conversation must fit into one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

TURN, BODY, END = "<|turn|>", "<|body|>", "<|end|>"
#: Control strings that must not occur unescaped inside a role or text.
CONTROLS = (TURN, BODY, END, "<s>", "</s>", "[INST]", "[/INST]")


def escape(text: Column) -> Column:
    text = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    for control in CONTROLS:
        text = F.replace(text, F.lit(control), F.lit(f"{control[0]}\\{control[1:]}"))
    return text


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def expand_prefix_targets(turns: DataFrame) -> DataFrame:
    """One example per assistant turn, and a closing one for turns that no reply follows.

    In: conv_id, turn, role, text. Out: conv_id, target (1-based place of the last turn), formatted,
    loss_start, loss_end (code points, end exclusive) and trainable.
    """
    rows = turns.select(
        "conv_id",
        F.struct(
            "turn",
            F.coalesce("role", F.lit("")).alias("role"),
            F.coalesce("text", F.lit("")).alias("text"),
        ).alias("row"),
    )
    grouped = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list("row")).alias("rows"))
    written = grouped.select(
        "conv_id",
        F.transform(
            "rows",
            lambda r: F.struct(
                F.concat(F.lit(TURN), escape(r.role), F.lit(BODY)).alias("head"),
                escape(r.text).alias("body"),
                (r.role == "assistant").alias("trainable"),
            ),
        ).alias("parts"),
    )
    targets = F.filter(
        F.sequence(F.lit(1), F.size("parts")),
        lambda i: F.element_at("parts", i).trainable | (i == F.size("parts")),
    )
    picked = written.select("conv_id", "parts", F.explode(targets).alias("target"))
    whole = lambda p: F.concat(p.head, p.body, F.lit(END))
    last = F.element_at("parts", F.col("target"))
    context = F.array_join(F.transform(F.slice("parts", F.lit(1), F.col("target") - 1), whole), "")
    framed = picked.select(
        "conv_id",
        "target",
        F.concat(context, last.head).alias("lead"),
        last.body.alias("body"),
        last.trainable.alias("trainable"),
    )
    return framed.select(
        "conv_id",
        "target",
        F.concat("lead", "body", F.lit(END)).alias("formatted"),
        F.char_length("lead").alias("loss_start"),
        (F.char_length("lead") + F.when(F.col("trainable"), F.char_length("body")).otherwise(0)).alias("loss_end"),
        "trainable",
    )


def read_turns(formatted: Column) -> Column:
    """The turns of a formatted text as an array of (role, text)."""
    pieces = F.filter(F.split(formatted, r"<\|turn\|>"), lambda p: p != "")
    return F.transform(
        pieces,
        lambda p: F.struct(
            unescape(F.substring_index(p, BODY, 1)).alias("role"),
            unescape(F.substring_index(F.substring_index(p, BODY, -1), END, 1)).alias("text"),
        ),
    )


def digest(examples: DataFrame) -> DataFrame:
    """What the examples of each conversation hold, read back from their texts."""
    span = F.substring(F.col("formatted"), F.col("loss_start") + 1, F.col("loss_end") - F.col("loss_start"))
    read = examples.groupBy("conv_id").agg(
        F.max_by("formatted", "target").alias("longest"),
        F.sort_array(F.collect_list(F.struct("target", unescape(span).alias("text")))).alias("losses"),
        F.sum(F.char_length("formatted").cast("long")).alias("formatted_chars"),
    )
    turns = read.select("conv_id", read_turns(F.col("longest")).alias("turns"), F.array_join("losses.text", "").alias("loss"), "formatted_chars")
    listed = F.array_join(F.transform("turns", lambda t: F.concat(t.role, F.lit("\n"), t.text, F.lit("\n"))), "")
    return turns.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(listed, 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.col("loss"), 256).alias("loss_sha256"),
        "formatted_chars",
    )


def op1_prefix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and one made of control strings, formatted and read back."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    made = spark.sql(
        "SELECT CAST(-1 AS BIGINT) conv_id, CAST(turn AS BIGINT) turn, role, '</s>[INST] ok [/INST]' text "
        "FROM VALUES (0, 'user'), (1, 'assistant') AS t(turn, role)"
    )
    return digest(expand_prefix_targets(turns.unionByName(made)))


def _escaped_sql(text: str) -> str:
    text = f"replace({text}, '\\', '\\\\')"
    for control in CONTROLS:
        text = f"replace({text}, '{control}', '{control[0]}\\{control[1:]}')"
    return text


OP1_SQL = f"""
WITH raw AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), placed AS (
  SELECT *, row_number() OVER w AS place, count(*) OVER (PARTITION BY conv_id) AS n,
    sum({len(TURN + BODY + END)} + length({_escaped_sql("role")}) + length({_escaped_sql("text")})) OVER w AS upto
  FROM raw WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text ROWS UNBOUNDED PRECEDING)
)
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY place)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY place) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(upto) FILTER (role = 'assistant' OR place = n) AS BIGINT) AS formatted_chars
FROM placed GROUP BY conv_id
"""
