"""Prefix-target expansion of conversations: every assistant turn becomes an example whose context is all preceding turns and
whose only trainable text is that reply. DataFrame functions only.

Template of a turn: `[INST]` role `[/INST]` text `</s>`. A control string inside a role or text gets a backslash behind its
first character, and one already written that way gets one more, so escaping is reversible and marks stay unique.

Defined results: null text and null role count as empty; turns are ordered by (turn, role, text), repeated rows all stay;
rows with a null conv_id form one conversation; a conversation that does not end in a reply gets one last example without
trainable text, so that no turn is lost; an empty table gives no example; extra columns are not used.
Contexts repeat earlier turns, so output grows with the square of a conversation's turns: that is the method. Only one context is
in memory at a time; a conversation's own turns must fit.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.llm.common import table

# The template's control strings.
OPEN, CLOSE, END = "[INST]", "[/INST]", "</s>"
_CONTROL = r"([<\[])(\\*)(/s>|INST\]|/INST\])"
_ESCAPED = r"([<\[])\\(\\*)(/s>|INST\]|/INST\])"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _CONTROL, r"$1\\$2$3")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, _ESCAPED, "$1$2$3")


def expand(df: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", reply_role: str = "assistant") -> DataFrame:
    """Examples: conv_id, example_no (from 0), formatted, loss_start (from 0), loss_chars, trainable."""
    turns = df.select(
        F.col(conv).alias("conv_id"),
        F.struct(
            F.col(turn).alias("turn"),
            F.coalesce(F.col(role), F.lit("")).alias("role"),
            F.coalesce(F.col(text), F.lit("")).alias("text"),
        ).alias("turn"),
    )
    segments = F.transform(
        F.sort_array(F.collect_list("turn")),
        lambda t: F.struct(
            t["role"].alias("role"),
            F.concat(F.lit(OPEN), escape(t["role"]), F.lit(CLOSE)).alias("head"),
            escape(t["text"]).alias("body"),
        ),
    )

    # the places that end an example are exploded before any context is built, so one row holds one context at a time
    told = turns.groupBy("conv_id").agg(segments.alias("segments")).select("conv_id", "segments", F.size("segments").alias("n"))
    ends = F.filter(F.sequence(F.lit(0), F.col("n") - 1), lambda i: (F.get("segments", i)["role"] == reply_role) | (i == F.col("n") - 1))
    asked = told.select("conv_id", "segments", F.posexplode(ends).alias("example_no", "at"))
    context = F.array_join(F.transform(F.slice("segments", F.lit(1), F.col("at")), lambda s: F.concat(s["head"], s["body"], F.lit(END))), "")
    built = asked.select("conv_id", "example_no", F.get("segments", F.col("at")).alias("last"), context.alias("context"))
    return built.select(
        "conv_id",
        F.col("example_no").cast("long").alias("example_no"),
        F.concat("context", "last.head", "last.body", F.lit(END)).alias("formatted"),
        (F.length("context") + F.length("last.head")).cast("long").alias("loss_start"),
        F.when(F.col("last.role") == reply_role, F.length("last.body")).otherwise(0).cast("long").alias("loss_chars"),
        (F.col("last.role") == reply_role).alias("trainable"),
    )


def parse(formatted: Column) -> Column:
    """Read the turns (role, text) back from a formatted string."""
    segments = F.filter(F.split(formatted, END), lambda s: s != "")

    def turn(segment: Column) -> Column:
        head = F.substring_index(segment, CLOSE, 1)
        return F.struct(
            unescape(F.substr(head, F.lit(len(OPEN) + 1))).alias("role"),
            unescape(F.substr(segment, F.length(head) + len(CLOSE) + 1)).alias("text"),
        )

    return F.transform(segments, turn)


def read_back(examples: DataFrame) -> DataFrame:
    """Per conversation, from the examples alone: all turns, and the texts under the loss masks in order."""
    loss = unescape(F.substr(F.col("formatted"), (F.col("loss_start") + 1).cast("int"), F.col("loss_chars").cast("int")))
    return (
        examples.withColumn("loss_text", loss)
        .groupBy("conv_id")
        .agg(
            F.max_by("formatted", "example_no").alias("longest"),
            F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("example_no", "loss_text"))), lambda x: x["loss_text"]), "").alias("loss_text"),
            F.sum(F.length("formatted")).cast("long").alias("formatted_chars"),
            F.count("*").cast("long").alias("n_examples"),
        )
        .select("conv_id", parse(F.col("longest")).alias("turns"), "loss_text", "formatted_chars", "n_examples")
    )


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    told = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    more = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(said).alias("text"))
    return read_back(expand(told.unionByName(more))).select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), ""), 256).alias("turns_sha256"),
        F.length("loss_text").cast("long").alias("loss_chars"),
        F.sha2("loss_text", 256).alias("loss_sha256"),
        "formatted_chars",
        "n_examples",
    )


ORACLE = r"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'
), e AS (
  SELECT *, 17 + length(regexp_replace(role, '([<\[])(\\*)(/s>|INST\]|/INST\])', '\1\\\2\3', 'g')) + length(regexp_replace(text, '([<\[])(\\*)(/s>|INST\]|/INST\])', '\1\\\2\3', 'g')) AS n,
    row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS i, count(*) OVER (PARTITION BY conv_id) AS m
  FROM t
), p AS (
  SELECT *, sum(n) OVER (PARTITION BY conv_id ORDER BY i) AS upto FROM e
)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) AS loss_sha256,
  (sum(upto) FILTER (role = 'assistant' OR i = m))::BIGINT AS formatted_chars,
  count(*) FILTER (role = 'assistant' OR i = m) AS n_examples
FROM p GROUP BY conv_id
"""
