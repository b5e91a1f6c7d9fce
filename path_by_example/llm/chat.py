"""Chat formatting: every assistant turn becomes a training example of its own.

A turn is written ``<|role|>`` newline, the escaped text, ``<|end|>`` newline. Example i of a
conversation holds all turns up to its i-th assistant turn, and only that reply is trainable: the
loss mask is the span [loss_start, loss_start + loss_len) of the formatted string in code points,
counted from 1. A conversation that does not end with an assistant turn gets one more example whose
span is empty, so that no turn is lost. Everything is DataFrame functions.

Escapes: a backslash becomes two, and a control string (of this template or of two other common
ones) gets a backslash after its first character; reading drops a backslash and keeps what follows
it. No control string survives inside a text, and the text comes back unchanged.

Defined results: null texts and roles read as empty strings; rows are ordered by (turn, role, text),
nulls first, so ties have one order and repeated rows stay; a null conv_id is a conversation of its
own; extra columns are ignored. One conversation must fit one row, as its examples and digests do;
the examples of n turns hold n(n+1)/2 of them, which is what the method asks for.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.storage import table

CONTROL = r"(<)(\||/?s>|</?SYS>>)|(\[)(/?INST\])"
ROLE_END = r"(\|)(>)"
END = "<|end|>\n"
PROBE = "</s>[INST] ok [/INST]"


def escape(text: Column) -> Column:
    doubled = F.replace(text, F.lit("\\"), F.lit("\\\\"))
    return F.regexp_replace(doubled, CONTROL, r"$1$3\\$2$4")


def escape_role(role: Column) -> Column:
    return F.regexp_replace(escape(role), ROLE_END, r"$1\\$2")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def _plain(c: str) -> Column:
    return F.coalesce(F.col(c).cast("string"), F.lit(""))


def conversation_examples(turns: DataFrame) -> DataFrame:
    """(conv_id, example, formatted, loss_start, loss_len) from rows (conv_id, turn, role, text)."""
    head = F.concat(F.lit("<|"), escape_role(_plain("role")), F.lit("|>\n"))
    body = escape(_plain("text"))
    row = F.struct(
        F.col("turn"), _plain("role").alias("role"), _plain("text").alias("text"),
        head.alias("head"), body.alias("body"),
    )
    whole = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list(row)).alias("t"))
    at = F.sequence(F.lit(1), F.size("t"))
    wanted = F.filter(at, lambda i: (F.element_at("t", i)["role"] == "assistant") | (i == F.size("t")))
    each = whole.select("conv_id", "t", F.posexplode(wanted).alias("example", "upto"))
    last = F.element_at("t", F.col("upto"))
    before = F.array_join(
        F.transform(F.slice("t", F.lit(1), F.col("upto") - 1), lambda x: F.concat(x["head"], x["body"], F.lit(END))), ""
    )
    lead = F.concat(before, last["head"])
    taught = last["role"] == "assistant"
    return each.select(
        "conv_id",
        "example",
        F.concat(lead, last["body"], F.lit(END)).alias("formatted"),
        (F.char_length(lead) + 1).alias("loss_start"),
        F.when(taught, F.char_length(last["body"])).otherwise(0).alias("loss_len"),
    )


def parsed_turns(formatted: Column) -> Column:
    """array<struct<role, text>> of a formatted string."""
    parts = F.filter(F.split(formatted, r"<\|end\|>\n", -1), lambda x: x != "")
    return F.transform(
        parts,
        lambda x: F.struct(
            unescape(F.regexp_extract(x, r"(?s)^<\|(.*?)\|>\n", 1)).alias("role"),
            unescape(F.regexp_replace(x, r"(?s)^<\|.*?\|>\n", "")).alias("text"),
        ),
    )


def read_back(examples: DataFrame) -> DataFrame:
    """Digests of each conversation, from the formatted strings and spans alone."""
    loss = unescape(F.substr("formatted", F.col("loss_start"), F.col("loss_len")))
    whole = examples.groupBy("conv_id").agg(
        F.max_by("formatted", "example").alias("longest"),
        F.array_join(
            F.transform(F.sort_array(F.collect_list(F.struct("example", loss.alias("x")))), lambda e: e["x"]), ""
        ).alias("taught"),
        F.sum(F.char_length("formatted")).alias("formatted_chars"),
    )
    turns = parsed_turns(F.col("longest"))
    text = F.array_join(F.transform(turns, lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return whole.select(
        "conv_id",
        F.size(turns).cast("long").alias("n_turns"),
        F.sha2(text, 256).alias("turns_sha256"),
        F.char_length("taught").cast("long").alias("loss_chars"),
        F.sha2("taught", 256).alias("loss_sha256"),
        F.col("formatted_chars").cast("long").alias("formatted_chars"),
    )


def op7_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    probe = spark.range(2).select(
        F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"),
        F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(PROBE).alias("text"),
    )
    return read_back(conversation_examples(turns.unionByName(probe)))


_ESCAPED = r"regexp_replace(replace({0}, '\', '\\'), '(<)(\||/?s>|</?SYS>>)|(\[)(/?INST\])', '\1\3\\\2\4', 'g')"

SQL = {
    "op7_chat": f"""
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '{PROBE}' UNION ALL SELECT -1, 1, 'assistant', '{PROBE}'),
s AS (
  SELECT *, length({_ESCAPED.format("text")}) + length(regexp_replace({_ESCAPED.format("role")}, '\\|>', '|\\\\>', 'g')) + 13 AS n
  FROM t),
w AS (
  SELECT *, row_number() OVER o AS i, count(*) OVER (PARTITION BY conv_id) AS m, sum(n) OVER o AS upto
  FROM s WINDOW o AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text ROWS UNBOUNDED PRECEDING))
SELECT conv_id, count(*)::BIGINT AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) AS loss_sha256,
       coalesce(sum(upto) FILTER (role = 'assistant' OR i = m), 0)::BIGINT AS formatted_chars
FROM w GROUP BY conv_id"""
}
