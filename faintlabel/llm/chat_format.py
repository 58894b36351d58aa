"""Chat formatting with Spark expressions only.

A conversation's turns are collected as structs and sorted; adjacent turns of
one role become one block, whose texts are joined by a mark that can be undone.

    <|role|>\n text <|+|> text <|end|>\n
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template. Control strings in a text or role get a backslash after their first character, backslashes are doubled.
CONTROLS = ("<|", "|>", "</s>", "<s>", "[INST]", "[/INST]", "<<SYS>>")
JOINT = "<|+|>"
END = "<|end|>\n"


def escape(c: Column) -> Column:
    c = F.replace(c, F.lit("\\"), F.lit("\\\\"))
    for s in CONTROLS:
        c = F.replace(c, F.lit(s), F.lit(s[0] + "\\" + s[1:]))
    return c


def unescape(c: Column) -> Column:
    for s in reversed(CONTROLS):
        c = F.replace(c, F.lit(s[0] + "\\" + s[1:]), F.lit(s))
    return F.replace(c, F.lit("\\\\"), F.lit("\\"))


def format_conversations(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, formatted, loss): one row per conversation.

    loss is the mask as an array of (start, length) in code points of
    `formatted`, one entry for each assistant turn. Turns are ordered by turn,
    then role and text, so ties have one result; a null turn comes first; null
    role or text counts as empty; rows with a null conversation id are one
    conversation; an empty table gives no rows; other columns are ignored. A
    conversation becomes one row, so a whole conversation has to fit a task.
    """
    row = F.struct(F.col(turn_col).alias("turn"), F.coalesce(F.col(role_col).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    per = turns.groupBy(F.col(conv_col).alias("conv_id")).agg(F.array_sort(F.collect_list(row)).alias("turns"))

    def piece(t: Column, i: Column) -> Column:
        role = t["role"]
        opens = (i == 0) | (F.get("turns", i - 1)["role"] != role)
        closes = (i == F.size("turns") - 1) | (F.get("turns", i + 1)["role"] != role)
        return F.struct(
            F.when(opens, F.concat(F.lit("<|"), escape(role), F.lit("|>\n"))).otherwise(F.lit(JOINT)).alias("before"),
            escape(t["text"]).alias("body"),
            F.when(closes, F.lit(END)).otherwise(F.lit("")).alias("after"),
            (role == "assistant").alias("loss"),
        )

    pieces = per.select("conv_id", F.transform("turns", piece).alias("pieces"))
    text = F.array_join(F.transform("pieces", lambda p: F.concat(p["before"], p["body"], p["after"])), "")

    def add(acc: Column, p: Column) -> Column:
        start = acc["at"] + F.length(p["before"])
        return F.struct((start + F.length(p["body"]) + F.length(p["after"])).alias("at"), F.when(p["loss"], F.concat(acc["spans"], F.array(F.struct(start.alias("start"), F.length(p["body"]).alias("length"))))).otherwise(acc["spans"]).alias("spans"))

    zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans"))
    return pieces.select("conv_id", text.alias("formatted"), F.aggregate("pieces", zero, add, lambda a: a["spans"]).alias("loss"))


def read_back(formatted: Column) -> Column:
    """The turns that a formatted text holds: array of (role, text)."""
    blocks = F.filter(F.split(formatted, r"<\|end\|>\n"), lambda b: b != "")

    def turns(b: Column) -> Column:
        role = unescape(F.substring_index(F.substr(b, F.lit(3)), "|>\n", 1))
        body = F.substr(b, F.length(F.substring_index(b, "|>\n", 1)) + 4)
        return F.transform(F.split(body, r"<\|\+\|>"), lambda t: F.struct(role.alias("role"), unescape(t).alias("text")))

    return F.flatten(F.transform(blocks, turns))


def query(spark, sf_dir: str) -> DataFrame:
    from .common import table

    given = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    ok = "</s>[INST] ok [/INST]"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(ok).alias("text"))
    out = format_conversations(given.unionByName(extra))
    out = out.withColumn("turns", read_back(F.col("formatted")))
    out = out.withColumn("target", F.array_join(F.transform("loss", lambda s: unescape(F.substr("formatted", s["start"] + 1, s["length"]))), ""))
    told = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return out.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(told, 256).alias("turns_sha256"), F.length("target").cast("long").alias("loss_chars"), F.sha2("target", 256).alias("loss_sha256"), F.length("formatted").cast("long").alias("formatted_chars"))


def _sql_escape(c: str) -> str:
    c = f"replace({c}, '\\', '\\\\')"
    for s in CONTROLS:
        c = f"replace({c}, '{s}', '{s[0]}\\{s[1:]}')"
    return c


ORACLE = f"""
WITH t AS (
  SELECT conv_id::BIGINT AS conv_id, turn::BIGINT AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -1, 1, 'assistant', '</s>[INST] ok [/INST]'
), n AS (
  SELECT *, row_number() OVER w AS k, coalesce(lag(role) OVER w <> role, true) AS opens FROM t
  WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)
)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY k)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY k) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(length({_sql_escape("text")}) + CASE WHEN opens THEN length({_sql_escape("role")}) + 5 + {len(END)} ELSE {len(JOINT)} END)::BIGINT AS formatted_chars
FROM n GROUP BY conv_id
"""
