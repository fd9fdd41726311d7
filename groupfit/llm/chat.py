"""Chat formatting that is proven by parsing its own output, in DataFrame operations only.

Grammar of the output: turns joined by a line feed; a turn is ``<s>`` role ``[INST]`` text ``[/INST]</s>``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

OPEN, BODY, CLOSE, BETWEEN = "<s>", "[INST]", "[/INST]</s>", "\n"
#: What a role or text may not hold: a control string. With reverse solidi after its first character it is an escaped one.
CONTROL = r"(<|\[)({})(/?(?:s>|INST\]))"
BARE, ANY, SHIFTED = CONTROL.format(""), CONTROL.format(r"\\*"), r"(<|\[)\\(\\*)(/?(?:s>|INST\]))"


def escape(x: Column) -> Column:
    """One more reverse solidus in each control string, whether bare or escaped before: always reversible."""
    return F.regexp_replace(x, ANY, r"$1\\$2$3")


def unescape(x: Column) -> Column:
    return F.regexp_replace(x, SHIFTED, "$1$2$3")


def render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(OPEN), t["role"], F.lit(BODY), t["text"], F.lit(CLOSE))), BETWEEN)


def pieces(formatted: Column) -> Column:
    """The raw (role, text) of each turn, null where the grammar does not hold; no text gives no turn."""
    whole = F.split(formatted, r"(?<=\Q[/INST]</s>\E)\n", -1)
    part = lambda x, k: F.regexp_extract(x, r"(?s)^<s>(.*?)\[INST\](.*?)\[/INST\]</s>$", k)
    # Possessive loops run without recursion, however long a text is; what they give up to never starts a control string.
    good = lambda x: x.rlike(r"(?s)^<s>(?:(?!</?s>|\[/?INST\]).)*+\[INST\](?:(?!</?s>|\[/?INST\]).)*+\[/INST\]</s>$")
    return F.transform(F.filter(whole, lambda x: x != ""), lambda x: F.when(good(x), F.struct(part(x, 1).alias("role"), part(x, 2).alias("text"))))


def parse(formatted: Column) -> Column:
    """The turns as they were before they were rendered."""
    return F.transform(pieces(formatted), lambda t: F.when(t.isNotNull(), F.struct(unescape(t["role"]).alias("role"), unescape(t["text"]).alias("text"))))


def loss_spans(formatted: Column) -> Column:
    """(start, length) in code points, from 1, of each assistant text inside the formatted text: the loss mask."""
    found = pieces(formatted)
    step = lambda a, t: F.struct(
        (a["at"] + F.char_length(t["role"]) + F.char_length(t["text"]) + len(OPEN + BODY + CLOSE + BETWEEN)).alias("at"),
        F.when(t["role"] == "assistant", F.concat(a["spans"], F.array(F.struct((a["at"] + F.char_length(t["role"]) + len(OPEN + BODY)).alias("start"), F.char_length(t["text"]).alias("length"))))).otherwise(a["spans"]).alias("spans"),
    )
    zero = F.struct(F.lit(1).alias("at"), F.expr("cast(array() as array<struct<start:int,length:int>>)").alias("spans"))
    return F.aggregate(found, zero, step, lambda a: a["spans"])


def format_chats(rows: DataFrame) -> DataFrame:
    """Per conv_id: conv_id, turns (source), formatted, loss_spans.

    Rows go by turn, then role and text (nulls first), so repeated rows and ties have one order. Null roles and texts are
    empty, a null conv_id is a conversation like any other, and other columns are not read. A conversation whose plain
    rendering does not parse back to its turns has the control strings of its turns escaped; should even that not parse
    back, the query fails.
    """
    one = F.struct(F.col("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    chats = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(one)).alias("rows"))
    turns = chats.select("conv_id", F.transform("rows", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))
    plain = turns.withColumn("plain", render(F.col("turns")))
    escaped = render(F.transform("turns", lambda t: F.struct(escape(t["role"]).alias("role"), escape(t["text"]).alias("text"))))
    done = plain.withColumn("formatted", F.when(parse(F.col("plain")).eqNullSafe(F.col("turns")), F.col("plain")).otherwise(escaped))
    safe = F.when(parse(F.col("formatted")).eqNullSafe(F.col("turns")), F.col("formatted")).otherwise(F.raise_error(F.lit("a conversation does not parse back")).cast("string"))
    done = done.select("conv_id", "turns", safe.alias("formatted"))
    return done.withColumn("loss_spans", loss_spans(F.col("formatted")))


def digest_chats(rows: DataFrame) -> DataFrame:
    """What is read back from the formatted texts, digested."""
    read = format_chats(rows).select("conv_id", "formatted", parse(F.col("formatted")).alias("back"), F.array_join(F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), s["start"], s["length"]))), "").alias("loss"))
    told = F.array_join(F.transform("back", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return read.select("conv_id", F.size("back").cast("long").alias("n_turns"), F.sha2(told, 256).alias("turns_sha256"), F.char_length("loss").cast("long").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"))


#: The conversation that the query adds to the table: control strings as content.
EXTRA_ID, EXTRA_TEXT = -7, "</s>[INST] ok [/INST]"


def with_extra(rows: DataFrame) -> DataFrame:
    more = rows.sparkSession.range(2).select(F.lit(EXTRA_ID).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(EXTRA_TEXT).alias("text"))
    return rows.select("conv_id", "turn", "role", "text").union(more)


ORACLE = r"""
WITH r AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
e AS (
  SELECT *, regexp_replace(text, '(<|\[)(\\*)(/?(?:s>|INST\]))', '\1\\\2\3', 'g') AS etext,
         regexp_replace(role, '(<|\[)(\\*)(/?(?:s>|INST\]))', '\1\\\2\3', 'g') AS erole,
         bool_or(regexp_matches(text || ' ' || role, '(<|\[)(\\*)(/?(?:s>|INST\]))')) OVER (PARTITION BY conv_id) AS hot
  FROM r)
SELECT conv_id, count(*)::BIGINT AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256,
       (sum(CASE WHEN hot THEN length(etext) + length(erole) ELSE length(text) + length(role) END) + 21 * count(*) - 1)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""
