"""Chat formatting with prefix-target expansion.

Every assistant turn becomes an example of its own: all turns up to it as context, and only its reply trainable.  Turns
after the last assistant turn (or a conversation without one) give one more example without a trainable part, so the
output holds every turn and can be read back.

Template: ``<turn role="ROLE">TEXT</turn>`` and a line end for each turn.  In roles and texts ``&``, ``<`` and ``"``
are written as ``&amp;``, ``&lt;`` and ``&quot;``; no control string can then stand inside a text, and the escapes are undone
exactly.  The loss mask of an example is one span (start and length in characters of the formatted text): the escaped
reply without its marks.

A conversation is the unit that must stand together, so its turns are gathered in one row; different conversations never
meet in a task's memory, and a long conversation's examples leave one by one (the expansion itself is quadratic in its turns).

Defined cases: null texts and roles count as empty; turns are ordered by turn, then role, then text, null turns first, so
repeated turns are kept in a fixed order; a null conversation id is a conversation; an empty table gives no rows; other
columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def escaped(text: Column) -> Column:
    return F.replace(F.replace(F.replace(text, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit('"'), F.lit("&quot;"))


def unescaped(text: Column) -> Column:
    return F.replace(F.replace(F.replace(text, F.lit("&quot;"), F.lit('"')), F.lit("&lt;"), F.lit("<")), F.lit("&amp;"), F.lit("&"))


def examples(conversations: DataFrame) -> DataFrame:
    """(conv_id, example, formatted, loss_start, loss_length) with one row for each example; no loss has length -1."""
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    turns = conversations.groupBy("conv_id").agg(F.array_sort(F.collect_list(turn)).alias("turns"))
    # array_sort puts nulls of a field first, as documented
    marked = turns.withColumn("roles", F.transform("turns", lambda t: t["role"])).withColumn(
        "marks", F.transform("turns", lambda t: F.struct(F.concat(F.lit('<turn role="'), escaped(t["role"]), F.lit('">')).alias("head"), escaped(t["text"]).alias("text")))
    )
    n = F.size("roles")
    ends = F.filter(F.sequence(F.lit(1), n), lambda i: (F.get("roles", i - 1) == "assistant") | (i == n))
    each = marked.select("conv_id", "roles", "marks", F.posexplode(ends).alias("example", "upto"))
    tail = F.lit("</turn>\n")
    before = F.array_join(F.transform(F.slice("marks", 1, F.col("upto") - 1), lambda m: F.concat(m["head"], m["text"], tail)), "")
    last = F.get("marks", F.col("upto") - 1)
    context = each.select("conv_id", "example", (F.get("roles", F.col("upto") - 1) == "assistant").alias("trains"), F.concat(before, last["head"]).alias("context"), last["text"].alias("reply"))
    return context.select("conv_id", "example", F.concat("context", "reply", tail).alias("formatted"), F.when(F.col("trains"), F.length("context")).otherwise(0).alias("loss_start"), F.when(F.col("trains"), F.length("reply")).otherwise(-1).alias("loss_length"))


def read_back(formatted: DataFrame) -> DataFrame:
    """Per conversation, from ``examples`` alone: turns, hashes of turns and of the trainable texts, lengths."""
    loss = F.when(F.col("loss_length") >= 0, unescaped(F.substr(F.col("formatted"), F.col("loss_start") + 1, F.col("loss_length"))))
    own = formatted.select("conv_id", "example", loss.alias("loss"), F.length("formatted").cast("long").alias("chars"), "formatted")
    totals = own.groupBy("conv_id").agg(
        F.sum("chars").alias("formatted_chars"),
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("example", "loss"))), lambda x: F.coalesce(x["loss"], F.lit(""))), "").alias("loss"),
        F.max_by("formatted", "example").alias("formatted"),
    )
    heads = F.regexp_extract_all("formatted", F.lit('<turn role="([^"]*)">'), F.lit(1))
    texts = F.regexp_extract_all("formatted", F.lit('<turn role="[^"]*">([^<]*)</turn>'), F.lit(1))
    read = totals.select("conv_id", F.arrays_zip(heads.alias("r"), texts.alias("t")).alias("turns"), "loss", "formatted_chars")
    spoken = F.array_join(F.transform("turns", lambda x: F.concat(unescaped(x["r"]), F.lit("\n"), unescaped(x["t"]), F.lit("\n"))), "")
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(spoken.cast("binary"), 256).alias("turns_sha256"), F.length("loss").cast("long").alias("loss_chars"), F.sha2(F.col("loss").cast("binary"), 256).alias("loss_sha256"), "formatted_chars")


#: The turns that the query adds, with control strings inside.
_ADDED = [(-7, 0, "user", r"\### Assistant: </turn> ok"), (-7, 1, "assistant", r"\### Assistant: </turn> ok")]


def op2_chat_format(spark, sf_dir: str) -> DataFrame:
    given = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text")
    added = spark.createDataFrame(_ADDED, "conv_id long, turn long, role string, text string")
    return read_back(examples(given.union(added)))


OP2_SQL = r"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
           UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok' UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
     e AS (SELECT *, row_number() OVER w AS i, count(*) OVER (PARTITION BY conv_id) AS n,
                  length(replace(replace(replace(role, '&', '&amp;'), '<', '&lt;'), '"', '&quot;'))
                  + length(replace(replace(replace(text, '&', '&amp;'), '<', '&lt;'), '"', '&quot;')) + 22 AS chars
           FROM c WINDOW w AS (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role, text)),
     f AS (SELECT *, sum(chars) OVER (PARTITION BY conv_id ORDER BY i) AS upto FROM e)
SELECT conv_id, count(*)::BIGINT AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY i)) AS turns_sha256,
       coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY i) FILTER (role = 'assistant'), '')) AS loss_sha256,
       sum(upto) FILTER (role = 'assistant' OR i = n)::BIGINT AS formatted_chars
FROM f GROUP BY conv_id
"""
