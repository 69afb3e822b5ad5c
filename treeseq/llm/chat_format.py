"""Chat formatting, native: prefix-target expansion.

A conversation becomes one formatted string; an example is a prefix of it that ends with an assistant turn, of which only
that reply is trainable. Examples share the string and are kept as offsets into it, so a conversation of n turns costs n
rows, not n copies of its history; `materialise` cuts the texts out where a sink wants them.

Template: `[role]\\n` text `</s>\\n` a turn. Inside roles and texts `&`, `<`, `[` and `]` are written as entities, so no
marker can occur there, and three replacements read them back.

Defined results: rows of a conversation by turn, then role, then text (nulls first); equal rows stay, each as a turn; null
role or text is empty; a null conv_id is one conversation; a conversation without assistant has no example and empty loss;
an empty table gives no rows; other columns are ignored. The digest needs all text of a conversation in one row, which the
contract's hash forces.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Fixed values of the template.
OPEN, AFTER_ROLE, CLOSE = "[", "]\n", "</s>\n"
#: In this order when written, in the opposite order when read.
ESCAPES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&#91;"), ("]", "&#93;"))


def escape(c: Column) -> Column:
    for raw, safe in ESCAPES:
        c = F.replace(c, F.lit(raw), F.lit(safe))
    return c


def unescape(c: Column) -> Column:
    for raw, safe in reversed(ESCAPES):
        c = F.replace(c, F.lit(safe), F.lit(raw))
    return c


def format_conversations(turns: DataFrame) -> DataFrame:
    """conv_id, formatted, targets: array of (no, prompt_end, reply_start, reply_end); offsets are code points from 0."""
    rows = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    # only lengths are taken before the exchange; the written text is made behind it, so that one copy of a text moves
    n, before = F.length(escape(F.col("text"))).cast("long"), F.length(escape(F.col("role"))) + len(OPEN) + len(AFTER_ROLE)
    rows = rows.select("*", n.alias("n"), (n + before + len(CLOSE)).alias("piece_chars"))
    # offsets by a running sum, so that a long conversation costs its turns once; the grouping below needs no second exchange
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    reply_end = F.sum("piece_chars").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - len(CLOSE)
    rows = rows.select("*", (F.row_number().over(order) - 1).alias("no"), reply_end.alias("reply_end"))
    piece = F.concat(F.lit(OPEN), escape(F.col("role")), F.lit(AFTER_ROLE), escape(F.col("text")), F.lit(CLOSE)).alias("piece")
    start = F.col("reply_end") - F.col("n")
    target = F.when(F.col("role") == "assistant", F.struct("no", start.alias("prompt_end"), start.alias("reply_start"), "reply_end"))
    convs = rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("no", piece))).alias("ps"), F.sort_array(F.collect_list(target)).alias("targets"))
    return convs.select("conv_id", F.array_join("ps.piece", "").alias("formatted"), "targets")


def expand(formatted: DataFrame, all_conversations: bool = False) -> DataFrame:
    """One row an assistant turn: its number, where its prompt ends and the code points under its loss mask; columns beside
    `targets` are kept. all_conversations: one without an assistant gives a row of nulls."""
    others = [c for c in formatted.columns if c != "targets"]
    explode = F.explode_outer if all_conversations else F.explode
    return formatted.select(*others, explode("targets").alias("x")).select(*others, "x.*")


def reply(example_text: Column) -> Column:
    """The text under an example's loss mask, still escaped."""
    start, end = F.col("reply_start").cast("int"), F.col("reply_end").cast("int")
    return F.substring(example_text, start + 1, end - start)


def materialise(examples: DataFrame) -> DataFrame:
    """Prompt, completion and the example's text; the loss mask covers [reply_start, reply_end) of the text."""
    part = lambda a, b: F.substring(F.col("formatted"), a + 1, b - a)
    end = F.col("reply_end").cast("int")
    return examples.select("conv_id", "no", part(F.lit(0), F.col("prompt_end").cast("int")).alias("prompt"), reply(F.col("formatted")).alias("completion"), part(F.lit(0), end + len(CLOSE)).alias("text"), "reply_start", "reply_end")


def read_back(formatted: Column) -> Column:
    """The turns of a formatted string, as array of (role, text)."""
    parts = F.filter(F.split(formatted, CLOSE), lambda p: F.length(p) > 0)
    role = lambda p: F.substring_index(p, AFTER_ROLE, 1)
    return F.transform(parts, lambda p: F.struct(unescape(F.substring(role(p), 2, 2**30)).alias("role"), unescape(F.substring(p, F.length(role(p)) + len(AFTER_ROLE) + 1, F.length(p))).alias("text")))


def digest(turns: DataFrame) -> DataFrame:
    """The contract's columns, all of them read from the formatted strings and, for the loss, from the expanded examples."""
    back = format_conversations(turns).select("*", read_back(F.col("formatted")).alias("ts"))
    said = F.array_join(F.transform("ts", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    whole = ["conv_id", "n_turns", "turns_sha256", "formatted_chars"]
    read = back.select("conv_id", "formatted", "targets", F.size("ts").cast("long").alias("n_turns"), F.sha2(said, 256).alias("turns_sha256"), F.length("formatted").cast("long").alias("formatted_chars"))
    # an example's reply is cut out of its string before rows are grouped: what is collected is each reply once
    examples = expand(read, True).select(*whole, F.when(F.col("no").isNotNull(), F.struct("no", reply(F.col("formatted")).alias("reply"))).alias("x"))
    convs = examples.groupBy(*whole).agg(F.sort_array(F.collect_list("x")).alias("xs"))
    loss = convs.select("*", unescape(F.array_join("xs.reply", "")).alias("loss"))
    return loss.select("conv_id", "n_turns", "turns_sha256", F.length("loss").cast("long").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), "formatted_chars", F.size("xs").cast("long").alias("n_examples"))


#: Fixed rows that the contract adds.
PROBE = "</s>[INST] ok [/INST]"


def with_probe(turns: DataFrame) -> DataFrame:
    extra = turns.sparkSession.sql(f"SELECT -7L AS conv_id, 0L AS turn, 'user' AS role, '{PROBE}' AS text UNION ALL SELECT -7L, 1L, 'assistant', '{PROBE}'")
    return turns.select("conv_id", "turn", "role", "text").unionAll(extra)


ORACLE = f"""
WITH t AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
           UNION ALL VALUES (-7, 0, 'user', '{PROBE}'), (-7, 1, 'assistant', '{PROBE}')),
e AS (SELECT *, length(text) + 4 * (length(text) - length(replace(text, '&', ''))) + 3 * (length(text) - length(replace(text, '<', '')))
             + 4 * (2 * length(text) - length(replace(text, '[', '')) - length(replace(text, ']', ''))) AS written FROM t)
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns,
       sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
       CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
       sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
       CAST(sum(written + length(role) + 8) AS BIGINT) AS formatted_chars,
       CAST(count(*) FILTER (role = 'assistant') AS BIGINT) AS n_examples
FROM e GROUP BY conv_id
"""
