"""Chat formatting by quotation linking, with DataFrame functions only.

A line's quote level is the number of `>` marks it starts with. Runs of lines of one level are
passages. Passages and the single lines in them are normalised (lower case, white space folded)
and hashed; so are the unquoted text of every message, its paragraphs and its lines. A quoted hash
belongs to the latest earlier message of the conversation that has it; the message of the outermost
level that is found is the one replied to. Replies form threads: a conversation is read by thread
and, within one, in order of turns, so an answer always follows what it answers.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from flexseg.llm.common import cut

MARKS = r"^([\s>]*>)\s?"
#: A line that only announces the quote below it.
ANNOUNCES = r"(?i)^\s*(on|am|le|el)\b.*(wrote|schrieb|écrit|escribió)\s?:\s*$"


def _bound(value: Column, then) -> Column:
    """`then(value)`, with `value` computed once however often `then` refers to it."""
    return F.get(F.transform(F.array(value), then), 0)


def normalised(text: Column) -> Column:
    return F.lower(F.trim(F.regexp_replace(text, r"\s+", " ")))


def _lines(text: Column) -> Column:
    """array<struct<level, text>> of the lines of a text."""

    def one(line: Column) -> Column:
        marks = F.regexp_extract(line, MARKS, 1)
        level = F.length(marks) - F.length(F.translate(marks, ">", ""))
        return F.struct(level.alias("level"), F.when(level > 0, F.regexp_replace(line, MARKS, "")).otherwise(line).alias("text"))

    return F.transform(F.split(F.coalesce(text, F.lit("")), r"\r?\n"), one)


def _unquoted(lines: Column) -> Column:
    """The text of the unquoted lines, without those that announce a quote."""

    def stays(line: Column, at: Column) -> Column:
        below = F.get(lines, at + 1)
        announces = line["text"].rlike(ANNOUNCES) & F.coalesce(below["level"] > 0, F.lit(False))
        return (line["level"] == 0) & ~announces

    kept = F.concat_ws("\n", F.transform(F.filter(lines, stays), lambda x: x["text"]))
    return F.btrim(kept, F.lit(" \t\n\r\f\v"))


def _quotes(lines: Column) -> Column:
    """array<struct<level, rank, text>>: passages (rank 0) and their single lines (rank 1)."""
    last = F.size(lines) - 1
    starts = F.filter(F.sequence(F.lit(0), last), lambda i: (i == 0) | (F.get(lines, i)["level"] != F.get(lines, i - 1)["level"]))

    def cut_at(own: Column) -> Column:
        def passage(start: Column, k: Column) -> Column:
            end = F.coalesce(F.get(own, k + 1), last + 1)
            text = F.concat_ws(" ", F.transform(F.slice(lines, start + 1, end - start), lambda x: x["text"]))
            return F.struct(F.get(lines, start)["level"].alias("level"), F.lit(0).alias("rank"), text.alias("text"))

        return F.transform(own, passage)

    passages = _bound(starts, cut_at)
    single = F.transform(lines, lambda x: F.struct(x["level"].alias("level"), F.lit(1).alias("rank"), x["text"].alias("text")))
    return F.filter(F.concat(passages, single), lambda x: x["level"] > 0)


def linked(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, text, n_quotes, reply_to, thread and chat of every message.

    `text` is the message without quotes, `chat` that text between its role's marks, `n_quotes`
    the number of quoted passages, `reply_to` the turn replied to (null if no quote is found) and
    `thread` the turn at which the thread begins. Read a conversation ordered by thread, turn.
    Null texts are empty; a message with a null conv_id or turn is linked with nothing and is
    its own thread. Rows that repeat a turn are kept; a quote can stand for any of them.
    """
    rows = messages.select("conv_id", "turn", "role", F.col("text").alias("__text"))
    rows = rows.withColumn("__lines", _lines(F.col("__text")))
    rows = rows.withColumn("text", _bound(F.col("__lines"), _unquoted)).withColumn("__quotes", _bound(F.col("__lines"), _quotes))
    rows = rows.withColumn("n_quotes", F.size(F.filter("__quotes", lambda x: x["rank"] == 0)).cast("long")).drop("__lines", "__text")
    keyed = rows.where("conv_id IS NOT NULL AND turn IS NOT NULL")

    quoted = keyed.where("n_quotes > 0").select("conv_id", "turn", F.explode("__quotes").alias("q"))
    quoted = quoted.select("conv_id", "turn", "q.level", "q.rank", normalised(F.col("q.text")).alias("t")).where("t <> ''")
    quoted = cut(quoted.select("conv_id", "turn", "level", "rank", F.sha1("t").alias("h"), F.lit(None).cast("long").alias("has")).distinct())
    talks = quoted.select("conv_id").distinct()
    parts = F.concat(F.array("text"), F.split("text", r"\n\s*\n"), F.split("text", r"\n"))
    units = keyed.join(talks, "conv_id", "left_semi").select("conv_id", "turn", F.explode(F.array_distinct(F.transform(parts, normalised))).alias("t")).where("t <> ''")
    units = units.select("conv_id", "turn", F.lit(0).alias("level"), F.lit(-1).alias("rank"), F.sha1("t").alias("h"), F.col("turn").cast("long").alias("has")).distinct()

    # One pass over each passage's uses in order of turns finds the latest earlier owner.
    earlier = Window.partitionBy("conv_id", "h").orderBy("turn").rangeBetween(Window.unboundedPreceding, -1)
    found = units.unionByName(quoted).withColumn("owner", F.max("has").over(earlier)).where("rank >= 0 AND owner IS NOT NULL")
    choice = F.struct(F.col("level"), F.col("rank"), (-F.col("owner")).alias("late"))
    replies = cut(found.groupBy("conv_id", "turn").agg((-F.min(choice)["late"]).alias("reply_to")))

    top = replies.select("conv_id", "turn", F.col("reply_to").alias("up"))
    while True:
        above = top.select("conv_id", F.col("turn").cast("long").alias("up"), F.col("up").alias("further"))
        top = cut(top.join(above, ["conv_id", "up"], "left").select("conv_id", "turn", F.coalesce("further", "up").alias("up"), F.col("further").isNotNull().alias("moved")))
        if top.where("moved").isEmpty():
            break
        top = top.drop("moved")
    threads = replies.join(top.select("conv_id", "turn", F.col("up").alias("top")), ["conv_id", "turn"])
    role = F.coalesce("role", F.lit("user"))
    return rows.join(threads, ["conv_id", "turn"], "left").select(
        "conv_id", "turn", "role", "text", "n_quotes", "reply_to",
        F.coalesce("top", F.col("turn").cast("long")).alias("thread"),
        F.concat(F.lit("<|"), role, F.lit("|>\n"), F.col("text"), F.lit("\n<|end|>\n")).alias("chat"),
    )
