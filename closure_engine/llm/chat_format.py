"""Chat formatting by prefix-target expansion, with built-in functions only.

A turn is written ``### role: text</turn>`` and a line feed.  Inside roles and texts the
escape character and the control strings are replaced by two-character codes, so neither
control string occurs in them and the text can be read back.  Every assistant turn becomes
an example of its own: all turns up to and with it, of which only the reply's text is
trainable.  Where turns follow the last reply, or there is none, one more row without a
trainable part holds the whole conversation, so nothing is lost.

Turns are ordered by (turn, role, text).  Defined results: null text is empty, null role
is an empty role; repeated rows are repeated turns; rows with a null conversation id form one
conversation; other columns are ignored.  The text of all examples of a conversation grows
with the square of its turns, which is what the expansion means.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: fixed format: character or control string, and its code inside texts; the escape character first
CODES = [("\\", "\\s"), ("###", "\\h"), ("</turn>", "\\t"), (": ", "\\c")]
OPEN, MIDDLE, CLOSE = "### ", ": ", "</turn>\n"


def escape(text: Column, codes=CODES[:3]) -> Column:
    for plain, code in codes:
        text = F.replace(text, F.lit(plain), F.lit(code))
    return text


def unescape(text: Column, codes=CODES[:3]) -> Column:
    for plain, code in reversed(codes):
        text = F.replace(text, F.lit(code), F.lit(plain))
    return text


def format_conversations(conversations: DataFrame, target_role: str = "assistant") -> DataFrame:
    """(conv_id, example, n_turns, formatted, loss_start, loss_end): code points from 0, end exclusive.

    ``example`` numbers the rows of a conversation from 0; a row without a trainable part has
    ``loss_start = loss_end``.
    """
    blank = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    turns = conversations.select("conv_id", F.struct(F.col("turn"), blank("role").alias("role"), blank("text").alias("text")).alias("t"))
    whole = turns.groupBy("conv_id").agg(F.sort_array(F.collect_list("t")).alias("turns"))
    head = lambda t: F.concat(F.lit(OPEN), escape(t["role"], CODES), F.lit(MIDDLE))
    lined = whole.select(
        "conv_id",
        F.size("turns").alias("n"),
        F.transform("turns", lambda t: F.concat(head(t), escape(t["text"]), F.lit(CLOSE))).alias("lines"),
        F.transform("turns", lambda t: F.length(escape(t["text"]))).alias("sizes"),
        F.filter(F.transform("turns", lambda t, i: F.when(t["role"] == target_role, i + 1)), lambda i: i.isNotNull()).alias("replies"),
    )
    last = F.when((F.size("replies") > 0) & (F.element_at("replies", -1) == F.col("n")), F.array().cast("array<int>")).otherwise(F.array(-F.col("n")))
    ends = lined.select("conv_id", "lines", "sizes", F.posexplode(F.concat("replies", F.when(F.size("replies") == 0, F.array(-F.col("n"))).otherwise(last))).alias("example", "end"))
    n = F.abs("end")
    text = F.array_join(F.slice("lines", F.lit(1), n), "")
    stop = F.length("formatted") - len(CLOSE)
    return (
        ends.select("conv_id", "example", n.alias("n_turns"), text.alias("formatted"), F.when(F.col("end") > 0, F.element_at("sizes", n)).otherwise(0).alias("loss"))
        .select("conv_id", "example", "n_turns", "formatted", (stop - F.col("loss")).alias("loss_start"), stop.alias("loss_end"))
    )


def read_back(examples: DataFrame) -> DataFrame:
    """(conv_id, n_turns, turns, losses, formatted_chars) parsed from the formatted rows.

    ``turns`` are structs of role and text; ``losses`` the unescaped trainable texts in order.
    """
    loss = unescape(F.expr("substring(formatted, loss_start + 1, loss_end - loss_start)"))
    per = examples.select("conv_id", "example", "formatted", F.when(F.col("loss_end") > F.col("loss_start"), loss).otherwise("").alias("loss"))
    both = per.groupBy("conv_id").agg(F.max_by("formatted", "example").alias("whole"), F.sort_array(F.collect_list(F.struct("example", "loss"))).alias("parts"), F.sum(F.length("formatted").cast("long")).alias("formatted_chars"))
    lines = F.filter(F.split("whole", CLOSE), lambda x: x != "")
    head = lambda x: F.substring_index(x, MIDDLE, 1)
    turn = lambda x: F.struct(
        unescape(F.substr(head(x), F.lit(len(OPEN) + 1)), CODES).alias("role"),
        unescape(F.substr(x, F.length(head(x)) + len(MIDDLE) + 1)).alias("text"),
    )
    return both.select("conv_id", F.transform(lines, turn).alias("turns"), F.transform("parts", lambda p: p["loss"]).alias("losses"), "formatted_chars").withColumn("n_turns", F.size("turns").cast("long"))
