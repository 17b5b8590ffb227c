"""Chat formatting with collapse of cumulative snapshots, in DataFrame functions only (operator 3).

Rolling hashes of turn prefixes (a running exclusive-or of two 64-bit hashes of
place, role and text) name every prefix of every conversation. Of equal
conversations the least id stays; an anti-join then drops each conversation
that is a proper prefix of a longer one; the rest are rendered.

Turns are ordered by turn, role and text. A null role or text equals an empty
one. Rows with a null conversation id form one conversation. Repeated rows are
turns of their own; equal conversations are one. Very long texts are hashed and
rendered whole, other columns are ignored. Marks inside a text are kept as they
are: escaping them is left to the tokenizer, which must read them as plain text.
An empty table gives no conversation.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Fixed values of the rendering: what opens, divides and closes a turn.
OPEN, DIVIDE, CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"
PREFIX = ["n", "h1", "h2"]


def turn_prefixes(turns: DataFrame) -> DataFrame:
    """Return every turn with its place n, the hashes of the prefix it ends, and its conversation's length."""
    clean = turns.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    by_conv = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    so_far = by_conv.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = clean.withColumn("n", F.row_number().over(by_conv).cast("long"))
    hashed = placed.withColumns({"t1": F.xxhash64("n", "role", "text"), "t2": F.xxhash64(F.lit("second"), "text", "role", "n")})
    return hashed.select("conv_id", "n", "role", "text", F.bit_xor("t1").over(so_far).alias("h1"), F.bit_xor("t2").over(so_far).alias("h2"), F.count("*").over(Window.partitionBy("conv_id")).alias("length"))


def maximal_conversations(prefixes: DataFrame) -> DataFrame:
    """Return (conv_id, length) of the conversations that are no proper prefix and no copy of another."""
    whole = prefixes.where("n = length").groupBy(*PREFIX).agg(F.min(F.struct(F.col("conv_id").isNotNull(), "conv_id"))["conv_id"].alias("conv_id"))
    longer = prefixes.where("n < length").select(*PREFIX).distinct()
    return whole.join(longer, PREFIX, "left_anti").select("conv_id", F.col("n").alias("length"))


def format_conversations(turns: DataFrame) -> DataFrame:
    """Return conv_id, n_turns and the rendered text of each maximal conversation."""
    prefixes = turn_prefixes(turns)
    kept = maximal_conversations(prefixes)
    said = prefixes.join(kept, prefixes["conv_id"].eqNullSafe(kept["conv_id"]), "left_semi")
    turn = F.concat(F.lit(OPEN), "role", F.lit(DIVIDE), "text", F.lit(CLOSE))
    lines = F.array_sort(F.collect_list(F.struct("n", turn.alias("line"))))
    return said.groupBy("conv_id").agg(F.count("*").alias("n_turns"), F.array_join(F.transform(lines, lambda t: t["line"]), "").alias("rendered"))
