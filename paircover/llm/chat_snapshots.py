"""Chat formatting: collapse of cumulative snapshots, then rendering.  DataFrame functions only.

A logger that stores a conversation after each turn leaves many conversations that are prefixes of longer ones.  Each
turn gets a rolling hash of the turns up to it (a running exclusive-or of 128-bit turn hashes that hold the turn's
rank, role and text).  A conversation whose whole hash equals the rolling hash of a longer one at the same rank is a
snapshot and leaves by an anti-join; of equal conversations the smallest id stays.  Both sides of that join hold each
hash once, so a snapshot that a third of all logs share is one row.  What is left is rendered.

Defined results: turns are ordered by turn, role and text with nulls first, and repeated rows count as turns of their
own; a null role is rendered as ``user``, a null text as empty (a null and an empty text are different turns when
conversations are compared); rows with a null id form one conversation of their own; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: The markers of a rendered turn.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"
KEY = ["n", "h1", "h2"]


def _turns(rows: DataFrame) -> DataFrame:
    """Turns with their rank and two 64-bit hashes; ``c`` is the conversation's key, never null."""
    key = F.coalesce(F.concat(F.lit("c"), F.col("conv_id").cast("string")), F.lit("none"))
    order = W.partitionBy("c").orderBy("turn", "role", "text")
    ranked = rows.select(key.alias("c"), "conv_id", "turn", "role", "text").withColumn("n", F.row_number().over(order))
    parts = [F.col("n"), F.col("role").isNull(), F.col("role"), F.col("text").isNull(), F.col("text")]
    digest = F.md5(F.concat_ws("\x1f", *(F.coalesce(p.cast("string"), F.lit("")) for p in parts)))
    half = lambda a: F.conv(F.substring(digest, a, 15), 16, 10).cast("long")
    return ranked.withColumns({"t1": half(1), "t2": half(16)})


def collapse(rows: DataFrame) -> DataFrame:
    """The maximal conversations: key ``c``, ``conv_id``, ``n_turns`` and ``n_copies`` (equal ones, itself included)."""
    turns = _turns(rows).select("c", "conv_id", "n", "t1", "t2")
    so_far = W.partitionBy("c").orderBy("n").rowsBetween(W.unboundedPreceding, W.currentRow)
    rolling = turns.withColumns({"h1": F.expr("bit_xor(t1)").over(so_far), "h2": F.expr("bit_xor(t2)").over(so_far), "after": F.lead("n").over(W.partitionBy("c").orderBy("n"))})
    whole = rolling.where("after is null").groupBy(*KEY).agg(F.min_by(F.struct("c", "conv_id"), F.struct("conv_id", "c")).alias("first"), F.count("*").alias("n_copies"))
    prefixes = rolling.where("after is not null").select(*KEY).distinct()
    return whole.join(prefixes, KEY, "left_anti").select("first.c", "first.conv_id", F.col("n").cast("long").alias("n_turns"), "n_copies")


def render(rows: DataFrame, kept: DataFrame) -> DataFrame:
    """The kept conversations as one text each.  Markers inside a text are broken by a space, so no text can open or close a turn."""
    safe = lambda c, other: F.replace(F.coalesce(c, F.lit(other)), F.lit("<|"), F.lit("< |"))
    turn = F.concat(F.lit(OPEN), safe(F.col("role"), "user"), F.lit("\n"), safe(F.col("text"), ""), F.lit(CLOSE + "\n"))
    turns = _turns(rows).select("c", "n", turn.alias("shown"))
    joined = turns.join(kept, "c")
    texts = F.array_sort(F.collect_list(F.struct("n", "shown")))
    return joined.groupBy("c").agg(F.first("conv_id").alias("conv_id"), F.first("n_turns").alias("n_turns"), F.first("n_copies").alias("n_copies"), F.array_join(F.transform(texts, lambda x: x["shown"]), "").alias("rendered")).drop("c")


def format_chats(rows: DataFrame) -> DataFrame:
    rows = rows.select("conv_id", "turn", "role", "text")
    return render(rows, collapse(rows))
