"""Chat formatting of the conversations that no longer one contains.

A log that saves a conversation after every turn holds each of its prefixes as well. Every turn of a conversation gets
the hash of all turns up to it; a conversation whose last hash is the hash of some turn inside another is a prefix of
that one and goes. What is left is rendered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

OPEN, CLOSE = "<|", "|>"
_PREFIX = ["h1", "h2", "place"]


def _known(turns: DataFrame) -> DataFrame:
    return turns.where("conv_id is not null").select("conv_id", "turn", "role", "text")


def prefix_hashes(turns: DataFrame) -> DataFrame:
    """(conv_id, place, n, h1, h2): for each turn, 128 bits over the roles and texts of the turns up to it.

    A turn's place (from 1) comes from the order of turn, role and text, nulls first; repeated rows count once.
    """
    content = F.struct(F.coalesce("role", F.lit("\x00")), F.coalesce("text", F.lit("\x00")))
    rows = _known(turns).select("conv_id", "turn", "role", F.xxhash64(F.lit(1), content).alias("c1"), F.xxhash64(F.lit(2), content).alias("c2"), F.md5(F.coalesce("text", F.lit("\x00"))).alias("m")).distinct()
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "m")
    placed = rows.withColumn("place", F.row_number().over(order)).withColumn("n", F.count("*").over(Window.partitionBy("conv_id")))
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    hashes = [F.expr(f"bit_xor(xxhash64(place, c{k}))").over(upto).alias(f"h{k}") for k in (1, 2)]
    return placed.select("conv_id", "place", "n", *hashes)


def maximal(turns: DataFrame) -> DataFrame:
    """(conv_id) of the conversations that are a prefix of no other; of equal ones, the least conv_id."""
    hashes = prefix_hashes(turns)
    whole = hashes.where("place = n").groupBy(*_PREFIX).agg(F.min("conv_id").alias("conv_id"))
    inside = hashes.where("place < n").select(*_PREFIX).distinct()
    return whole.join(inside, _PREFIX, "left_anti").select("conv_id")


def _safe(text: Column) -> Column:
    """Text in which no mark of the template can occur."""
    return F.replace(F.coalesce(text, F.lit("")), F.lit(OPEN), F.lit("< |"))


def render(turns: DataFrame) -> DataFrame:
    """(conv_id, n_turns, chat) of all conversations: each turn as <|role|>, its text and <|end|>, a line each.

    A null role is rendered as unknown, a null text as empty; marks of the template within a text are broken up. Turns
    are in the order of prefix_hashes, repeated rows once. Rows without conv_id are left out.
    """
    rows = _known(turns).withColumn("_order", F.struct("turn", "role", F.md5(F.coalesce("text", F.lit("\x00"))).alias("m")))
    lists = rows.groupBy("conv_id").agg(F.array_distinct(F.sort_array(F.collect_list(F.struct("_order", "role", "text")))).alias("turns"))
    line = lambda t: F.concat(F.lit(OPEN), _safe(F.coalesce(t["role"], F.lit("unknown"))), F.lit(f"{CLOSE}\n"), _safe(t["text"]), F.lit(f"\n{OPEN}end{CLOSE}\n"))
    return lists.select("conv_id", F.size("turns").alias("n_turns"), F.array_join(F.transform("turns", line), "").alias("chat"))


def collapse(turns: DataFrame) -> DataFrame:
    """render() of the maximal conversations. No rows give no rows; other columns of turns play no part."""
    return render(_known(turns).join(maximal(turns), "conv_id", "left_semi"))
