"""Sets of depths as the bits of one integer (depths 0 to 61)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .cells import _col, box_key, top_bit


def _bit(depth) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), _col(depth).cast("int"))


def add(mask, depth) -> Column:
    return _col(mask).bitwiseOR(_bit(depth))


def remove(mask, depth) -> Column:
    return _col(mask).bitwiseAND(F.bitwise_not(_bit(depth)))


def contains(mask, depth) -> Column:
    return _col(mask).bitwiseAND(_bit(depth)) != 0


def split(mask, depth) -> tuple[Column, Column]:
    """(depths up to ``depth``, those below it in the tree): what moves to a new parent of that depth, and what stays."""
    upto = F.call_function("shiftleft", F.lit(1).cast("long"), (_col(depth) + 1).cast("int")) - 1
    return _col(mask).bitwiseAND(upto), _col(mask).bitwiseAND(F.bitwise_not(upto))


def merge(a, b) -> Column:
    return _col(a).bitwiseOR(_col(b))


def members(mask) -> Column:
    """The depths of a set, ascending."""
    return F.when(_col(mask) == 0, F.array().cast("array<int>")).otherwise(F.filter(F.sequence(F.lit(0), F.when(_col(mask) == 0, 0).otherwise(top_bit(_col(mask)))), lambda i: contains(mask, i)))


def boxes_of(nodes: DataFrame, spec) -> DataFrame:
    """The boxes in which a node stands in pairs, from its level set: rows (..., levels, x), x any point of the node, to (..., depth, key)."""
    each = nodes.withColumn("depth", F.explode(members("levels")))
    return each.withColumn("key", box_key("x", "depth", spec)).drop("levels", "x")


def of_boxes(sides: DataFrame, *by: str) -> DataFrame:
    """Level set of each key of ``sides`` (columns ``by`` and ``depth``)."""
    return sides.groupBy(*by).agg(F.bit_or(_bit("depth")).alias("levels"))
