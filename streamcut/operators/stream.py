"""The vertex stream: who arrives when, with which earlier neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def oriented(arcs: DataFrame, order: DataFrame) -> DataFrame:
    """(t, v, u, tu) of every arc by the arrival of its two ends."""
    there = order.select(F.col("v").alias("src"), "t")
    other = order.select(F.col("v").alias("dst"), F.col("t").alias("tu"))
    return arcs.join(there, "src").join(other, "dst").select("t", F.col("src").alias("v"), F.col("dst").alias("u"), "tu")


def backward_arcs(arcs: DataFrame, order: DataFrame) -> DataFrame:
    """Arcs to earlier neighbours only: all that an arriving vertex can know."""
    return oriented(arcs, order).where("tu < t").select("t", "tu")


def degrees(arcs: DataFrame) -> DataFrame:
    return arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").cast("int").alias("deg"))


def wedges(arcs: DataFrame, order: DataFrame) -> DataFrame:
    """(t, tu, tw): triangles by their latest vertex, tw < tu < t."""
    back = backward_arcs(arcs, order)
    second = back.select("t", F.col("tu").alias("tw"))
    closing = back.select(F.col("t").alias("tu"), F.col("tu").alias("tw"))
    return back.join(second, "t").where("tw < tu").join(closing, ["tu", "tw"], "left_semi").select("t", "tu", "tw")
