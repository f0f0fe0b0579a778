"""Placements that need no state: closed forms of the position or of the id."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..plans.spec import Spec


def balanced(order: DataFrame, k: int, seed: int = 42, ties: str = "seeded") -> DataFrame:
    """Smallest partition first: arrivals form rounds of k, each round one permutation."""
    i = F.pmod(F.col("t") - 1, F.lit(k))
    if ties == "lowest":
        return order.select("v", "t", i.cast("int").alias("part"))
    turn = F.floor((F.col("t") - 1) / k)
    ranked = F.array_sort(
        F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda p: F.struct((-u32(seed, "tie", turn, p)).alias("d"), p.alias("p")))
    )
    return order.select("v", "t", F.element_at(ranked, (i + 1).cast("int"))["p"].cast("int").alias("part"))


def chunking(order: DataFrame, k: int, capacity: int) -> DataFrame:
    """Contiguous runs of the stream, one partition after the other."""
    return order.select("v", "t", F.floor((F.col("t") - 1) / capacity).cast("int").alias("part"))


def hashing(vs: DataFrame, k: int, fn: str = "mod") -> DataFrame:
    """By id: modulo, md5 or a 64-bit hash; no look-up table is needed to find a vertex."""
    value = {"mod": F.col("v"), "md5": u32(0, "hash", F.col("v")), "xxhash64": F.xxhash64("v")}[fn]
    keep = ["v", *(["t"] if "t" in vs.columns else [])]
    return vs.select(*keep, F.pmod(value, F.lit(k)).cast("int").alias("part"))


def by_metadata(groups: DataFrame, k: int) -> DataFrame:
    """(v, grp) to parts: groups stay whole, the largest go first to the least filled part.

    The number of groups must fit one task; the choice among them is a greedy bin packing.
    """
    sizes = groups.groupBy("grp").agg(F.count("*").alias("m"))

    def fill(pdf):
        load, out = [0] * k, []
        for grp, m in sorted(zip(pdf["grp"], pdf["m"]), key=lambda x: (-x[1], str(x[0]))):
            p = min(range(k), key=lambda i: (load[i], i))
            load[p] += m
            out.append(p)
        order = sorted(range(len(pdf)), key=lambda i: (-pdf["m"].iloc[i], str(pdf["grp"].iloc[i])))
        got = pdf.iloc[order][["grp"]].copy()
        got["part"] = out
        return got

    kind = groups.schema["grp"].dataType.simpleString()
    parts = sizes.groupBy(F.lit("all")).applyInPandas(fill, f"grp {kind}, part int")
    return groups.join(parts, "grp").select("v", "part")


def place(vs_or_order: DataFrame, spec: Spec, n: int) -> DataFrame:
    if spec.heuristic == "balanced":
        return balanced(vs_or_order, spec.k, spec.seed, spec.ties)
    if spec.heuristic == "chunking":
        return chunking(vs_or_order, spec.k, spec.capacity(n))
    return hashing(vs_or_order, spec.k, spec.hash_fn)
