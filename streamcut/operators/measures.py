"""Cost and accuracy of a placement.  All are sums over one or two joins with the look-up."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def with_parts(edges: DataFrame, lookup: DataFrame) -> DataFrame:
    """(src, dst, p1, p2): every edge with the parts of its ends."""
    a = lookup.select(F.col("v").alias("src"), F.col("part").alias("p1"))
    b = lookup.select(F.col("v").alias("dst"), F.col("part").alias("p2"))
    return edges.join(a, "src").join(b, "dst")


def cut(edges: DataFrame, lookup: DataFrame) -> DataFrame:
    """One row: cut, edges, cut_frac (null without edges).  `edges` holds every edge once."""
    both = with_parts(edges, lookup)
    crossing = F.sum((F.col("p1") != F.col("p2")).cast("long"))
    return both.agg(
        F.coalesce(crossing, F.lit(0)).cast("long").alias("cut"),
        F.count("*").alias("edges"),
        F.round(F.avg((F.col("p1") != F.col("p2")).cast("double")), 6).alias("cut_frac"),
    )


def sizes(lookup: DataFrame, k: int) -> DataFrame:
    """(part, vertices) of all k parts, empty ones included."""
    parts = lookup.sparkSession.range(k).select(F.col("id").cast("int").alias("part"))
    filled = lookup.groupBy("part").agg(F.count("*").alias("vertices"))
    return parts.join(filled, "part", "left").select("part", F.coalesce("vertices", F.lit(0)).alias("vertices"))


def imbalance(lookup: DataFrame, k: int) -> DataFrame:
    """Largest size over the even share, less 1."""
    return sizes(lookup, k).agg(F.round(F.max("vertices") * k / F.sum("vertices") - 1, 6).alias("imbalance"))


def edge_loads(arcs: DataFrame, lookup: DataFrame, k: int) -> DataFrame:
    """(part, load): arcs by the part of their source."""
    own = arcs.join(lookup.select(F.col("v").alias("src"), "part"), "src").groupBy("part").agg(F.count("*").alias("load"))
    return sizes(lookup, k).select("part").join(own, "part", "left").select("part", F.coalesce("load", F.lit(0)).alias("load"))


def edge_imbalance(arcs: DataFrame, lookup: DataFrame, k: int) -> DataFrame:
    return edge_loads(arcs, lookup, k).agg(F.round(F.max("load") * k / F.sum("load") - 1, 6).alias("edge_imbalance"))


def random_bound(k: int) -> float:
    """Cut fraction of a random placement."""
    return (k - 1) / k


def gain(heuristic: float, offline: float, random: float) -> float | None:
    """Share of the possible improvement over a random cut; None where there is none."""
    return None if random == offline else (random - heuristic) / (random - offline)


def gain_column(h, off, rnd):
    return F.when(rnd != off, (rnd - h) / (rnd - off))


def gain_summary(results: DataFrame) -> DataFrame:
    """Mean gain per heuristic, one column per order."""
    return results.groupBy("heuristic").pivot("ordering", ["bfs", "dfs", "random"]).agg(F.round(100 * F.avg("gain"), 1))


def gain_by_family(results: DataFrame) -> DataFrame:
    """Mean gain by family and heuristic, with totals."""
    return results.rollup("family", "heuristic").agg(F.round(100 * F.avg("gain"), 1).alias("gain"), F.count("*").alias("runs"))


def messages_naive(arcs_dir: DataFrame, lookup: DataFrame) -> DataFrame:
    """Messages with one per arc: arcs that cross parts."""
    return with_parts(arcs_dir, lookup).agg(F.coalesce(F.sum((F.col("p1") != F.col("p2")).cast("long")), F.lit(0)).alias("messages"))


def messages_combined(arcs_dir: DataFrame, lookup: DataFrame) -> DataFrame:
    """Messages with a combiner: distinct (part of the source, target) with the target elsewhere."""
    crossing = with_parts(arcs_dir, lookup).where("p1 <> p2").select("p1", "dst").distinct()
    return crossing.agg(F.count("*").alias("messages"))


def part_pairs(edges: DataFrame, lookup: DataFrame) -> DataFrame:
    """Traffic between parts, with all totals (cube)."""
    return with_parts(edges, lookup).cube("p1", "p2").agg(F.count("*").alias("edges"))


def timing_summary(timings: DataFrame) -> DataFrame:
    """(method, seconds) to mean and standard deviation."""
    return timings.groupBy("method").agg(F.avg("seconds").alias("mean"), F.stddev_samp("seconds").alias("std"), F.count("*").alias("runs"))


def reduction(before: float, after: float) -> float:
    return 1 - after / before


def first_edge_position(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Arrival at which the first edge closes: about the root of n in a random sparse stream."""
    a = order.select(F.col("v").alias("src"), F.col("t").alias("t1"))
    b = order.select(F.col("v").alias("dst"), F.col("t").alias("t2"))
    return edges.join(a, "src").join(b, "dst").agg(F.min(F.greatest("t1", "t2")).alias("first_edge"))


def edge_length(edges: DataFrame, order: DataFrame) -> DataFrame:
    """How far apart the ends of edges arrive: mean, largest."""
    a = order.select(F.col("v").alias("src"), F.col("t").alias("t1"))
    b = order.select(F.col("v").alias("dst"), F.col("t").alias("t2"))
    span = F.abs(F.col("t1") - F.col("t2"))
    return edges.join(a, "src").join(b, "dst").agg(F.round(F.avg(span), 6).alias("mean_length"), F.max(span).alias("max_length"))


def cut_curve(edges: DataFrame, lookup: DataFrame, block: int = 100) -> DataFrame:
    """Cut fraction as the stream advances, by blocks of arrivals."""
    a = lookup.select(F.col("v").alias("src"), F.col("part").alias("p1"), F.col("t").alias("t1"))
    b = lookup.select(F.col("v").alias("dst"), F.col("part").alias("p2"), F.col("t").alias("t2"))
    done = edges.join(a, "src").join(b, "dst").select(
        F.floor((F.greatest("t1", "t2") - 1) / block).alias("block"), (F.col("p1") != F.col("p2")).cast("long").alias("x")
    )
    blocks = done.groupBy("block").agg(F.sum("x").alias("cut"), F.count("*").alias("m"))  # few rows: one per block
    upto = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, 0)
    return blocks.select("block", F.round(F.sum("cut").over(upto) / F.sum("m").over(upto), 6).alias("cut_frac"))


def conductance(arcs: DataFrame, members: DataFrame) -> DataFrame:
    """Arcs that leave a vertex set over the smaller of the two volumes."""
    inside = members.select(F.col("v").alias("src"), F.lit(1).alias("a"))
    other = members.select(F.col("v").alias("dst"), F.lit(1).alias("b"))
    marked = arcs.join(inside, "src", "left").join(other, "dst", "left")
    mine = F.sum(F.when(F.col("a") == 1, 1).otherwise(0))
    leaving = F.sum(F.when((F.col("a") == 1) & F.col("b").isNull(), 1).otherwise(0))
    return marked.agg(F.round(leaving / F.least(mine, F.count("*") - mine), 6).alias("conductance"))


def clustering(arcs: DataFrame) -> DataFrame:
    """Triangles (each once), wedges, and the share of closed wedges.

    Arcs point from lower to higher degree, which keeps the wedges of hubs small.
    """
    deg = arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    ends = arcs.join(deg.select(F.col("v").alias("src"), F.col("d").alias("d1")), "src").join(
        deg.select(F.col("v").alias("dst"), F.col("d").alias("d2")), "dst"
    )
    up = ends.where((F.col("d1") < F.col("d2")) | ((F.col("d1") == F.col("d2")) & (F.col("src") < F.col("dst")))).select("src", "dst")
    second = up.select("src", F.col("dst").alias("w"))
    closing = up.select(F.col("src").alias("dst"), F.col("dst").alias("w"))
    tri = up.join(second, "src").join(closing, ["dst", "w"]).agg(F.count("*").alias("triangles"))
    wedge = deg.agg(F.coalesce(F.sum(F.col("d") * (F.col("d") - 1) / 2), F.lit(0)).cast("long").alias("wedges"))
    return tri.crossJoin(wedge).select("triangles", "wedges", F.round(3 * F.col("triangles") / F.col("wedges"), 6).alias("clustering"))


def degree_stats(arcs: DataFrame) -> DataFrame:
    deg = arcs.groupBy("src").agg(F.count("*").alias("d"))
    return deg.agg(
        F.count("*").alias("vertices"), F.min("d").alias("min_deg"), F.max("d").alias("max_deg"), F.round(F.avg("d"), 6).alias("avg_deg")
    )


def tail_exponent(arcs: DataFrame, least: int = 2) -> DataFrame:
    """Maximum-likelihood exponent of the degree tail from `least` on."""
    deg = arcs.groupBy("src").agg(F.count("*").alias("d")).where(F.col("d") >= least)
    return deg.agg(F.round(1 + F.count("*") / F.sum(F.log(F.col("d") / F.lit(least - 0.5))), 6).alias("exponent"))


def work_per_vertex(arcs: DataFrame) -> DataFrame:
    """Look-ups that a greedy loader does: the arcs to earlier neighbours, half of all."""
    return arcs.agg((F.count("*") / 2).cast("long").alias("lookups"), F.countDistinct("src").alias("vertices"))


def catalog_row(edges: DataFrame, name: str, family: str) -> DataFrame:
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v"))
    return edges.agg(F.count("*").alias("edges")).crossJoin(ends.agg(F.countDistinct("v").alias("vertices"))).select(
        F.lit(name).alias("name"), F.lit(family).alias("family"), "vertices", "edges"
    )


def predicted_shuffle_bytes(messages: int, row_bytes: int = 16) -> int:
    return messages * row_bytes


def shuffle_written(spark) -> int:
    """Shuffle bytes that all tasks of this application have written up to now; the difference
    around a step is what the step moved."""
    context = spark.sparkContext._jsc.sc()
    context.listenerBus().waitUntilEmpty()
    found = context.statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size()))


def shuffle_bytes(event_log: str) -> int:
    """Shuffle bytes written by all tasks of a JSON event log."""
    import json

    total = 0
    with open(event_log) as f:
        for line in f:
            e = json.loads(line)
            if e.get("Event") == "SparkListenerTaskEnd":
                total += e.get("Task Metrics", {}).get("Shuffle Write Metrics", {}).get("Shuffle Bytes Written", 0)
    return total
