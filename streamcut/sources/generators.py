"""Synthetic graphs, seeded and reproducible whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..plans.tables import written
from .graphs import undirected

ONE = 4294967296.0


def small_world(spark: SparkSession, n: int, degree: int = 10, p: float = 0.1, seed: int = 42, ids: DataFrame | None = None) -> DataFrame:
    """Ring with `degree` / 2 neighbours ahead, each edge rewired with probability p.  `ids` gives
    the places (id) 0 to n - 1 of a table's rows."""
    ring = (spark.range(n) if ids is None else ids).select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(1), F.lit(max(1, degree // 2)))).alias("o"))
    near = F.pmod(F.col("src") + F.col("o"), F.lit(n))
    far = F.pmod(u32(seed, "far", F.col("src"), F.col("o")), F.lit(n))
    moved = u32(seed, "rewire", F.col("src"), F.col("o")) < int(p * ONE)
    return undirected(ring.select("src", F.when(moved, far).otherwise(near).cast("long").alias("dst")))


def recursive_matrix(spark: SparkSession, scale: int, m: int, quadrants=(0.45, 0.15, 0.15, 0.25), seed: int = 42, ids: DataFrame | None = None) -> DataFrame:
    """Every edge draws a quadrant per level; 2^scale vertices, about m edges.  `ids` gives the
    edges' keys (id) from a table."""
    a, b, c, _ = quadrants
    cuts = [int(x * ONE) for x in (a, a + b, a + b + c)]
    levels = range(1, scale + 1)
    drawn = (spark.range(m) if ids is None else ids).select(*[u32(seed, "rmat", F.col("id"), F.lit(i)).alias(f"x{i}") for i in levels])
    add = lambda bit: sum((F.when(bit(F.col(f"x{i}")), F.lit(1 << (scale - i)).cast("long")).otherwise(0) for i in levels), F.lit(0).cast("long"))
    down, right = add(lambda x: x >= cuts[1]), add(lambda x: ((x >= cuts[0]) & (x < cuts[1])) | (x >= cuts[2]))
    return undirected(drawn.select(down.alias("src"), right.alias("dst")))


def customer_ring(spark: SparkSession, sf: str, degree: int = 10) -> DataFrame:
    """A small world of the customers, in the order of their keys."""
    from ..operators.orders import rank_rows

    keys = spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey").where("c_custkey is not null").distinct()
    ids = rank_rows(keys, ["c_custkey"], "_r").select((F.col("_r") - 1).alias("id"))
    return small_world(spark, keys.count(), degree, ids=ids)


def customer_matrix(spark: SparkSession, sf: str) -> DataFrame:
    """A recursive matrix with an edge for every customer and at least as many vertices as suppliers."""
    suppliers = spark.read.parquet(f"{sf}/supplier.parquet").where("s_suppkey is not null").select("s_suppkey").distinct().count()
    ids = spark.read.parquet(f"{sf}/customer.parquet").where("c_custkey is not null").select(F.col("c_custkey").alias("id"))
    ids = ids.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")))  # a few MB are one task else
    return recursive_matrix(spark, max(1, (suppliers - 1).bit_length()), 0, ids=ids)


def preferential_attachment(spark: SparkSession, n: int, edges_per_vertex: int = 10, closing: float = 0.0, seed: int = 42) -> DataFrame:
    """Each edge of a new vertex copies an end of a uniformly drawn earlier edge.

    Slot 2i is the source of edge i, slot 2i + 1 its target.  A target points at an earlier
    slot; even slots are known, odd ones are followed by repeated joins until all are known.
    With `closing`, an edge instead goes to a neighbour of the vertex's previous target (one
    triangle-closing draw), which gives the clustered power-law graph.
    """
    d = edges_per_vertex
    e = spark.range(d * n).select(F.col("id").alias("i"), F.floor(F.col("id") / d).alias("src")).where("src > 0")
    first = F.col("src") * d  # edges before this vertex
    slot = F.pmod(u32(seed, "slot", F.col("i")) * (1 << 20) + F.pmod(u32(seed, "slot2", F.col("i")), F.lit(1 << 20)), 2 * first)
    e = e.withColumn("slot", slot)
    start = e.select("i", "src", "slot")
    todo = start.withColumn("at", F.col("slot"))
    done = None
    todo = written(todo, "pa")
    for _ in range(64):
        even = todo.where("at % 2 = 0").select("i", "src", F.floor(F.col("at") / 2 / d).cast("long").alias("dst"))
        root = todo.where(f"at % 2 = 1 and at < {2 * d}").select("i", "src", F.lit(0).cast("long").alias("dst"))
        found = written(even.union(root), "pa")
        done = found if done is None else done.union(found)
        odd = todo.where(f"at % 2 = 1 and at >= {2 * d}")
        if odd.isEmpty():
            break
        hop = start.select(F.col("i").alias("j"), F.col("slot").alias("next"))
        todo = written(odd.withColumn("j", F.floor(F.col("at") / 2)).join(hop, "j").select("i", "src", "slot", F.col("next").alias("at")), "pa")
    if closing > 0:
        prev = done.select((F.col("i") + 1).alias("i"), F.col("src").alias("psrc"), F.col("dst").alias("near"))
        adj = done.select(F.col("src").alias("near"), F.col("dst").alias("w")).union(done.select("dst", "src"))
        pick = adj.groupBy("near").agg(F.min(F.struct(u32(seed, "close", F.col("near"), F.col("w")).alias("h"), "w")).alias("b")).select("near", F.col("b.w").alias("w"))
        drawn = done.join(prev, "i", "left").join(pick, "near", "left")
        close = (u32(seed, "tri", F.col("i")) < int(closing * ONE)) & (F.col("psrc") == F.col("src")) & (F.col("w") != F.col("src"))
        done = drawn.select("src", F.when(close, F.col("w")).otherwise(F.col("dst")).alias("dst"))
    return undirected(done.select("src", "dst"))


def clustered_power_law(spark: SparkSession, n: int, edges_per_vertex: int = 10, p: float = 0.1, seed: int = 42) -> DataFrame:
    return preferential_attachment(spark, n, edges_per_vertex, p, seed)
