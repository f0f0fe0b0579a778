"""PageRank on a layout: one message per arc, or one combined message per part and target.

The layout is kept on disk: arcs and ranks are tables bucketed by part, so what a part needs of
itself is read in place.  Arcs within a part and arcs between parts are separate tables; only
messages of the latter cross an exchange, and the exchange shrinks with the cut.
"""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.tables import shared_folder, written

#: Runtime settings under which tables bucketed by part join on (part, vertex) without an
#: exchange, whatever their size.
COLOCATED = {
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.autoBroadcastJoinThreshold": "-1",
    "spark.sql.adaptive.autoBroadcastJoinThreshold": "-1",
    "spark.sql.sources.bucketing.autoBucketedScan.enabled": "false",
}


@contextmanager
def colocated(spark: SparkSession):
    """`COLOCATED` for the time of the block; what was set before comes back."""
    before = {k: spark.conf.get(k, None) for k in COLOCATED}
    try:
        for k, v in COLOCATED.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def slots(spark: SparkSession, k: int) -> list[int]:
    """For each part a number that Spark's hash deals to the bucket of that part, so that parts
    and buckets are one to one."""
    upto = 40 * k + 200
    while True:
        found = spark.range(upto).select(F.pmod(F.hash(F.col("id").cast("int")), F.lit(k)).alias("b"), "id").groupBy("b").agg(F.min("id").alias("s"))
        rows = dict(map(tuple, found.collect()))  # k rows
        if len(rows) == k:
            return [int(rows[p]) for p in range(k)]
        upto *= 4


class Layout:
    """Arcs and vertices of a directed graph on the parts of a look-up, bucketed by part."""

    def __init__(self, arcs_dir: DataFrame, lookup: DataFrame, k: int):
        self.spark, self.k = arcs_dir.sparkSession, k
        self.name = f"layout_{uuid.uuid4().hex[:12]}"
        slot = F.element_at(F.array(*map(F.lit, slots(self.spark, k))), F.col("part") + 1)
        seats = written(lookup.select("v", slot.alias("part")), "seats")
        out = arcs_dir.groupBy("src").agg(F.count("*").alias("out"))
        a = seats.select(F.col("v").alias("src"), F.col("part").alias("src_part")).join(out, "src")
        b = seats.select(F.col("v").alias("dst"), F.col("part").alias("dst_part"))
        laid = written(arcs_dir.join(a, "src").join(b, "dst").select("src", "dst", "out", "src_part", "dst_part"), "laid")
        self.n = seats.count()
        self.local = self.put("local", laid.where("src_part = dst_part").select(F.col("src_part").alias("part"), "src", "dst", "out"), "src")
        self.remote = self.put("remote", laid.where("src_part <> dst_part").select(F.col("src_part").alias("part"), "src", "dst", "out", "dst_part"), "src")
        self.vertices = self.put("vertices", seats, "v")

    def put(self, tag: str, df: DataFrame, by: str) -> DataFrame:
        """`df` as a table with one bucket per part, sorted by vertex inside."""
        name = f"{self.name}_{tag}"
        path = f"{shared_folder(self.spark)}/{name}"
        df.repartition(self.k, "part").write.bucketBy(self.k, "part").sortBy(by).option("path", path).saveAsTable(name)
        return self.spark.table(name)


def messages(layout: Layout, ranks: DataFrame, mode: str) -> DataFrame:
    """(part, v, c): what arrives at each vertex from other parts."""
    held = ranks.select("part", F.col("v").alias("src"), "rank")
    sent = layout.remote.join(held, ["part", "src"]).select("part", "dst_part", "dst", (F.col("rank") / F.col("out")).alias("c"))
    if mode == "combiner":
        sent = sent.groupBy("part", "dst_part", "dst").agg(F.sum("c").alias("c"))
    sent = sent.select("dst_part", "dst", "c").repartition(layout.k, "dst_part")
    return sent.groupBy("dst_part", "dst").agg(F.sum("c").alias("c")).select(F.col("dst_part").alias("part"), F.col("dst").alias("v"), "c")


def iterate(layout: Layout, iterations: int = 5, damping: float = 0.85, mode: str = "combiner") -> DataFrame:
    """(v, rank) after `iterations`; uniform start, dangling mass spread evenly."""
    n = layout.n
    ranks = layout.vertices.select("part", "v", F.lit(1.0 / n if n else 0.0).alias("rank"))
    tag = uuid.uuid4().hex[:6]
    with colocated(layout.spark):
        for i in range(iterations):
            held = ranks.select("part", F.col("v").alias("src"), "rank")
            inner = layout.local.join(held, ["part", "src"]).groupBy("part", F.col("dst").alias("v")).agg(F.sum(F.col("rank") / F.col("out")).alias("c0"))
            got = layout.vertices.join(inner, ["part", "v"], "left").join(messages(layout, ranks, mode), ["part", "v"], "left")
            got = got.select("part", "v", (F.coalesce("c0", F.lit(0.0)) + F.coalesce("c", F.lit(0.0))).alias("c"))
            got = layout.put(f"{tag}_{i}", got, "v")
            lost = 1.0 - float(got.agg(F.sum("c")).first()[0] or 0.0)
            ranks = got.select("part", "v", (F.lit((1 - damping) / n) + F.lit(damping) * (F.col("c") + F.lit(lost / n))).alias("rank"))
    return ranks.select("v", "rank")


def pagerank(
    arcs_dir: DataFrame, lookup: DataFrame, k: int, iterations: int = 5, damping: float = 0.85, mode: str = "combiner",
) -> DataFrame:
    """(v, rank) on the layout that `lookup` gives.

    Per-arc messages cross the exchange to the target's part before they are summed; combined
    ones are summed within the source's part first.  Ranks are the same.
    """
    return iterate(Layout(arcs_dir, lookup, k), iterations, damping, mode)
