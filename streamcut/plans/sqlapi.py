"""The SQL face: views of a graph, its stream and its look-up, and a one-pass loader as a
table function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..operators.policies import State
from .spec import Spec


@udtf(returnType="v bigint, t bigint, part int")
class PlaceVertices:
    """`place_vertices(TABLE(adj) WITH SINGLE PARTITION ORDER BY (t), k, n, weight)`: one row in,
    one vertex placed; the state lives in the instance."""

    def __init__(self):
        self.state, self.part_of = None, {}

    def eval(self, row, k: int, n: int, weight: str):
        if self.state is None:
            spec = Spec(k=k, heuristic="greedy", weight=weight)
            self.state = State(spec, spec.capacity(n))
        counts = [0] * k
        for u in row["nbrs"] or ():
            if u in self.part_of:
                counts[self.part_of[u]] += 1
        deg = len(row["nbrs"] or ())
        part = self.state.take(self.state.choose(counts, deg, row["t"]), deg)
        self.part_of[row["v"]] = part
        yield row["v"], row["t"], part


def register(spark: SparkSession) -> None:
    spark.udtf.register("place_vertices", PlaceVertices)


def views(arcs: DataFrame, order: DataFrame, lookup: DataFrame | None = None) -> None:
    """Temporary views arcs, vstream (adjacency by arrival) and lookup."""
    arcs.createOrReplaceTempView("arcs")
    adj = arcs.groupBy(F.col("src").alias("v")).agg(F.collect_list("dst").alias("nbrs"))
    order.join(adj, "v", "left").select("t", "v", "nbrs").createOrReplaceTempView("vstream")
    if lookup is not None:
        lookup.createOrReplaceTempView("lookup")


def place_sql(arcs: DataFrame, order: DataFrame, k: int, weight: str = "linear") -> DataFrame:
    spark = arcs.sparkSession
    register(spark)
    views(arcs, order)
    n = order.count()
    return spark.sql(f"SELECT * FROM place_vertices(TABLE(vstream) WITH SINGLE PARTITION ORDER BY (t), {k}, {n}, '{weight}')")
