"""Live loading with Structured Streaming: interaction graphs and placement as data arrive."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import draw  # noqa: F401  used by workers through State
from ..operators.policies import State
from ..plans.spec import Spec
from ..plans.tables import shared_folder


def events_stream(spark: SparkSession, sf: str) -> DataFrame:
    """The events table read as a stream of files."""
    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet*").option("recursiveFileLookup", "true")
    return raw.parquet(sf).withColumn("ts", F.col("ts").cast("timestamp"))


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there and return what it wrote."""
    spark, root = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/stream-{uuid.uuid4().hex[:12]}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("checkpointLocation", f"{root}/state").outputMode("append").trigger(availableNow=True).start(f"{root}/out")
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{root}/out")
    kept: list[str] = []

    def save(batch: DataFrame, epoch: int) -> None:
        path = f"{root}/out-{epoch}"
        batch.write.mode("overwrite").parquet(path)
        kept[:] = [path]  # complete mode: the last batch is the whole result

    q = stream.writeStream.foreachBatch(save).outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(kept[0])


def tumbling(stream: DataFrame, width: str = "1 day") -> DataFrame:
    """Actions per user and window."""
    return stream.withWatermark("ts", "1 day").groupBy(F.window("ts", width), "user_id").agg(F.count("*").alias("n"))


def sliding(stream: DataFrame, width: str = "1 day", slide: str = "6 hours") -> DataFrame:
    return stream.withWatermark("ts", "1 day").groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("v"))


def sessions(stream: DataFrame, gap: str = "2 hours") -> DataFrame:
    return stream.withWatermark("ts", "1 day").groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame) -> DataFrame:
    """Repeated deliveries of one event within the watermark are dropped."""
    return stream.withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])


def place_by_batches(stream: DataFrame, spec: Spec, n: int) -> DataFrame:
    """A stream of (t, v, nbrs) placed one micro-batch after another: a batch is an epoch of one
    loader, and the look-up so far is its only memory.  A vertex delivered twice keeps its place.
    """
    spark = stream.sparkSession
    root = f"{shared_folder(spark)}/live-{uuid.uuid4().hex[:12]}"
    capacity = spec.capacity(n)
    written: list[str] = []

    def place(batch: DataFrame, epoch: int) -> None:
        path = f"{root}/lookup-{epoch}"
        before = spark.read.parquet(*written) if written else spark.createDataFrame([], "v long, t long, part int")
        new = batch.dropDuplicates(["v"]).join(before.select("v"), "v", "left_anti")
        near = new.select("v", F.explode("nbrs").alias("u"))
        counted = near.join(before.select(F.col("v").alias("u"), "part"), "u").groupBy("v", "part").agg(F.count("*").alias("c"))
        held = counted.groupBy("v").agg(F.map_from_entries(F.collect_list(F.struct("part", "c"))).alias("known"))  # at most k entries
        sizes = dict(map(tuple, before.groupBy("part").count().collect()))
        start = [sizes.get(i, 0) for i in range(spec.k)]

        def fold(pdf: pd.DataFrame) -> pd.DataFrame:
            state, mine, out = State(spec, capacity, sizes=start), {}, []
            for t, v, nbrs, known in pdf.sort_values("t")[["t", "v", "nbrs", "known"]].itertuples(index=False):
                counts = [0] * spec.k
                for p, c in (known or {}).items() if isinstance(known, dict) else (known if known is not None else ()):
                    counts[p] += c
                for u in nbrs:
                    if u in mine:
                        counts[mine[u]] += 1
                mine[v] = state.take(state.choose(counts, len(nbrs), t), len(nbrs))
                out.append((v, t, mine[v]))
            return pd.DataFrame(out, columns=["v", "t", "part"]).astype({"part": "int32"})

        placed = new.join(held, "v", "left").groupBy(F.lit("all")).applyInPandas(fold, "v long, t long, part int")
        placed.write.mode("overwrite").parquet(path)
        written.append(path)

    q = stream.writeStream.foreachBatch(place).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(*written)


def vertex_files(arcs: DataFrame, order: DataFrame, files: int = 10) -> str:
    """(t, v, nbrs) in arrival order, cut into files that a stream reads one after another."""
    spark = arcs.sparkSession
    path = f"{shared_folder(spark)}/vertices-{uuid.uuid4().hex[:12]}"
    rows = order.join(arcs.groupBy(F.col("src").alias("v")).agg(F.collect_list("dst").alias("nbrs")), "v", "left")
    rows = rows.select("t", "v", F.coalesce("nbrs", F.array().cast("array<bigint>")).alias("nbrs"))
    n = order.count()
    for i in range(files):
        lo, hi = i * n // files, (i + 1) * n // files
        rows.where((F.col("t") > lo) & (F.col("t") <= hi)).coalesce(1).write.mode("append").parquet(path)
    return path
