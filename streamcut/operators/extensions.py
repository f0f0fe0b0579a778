"""Beyond one pass: restreaming, machine trees, hypergraphs, choice of a heuristic."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import Spec, named
from .loader import fold_exact, place
from .orders import order_by_partition
from .policies import State


def restream(arcs: DataFrame, prev: DataFrame, spec: Spec, passes: int = 1, extra: DataFrame | None = None) -> DataFrame:
    """Place again in the order of an earlier result; vertices of `extra` (v) come last."""
    lookup = prev
    for _ in range(passes):
        if extra is not None:
            end = lookup.agg(F.max("t")).first()[0] or 0
            late = extra.join(lookup.select("v"), "v", "left_anti").select("v", (F.col("v") + end + 1).alias("t"), F.lit(spec.k).alias("part"))
            lookup = lookup.select("v", "t", "part").union(late)
        lookup = place(arcs, order_by_partition(lookup), spec)
    return lookup


def place_tree(arcs: DataFrame, order: DataFrame, branching: list[int], spec: Spec) -> DataFrame:
    """Racks, then machines, then cores: each level splits the parts of the one above.

    The slack per level is the root of the whole, so that the leaves respect it.
    """
    slack = 100 * ((1 + spec.slack_pct / 100) ** (1 / len(branching)) - 1)
    level = spec.with_(slack_pct=int(slack))
    lookup = order.select("v", "t", F.lit(0).alias("part"))
    for k in branching:
        parts = [r[0] for r in lookup.select("part").distinct().collect()]  # at most the machines above
        out = None
        for p in sorted(parts):
            mine = lookup.where(F.col("part") == p).select("v", "t")
            inner = arcs.join(mine.select(F.col("v").alias("src")), "src", "left_semi").join(mine.select(F.col("v").alias("dst")), "dst", "left_semi")
            from .orders import rank_rows

            again = rank_rows(mine.withColumnRenamed("t", "_t"), ["_t"])
            got = place(inner.select("src", "dst"), again.select("v", "t"), level.with_(k=k)).select("v", (F.col("part") + p * k).alias("part"))
            got = mine.join(got, "v").select("v", "t", "part")
            out = got if out is None else out.union(got)
        lookup = out
    return lookup


def place_hyper(pins: DataFrame, order: DataFrame, spec: Spec) -> DataFrame:
    """(hedge, v) pins: the score of a part is the vertex's hyperedges that already touch it."""
    n = order.count()
    capacity = spec.capacity(n)

    def fold(batches):
        state, touched, out, now, mine = State(spec, capacity), {}, [], None, []

        def put():
            counts = [sum(1 for h in mine if i in touched.get(h, ())) for i in range(spec.k)]
            part = state.take(state.greedy(counts, len(mine)), len(mine))
            for h in mine:
                touched.setdefault(h, set()).add(part)
            out.append((now[1], now[0], part))

        for batch in batches:
            for t, v, h in zip(*(batch.column(i).to_pylist() for i in range(3))):
                if now is None or t != now[0]:
                    if now is not None:
                        put()
                    now, mine = (t, v), []
                if h is not None:
                    mine.append(h)
        if now is not None:
            put()
        v, t, part = zip(*out) if out else ((), (), ())
        yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()), pa.array(t, pa.int64()), pa.array(part, pa.int32())], names=["v", "t", "part"])

    rows = order.join(pins.select("v", "hedge").distinct(), "v", "left").select("t", "v", "hedge")
    return rows.repartition(1).sortWithinPartitions("t", "hedge").mapInArrow(fold, "v long, t long, part int")


def connectivity(pins: DataFrame, lookup: DataFrame) -> DataFrame:
    """Sum over hyperedges of the parts they touch, less one each."""
    spread = pins.join(lookup.select("v", "part"), "v").groupBy("hedge").agg(F.countDistinct("part").alias("p"))
    return spread.agg(F.sum(F.col("p") - 1).cast("long").alias("connectivity"), F.count("*").alias("hyperedges"))


def choose_heuristic(avg_deg: float, max_deg: int, clustering: float, order_kind: str) -> str:
    """Name of the method to use, from graph features: near-regular sparse graphs in a search
    order keep their locality by chunks; all else goes to the linear penalty."""
    mesh_like = max_deg <= 4 * avg_deg and avg_deg <= 8
    if mesh_like and order_kind in ("bfs", "dfs", "natural"):
        return "chunking"
    return "ldg" if clustering < 0.9 else "balance_big"


def place_chosen(arcs: DataFrame, order: DataFrame, k: int, order_kind: str) -> tuple[str, DataFrame]:
    from .measures import clustering, degree_stats

    stats, tri = degree_stats(arcs).first(), clustering(arcs).first()
    name = choose_heuristic(stats["avg_deg"] or 0.0, stats["max_deg"] or 0, tri["clustering"] or 0.0, order_kind)
    return name, place(arcs, order, named(name, k))


def offline_from(arcs: DataFrame, order: DataFrame, spec: Spec) -> DataFrame:
    """A one-pass placement as the start of an offline improvement."""
    from .offline import refine

    start = fold_exact(arcs, order, spec)
    return refine(start, arcs, spec.k, spec.capacity(order.count()))
