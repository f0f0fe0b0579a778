"""Ordered loaders: one exact loader, or many that share a look-up table in growing epochs."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import Spec
from ..plans.tables import written
from . import buffered, stateless
from .policies import Bigness, State
from .stream import backward_arcs, degrees, oriented, wedges

PLACED = "v long, t long, part int"


def big_threshold(order_deg: DataFrame, spec: Spec) -> float:
    """Degrees above this are high."""
    rule = spec.big
    if rule.kind in ("fixed", "running_mean"):  # the latter is kept by the loader itself
        return float(rule.x)
    if rule.kind == "quantile":
        return float(order_deg.agg(F.percentile_approx("deg", rule.x, 10_000)).first()[0] or 0)
    return rule.x * float(order_deg.agg(F.avg("deg")).first()[0] or 0)


def _arrivals(batches: Iterator[pa.RecordBatch], names: list[str]):
    """(t, v, deg, rows) of each arrival from rows sorted by t; rows are the other columns."""
    now, head, rows = None, None, []
    for batch in batches:
        cols = [batch.column(i).to_pylist() for i in range(batch.num_columns)]
        for t, v, deg, *more in zip(*cols):
            if t != now:
                if now is not None:
                    yield (*head, rows)
                now, head, rows = t, (t, v, deg), []
            if more and more[0] is not None:
                rows.append(tuple(more))
    if now is not None:
        yield (*head, rows)


def choose(state: State, near: dict[int, int], deg: int, t: int, closed, big: bool) -> int:
    """The part of one arrival, from its earlier neighbours by part."""
    heuristic = state.spec.heuristic
    if heuristic == "greedy" or (heuristic == "balance_big" and not big):
        return state.greedy_near(near, deg)
    counts = [0] * state.k
    for part, c in near.items():
        counts[part] = c
    return state.choose(counts, deg, t, closed, big)


def _exact_fold(spec: Spec, capacity: int, edge_capacity: int, threshold: float, keep: int = 4096):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state, big = State(spec, capacity, edge_capacity), Bigness(spec, threshold)
        part_of: list[int] = [-1]
        out = []
        for t, v, deg, rows in _arrivals(batches, []):
            near: dict[int, int] = {}
            closed = None
            for r in rows:
                if r[1] is None:
                    part = part_of[r[0]]
                    near[part] = near.get(part, 0) + 1
            if spec.heuristic == "triangles":
                closed = [0] * spec.k
                for a, b in rows:
                    if b is not None and part_of[a] == part_of[b]:
                        closed[part_of[a]] += 1
            part = state.take(choose(state, near, deg, t, closed, big(deg)), deg)
            part_of.append(part)
            out.append((v, t, part))
            if len(out) >= keep:
                yield _placed(out)
                out = []
        yield _placed(out)

    return run


def _placed(rows: list[tuple]) -> pa.RecordBatch:
    v, t, part = zip(*rows) if rows else ((), (), ())
    return pa.RecordBatch.from_arrays([pa.array(v, pa.int64()), pa.array(t, pa.int64()), pa.array(part, pa.int32())], names=["v", "t", "part"])


def _stream_rows(arcs: DataFrame, order: DataFrame, spec: Spec) -> DataFrame:
    """(t, v, deg, tu, tw): arrivals with their earlier neighbours and, for triangles, wedges."""
    known = order.join(degrees(arcs), "v", "left").select("t", "v", F.coalesce("deg", F.lit(0)).alias("deg"))
    back = backward_arcs(arcs, order).select("t", "tu", F.lit(None).cast("long").alias("tw"))
    if spec.heuristic == "triangles":
        back = back.union(wedges(arcs, order))
    return known.join(back, "t", "left").select("t", "v", "deg", "tu", "tw")


def fold_exact(arcs: DataFrame, order: DataFrame, spec: Spec) -> DataFrame:
    """One loader: arrivals in order in one task, which keeps one number per placed vertex.

    This is the definition of the methods and serves graphs that one loader can stream; for
    larger ones use `fold_epochs`.
    """
    n, total = order.count(), arcs.count() if spec.balance == "edges" else 0
    deg = order.join(degrees(arcs), "v", "left").select(F.coalesce("deg", F.lit(0)).alias("deg"))
    needs = spec.heuristic in ("balance_big", "prefer_big", "avoid_big")
    threshold = big_threshold(deg, spec) if needs else float("inf")
    capacity = spec.capacity(n)
    if spec.heuristic in ("prefer_big", "avoid_big", "nibble"):
        rows = order.join(degrees(arcs), "v", "left").join(
            oriented(arcs, order).select("t", F.col("tu")), "t", "left"
        ).select("t", "v", F.coalesce("deg", F.lit(0)).alias("deg"), "tu", F.lit(None).cast("long").alias("tw"))
        fold = buffered.fold(spec, capacity, threshold)
    else:
        rows = _stream_rows(arcs, order, spec)
        fold = _exact_fold(spec, capacity, spec.edge_capacity(total), threshold)
    return rows.repartition(1).sortWithinPartitions("t", "tu").mapInArrow(fold, PLACED)


def _epoch_bounds(n: int, first: int, growth: float) -> list[int]:
    ends, size = [], float(first)
    while not ends or ends[-1] < n:
        ends.append(min(n, int(size)))
        size = max(size + 1, size * (1 + growth))
    return ends


def _epoch_fold(spec: Spec, capacity: int, edge_capacity: int, threshold: float, sizes, loads, room_of, loaders: int):
    def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
        loader = int(key[0])
        state = State(spec, capacity, edge_capacity, sizes, loads, room_of[loader] if room_of else None)
        big = Bigness(spec, threshold, sum(sizes), sum(loads))
        start = list(sizes)
        part_at: dict[int, int] = {}
        out = []
        heads = pdf[pdf["kind"] == 0].sort_values("t")
        known: dict[int, list[tuple[int, int]]] = {}
        inner: dict[int, list[int]] = {}
        for t, kind, a, b in zip(*(pdf[c].tolist() for c in ("t", "kind", "a", "b"))):
            if kind == 1:
                known.setdefault(t, []).append((a, b))
            elif kind == 2:
                inner.setdefault(t, []).append(a)
        for t, v, deg in zip(heads["t"].tolist(), heads["a"].tolist(), heads["b"].tolist()):
            near = dict(known.get(t, ()))
            for tu in inner.get(t, ()):
                part = part_at.get(tu, -1)
                if part >= 0:
                    near[part] = near.get(part, 0) + 1
            true_sizes = list(state.sizes)
            if loaders > 1:  # the others are taken to fill up alike
                state.sizes = [min(capacity, s + (loaders - 1) * (s - s0)) for s, s0 in zip(true_sizes, start)]
            part = choose(state, near, deg, t, None, big(deg))
            state.sizes = true_sizes
            if part >= 0:
                state.take(part, deg)
            part_at[t] = part
            out.append((v, t, part))
        return pd.DataFrame(out, columns=["v", "t", "part"]).astype({"part": "int32"})

    return run


def fold_epochs(arcs: DataFrame, order: DataFrame, spec: Spec, loaders: int = 4, first: int = 256, growth: float = 1.0) -> DataFrame:
    """Loaders in parallel that share only the look-up table.

    The stream is cut into epochs that grow by `growth`; an epoch into one contiguous stretch
    per loader.  Neighbours placed in earlier epochs are counted with a join and a sum;
    neighbours in a loader's own stretch are seen in its task; neighbours in other loaders'
    stretches of the epoch are not seen.  Free places are divided among the loaders, so no
    partition overfills without any locking; a vertex that finds no place of its loader's
    share waits for the end of the epoch.  One loader in one epoch is the exact fold.
    """
    if spec.heuristic in ("triangles", "prefer_big", "avoid_big", "nibble"):
        raise ValueError(f"{spec.heuristic} needs the exact loader")
    n, total = order.count(), arcs.count()
    capacity, edge_capacity = spec.capacity(n), spec.edge_capacity(total)
    head = written(order.join(degrees(arcs), "v", "left").select("t", "v", F.coalesce("deg", F.lit(0)).alias("deg")), "heads")
    threshold = big_threshold(head, spec) if spec.heuristic == "balance_big" else float("inf")
    ends = _epoch_bounds(n, first if loaders > 1 else n, growth)
    epoch_of = lambda c: sum((F.when(c > e, 1).otherwise(0) for e in ends[:-1]), F.lit(0))
    back = backward_arcs(arcs, order).withColumn("epoch", epoch_of(F.col("t")))
    path = written(back, "backward", "epoch")  # an epoch reads its own folder alone
    sizes, loads = [0] * spec.k, [0] * spec.k
    pieces: list[DataFrame] = []
    begin = 0
    for e, end in enumerate(ends):
        many = loaders if e else 1
        lo, width = begin, max(1, end - begin)
        loader_of = lambda c, lo=lo, width=width, many=many: F.floor((c - 1 - lo) * many / F.lit(width))
        part_heads = head.where((F.col("t") > lo) & (F.col("t") <= end))
        mine = path.where(F.col("epoch") == e)
        rows = part_heads.select("t", F.lit(0).alias("kind"), F.col("v").alias("a"), F.col("deg").cast("long").alias("b"))
        inner = mine.where((F.col("tu") > lo) & (loader_of(F.col("tu")) == loader_of(F.col("t"))))
        rows = rows.union(inner.select("t", F.lit(2), "tu", F.lit(0).cast("long")))
        if pieces:
            lookup = reduce(DataFrame.union, pieces).select(F.col("t").alias("tu"), "part")
            counted = mine.where(F.col("tu") <= lo).join(lookup, "tu").groupBy("t", "part").agg(F.count("*").alias("c"))
            rows = rows.union(counted.select("t", F.lit(1), F.col("part").cast("long"), "c"))
        room = None
        if many > 1:
            free = [capacity - s for s in sizes]
            room = [[(j + 1) * f // many - j * f // many for f in free] for j in range(many)]
        fold = _epoch_fold(spec, capacity, edge_capacity, threshold, list(sizes), list(loads), room, many)
        placed = written(rows.withColumn("loader", loader_of(F.col("t")).cast("int")).groupBy("loader").applyInPandas(fold, PLACED), "placed")
        waiting = placed.where("part < 0")
        late = waiting.count()
        done = placed.where("part >= 0")
        stat = done.join(head.select("t", "deg"), "t").groupBy("part").agg(F.count("*"), F.sum("deg"))
        for p, c, d in stat.collect():  # k rows
            sizes[p] += c
            loads[p] += d
        if late:
            rest = rows.join(waiting.select("t"), "t", "left_semi").where("kind < 2").withColumn("loader", F.lit(0))
            again = _epoch_fold(spec, capacity, edge_capacity, threshold, list(sizes), list(loads), None, 1)
            seated = written(rest.groupBy("loader").applyInPandas(again, PLACED), "placed")
            for p, c, d in seated.join(head.select("t", "deg"), "t").groupBy("part").agg(F.count("*"), F.sum("deg")).collect():
                sizes[p] += c
                loads[p] += d
            pieces.append(seated)
        pieces.append(done)
        begin = end
    return reduce(DataFrame.union, pieces)


def place(arcs: DataFrame, order: DataFrame, spec: Spec, mode: str = "exact", loaders: int = 1, **more) -> DataFrame:
    """(v, t, part) of every vertex of `order` under `spec`."""
    if spec.heuristic in ("balanced", "chunking", "hashing"):
        return stateless.place(order, spec, order.count() if spec.heuristic == "chunking" else 0)
    return fold_exact(arcs, order, spec) if mode == "exact" else fold_epochs(arcs, order, spec, loaders, **more)
