"""The comparison grid as one Spark job: a task per graph, order and run.

A task holds one graph, draws the order, and places the stream with every heuristic and every k on
it, so all methods see the same order.  The graphs are numbered, sorted and packed once (4 bytes an
arc); the tasks get the packed blocks and keep them as arrays.  They run `operators/Grid.java`, which
the compiler that Spark brings along makes on the driver: thousands of placements of millions of
vertices, one after the other in their nature, take too long in Python.  `Held` is the same in Python
and what the tests hold it against.  The compared graphs are those that one task can hold (2^31 arcs
at most), as the offline partitioner that gives the lower line must hold them too.
"""

from __future__ import annotations

import hashlib
import math
import tempfile
import zipfile
from collections import deque
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.rng import draw
from ..operators import buffered, measures
from ..operators.loader import choose
from ..operators.orders import rank_rows
from ..operators.pagerank import slots
from ..operators.policies import Bigness, State
from .schema import RESULT
from .spec import Spec, named
from .tables import written


class Held:
    """One graph in a task: vertices in id order, neighbours by place, edges as two arrays."""

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        self.ids = np.unique(np.concatenate((src, dst)))
        self.a, self.b = np.searchsorted(self.ids, src), np.searchsorted(self.ids, dst)
        n = len(self.ids)
        ends, others = np.concatenate((self.a, self.b)), np.concatenate((self.b, self.a))
        by = np.lexsort((others, ends))
        self.deg = np.bincount(ends, minlength=n)
        cuts = np.cumsum(self.deg)[:-1]
        self.near = [x.tolist() for x in np.split(others[by], cuts)] if n else []

    def components(self) -> list[int]:
        comp = [-1] * len(self.ids)
        for root in range(len(self.ids)):  # ids ascend, so a root is its component's least vertex
            if comp[root] < 0:
                comp[root], todo = root, [root]
                while todo:
                    for w in self.near[todo.pop()]:
                        if comp[w] < 0:
                            comp[w] = root
                            todo.append(w)
        return comp

    def order(self, kind: str, seed: int) -> list[int]:
        """Places in arrival order, as `streamcut.operators.orders` gives them."""
        ids = self.ids.tolist()
        if kind == "natural":
            return list(range(len(ids)))
        if kind == "random":
            return sorted(range(len(ids)), key=lambda i: (hashlib.md5(f"{seed}:{ids[i]}".encode()).hexdigest(), ids[i]))
        comp, roots = self.components(), {}
        for i, c in enumerate(comp):
            key = (draw(seed, "root", ids[i]), ids[i], i)
            if c not in roots or key < roots[c]:
                roots[c] = key
        lot = [draw(seed, None, v) for v in ids]
        out, seen = [], bytearray(len(ids))
        for c in sorted(roots, key=lambda c: (draw(seed, "comp", ids[c]), ids[c])):
            root = roots[c][2]
            if kind == "bfs":
                todo = deque([root])
                seen[root] = 1
                while todo:
                    v = todo.popleft()
                    out.append(v)
                    for w in sorted(self.near[v], key=lambda x: (lot[x], x)):
                        if not seen[w]:
                            seen[w] = 1
                            todo.append(w)
            else:
                todo = [root]
                while todo:
                    v = todo.pop()
                    if not seen[v]:
                        seen[v] = 1
                        out.append(v)
                        todo += [w for w in sorted(self.near[v], key=lambda x: (lot[x], x), reverse=True) if not seen[w]]
        return out

    def placed(self, order: list[int], spec: Spec) -> np.ndarray:
        """Part of each place, by the rules of the exact loader."""
        n, k = len(order), spec.k
        capacity, edge_capacity = spec.capacity(n), spec.edge_capacity(2 * len(self.a))
        out = np.zeros(n, np.int64)
        if spec.heuristic == "hashing":
            value = self.ids if spec.hash_fn == "mod" else np.array([draw(0, "hash", v) for v in self.ids.tolist()])
            return value % k
        if spec.heuristic == "chunking":
            out[order] = np.arange(n) // capacity
            return out
        mean = spec.big.x * float(self.deg.mean()) if n else 0.0
        threshold = {"mean": mean, "fixed": spec.big.x, "running_mean": spec.big.x}.get(spec.big.kind)
        if threshold is None:
            threshold = float(np.quantile(self.deg, spec.big.x, method="inverted_cdf"))
        at = np.zeros(n, np.int64)
        at[order] = np.arange(1, n + 1)
        if spec.heuristic in ("prefer_big", "avoid_big", "nibble"):
            near = [()] + [[int(at[w]) for w in self.near[v]] for v in order]
            load = buffered.place_lists(spec, capacity, threshold, [None, *order], [0, *(int(self.deg[v]) for v in order)], near)
            out[order] = load.part_of[1:]
            return out
        state, big, parts = State(spec, capacity, edge_capacity), Bigness(spec, threshold), [-1] * n
        sets = [set(x) for x in self.near] if spec.heuristic == "triangles" else None
        for t, v in enumerate(order, 1):
            near: dict[int, int] = {}
            held = []
            for w in self.near[v]:
                p = parts[w]
                if p >= 0:
                    near[p] = near.get(p, 0) + 1
                    held.append(w)
            closed = None
            if sets is not None:
                closed = [0] * k
                for i, x in enumerate(held):
                    for y in held[:i]:
                        if parts[x] == parts[y] and y in sets[x]:
                            closed[parts[x]] += 1
            deg = int(self.deg[v])
            parts[v] = state.take(choose(state, near, deg, t, closed, big(deg)), deg)
        return np.array(parts, np.int64)

    def cut(self, parts: np.ndarray) -> int:
        return int((parts[self.a] != parts[self.b]).sum())


#: The nibble search in the grid: its cost grows with the buffer's edges, steps and tries.
NIBBLE = {"buffer": 256, "steps": 20, "tries": 4}
CELL = "g int, heuristic string, ordering string, k int, run int, cut long, edges long, cut_frac double, imbalance double"
#: Levels of the offline partitioner that have a state of its generator; each takes 5 % off the vertices.
LEVELS = 400
_made: dict[str, tuple[str, object]] = {}


def _task_class(spark: SparkSession):
    """The class of `Grid.java`, compiled once per session, and sent to the executors as a jar."""
    app = spark.sparkContext.applicationId
    if app not in _made:
        jvm = spark._jvm
        compiler = jvm.org.codehaus.janino.SimpleCompiler()
        compiler.cook((Path(buffered.__file__).parent / "Grid.java").read_text())
        jar = f"{tempfile.mkdtemp(prefix='streamcut-')}/grid.jar"
        with zipfile.ZipFile(jar, "w") as z:
            for entry in compiler.getBytecodes().entrySet():
                z.writestr(entry.getKey().replace(".", "/") + ".class", bytes(entry.getValue()))
        spark.sparkContext._jsc.addJar(jar)
        _made[app] = compiler.getClassLoader().loadClass("streamcut.Grid").getConstructors()[0]
    return _made[app]


def _by_task(rows: DataFrame, plan: str, schema: str) -> DataFrame:
    """What the tasks of `Grid.java` make of each partition by the plan."""
    spark = rows.sparkSession
    task = spark.sparkContext._gateway.new_array(spark._jvm.java.lang.Object, 1)
    task[0] = plan
    encoder = spark._jvm.org.apache.spark.sql.Encoders.row(spark._jvm.org.apache.spark.sql.types.StructType.fromDDL(schema))
    return DataFrame(rows._jdf.mapPartitions(_task_class(spark).newInstance(task), encoder), spark)


def grown(vs: DataFrame, es: DataFrame, k: int, capacity: int, seed: int) -> DataFrame:
    """(v, part): the best of eight seeded greedy-growth partitions of a weighted graph (v, w) and
    (src, dst, m), which one task holds; `offline._grow` is the same in Python."""
    plan = "\t".join(map(str, ("grow", vs.count(), es.count(), k, capacity, seed)))
    rows = vs.select(F.col("v").alias("src"), F.lit(None).cast("long").alias("dst"), F.col("w").alias("m")).union(es.select("src", "dst", "m"))
    rows = rows.repartition(1).sortWithinPartitions(F.col("dst").isNotNull(), "src")
    return _by_task(rows, plan, "v long, part int")


_BLOCK = "g int, block long, arcs long, ranks binary, ids binary, degs binary, near binary"


def _packed(batches):
    """Blocks of arcs (g, rank, id, neighbour's rank) sorted by (g, rank, neighbour): vertices with
    how many arcs they have in the block, and the neighbours."""
    from pyspark import TaskContext

    block = TaskContext.get().partitionId() << 33
    names = [x.split()[0] for x in _BLOCK.split(", ")]
    for batch in batches:
        g, rank, ids, near = (c.to_numpy() for c in batch.columns)
        ends = np.flatnonzero(np.diff(g)) + 1
        for a, z in zip([0, *ends], [*ends, len(g)]):
            if a == z:
                continue
            first = np.flatnonzero(np.diff(rank[a:z], prepend=-1))
            degs = np.diff(np.append(first, z - a))
            row = [int(g[a]), block, z - a, rank[a:z][first].astype("<i4").tobytes(), ids[a:z][first].astype("<i8").tobytes(), degs.astype("<i4").tobytes(), near[a:z].astype("<i4").tobytes()]
            kinds = [pa.int32(), pa.int64(), pa.int64()] + [pa.binary()] * 4
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, kinds)], names=names)
            block += 1


def packed(spark: SparkSession, graphs: list[DataFrame]) -> DataFrame:
    """The graphs (edges once each) as blocks of arcs, with the graph's sizes and the block's place:
    g, block, vertices, arcs, at, ranks, ids, degs, near.  Vertices are numbered by id from 0."""
    edges = None
    for g, df in enumerate(graphs):
        one = df.select(F.lit(g).alias("g"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
        edges = one if edges is None else edges.union(one)
    arcs = edges.union(edges.select("g", "dst", "src"))
    ranked = written(rank_rows(arcs.select("g", F.col("src").alias("v")).distinct(), ["g", "v"]), "grid-ranks")
    sizes = {g: (n, first) for g, n, first in ranked.groupBy("g").agg(F.count("*"), F.min("t")).collect()}  # a row per graph
    first = F.create_map(*[F.lit(x) for g, (_, t) in sizes.items() for x in (g, t)])
    rank = ranked.select("g", "v", (F.col("t") - first[F.col("g")]).cast("int").alias("r"))
    both = arcs.join(rank.select("g", F.col("v").alias("dst"), F.col("r").alias("near")), ["g", "dst"])
    both = both.join(rank.select("g", F.col("v").alias("src"), F.col("r").alias("rank")), ["g", "src"]).select("g", "rank", F.col("src").alias("id"), "near")
    tasks = max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
    blocks = both.repartitionByRange(tasks, "g", "rank", "near").sortWithinPartitions("g", "rank", "near").mapInArrow(_packed, _BLOCK)
    blocks = written(blocks, "grid-blocks")
    upto = F.sum("arcs").over(Window.partitionBy("g").orderBy("block").rowsBetween(Window.unboundedPreceding, 0))
    places = blocks.select("g", "block", "arcs").withColumn("at", upto - F.col("arcs"))  # a row per 10,000 arcs
    places = places.withColumn("total", F.sum("arcs").over(Window.partitionBy("g"))).select("block", "at", "total")
    vertices = F.create_map(*[F.lit(x) for g, (n, _) in sizes.items() for x in (g, n)])[F.col("g")].cast("int")
    out = blocks.join(F.broadcast(places), "block").select("g", "block", vertices.alias("vertices"), F.col("total").alias("arcs"), "at", "ranks", "ids", "degs", "near")
    return written(out, "grid-packed")


def _states(seed: int) -> str:
    """States of the generator that shuffles each level of the offline partitioner."""
    out = []
    for turn in range(1, LEVELS + 1):
        now = np.random.default_rng(draw(seed, "coarsen", turn)).bit_generator.state["state"]
        for x in (now["state"], now["inc"]):
            out += [np.uint64(x >> 64).astype(np.int64), np.uint64(x & (2**64 - 1)).astype(np.int64)]
    return " ".join(map(str, out))


def place_line(name: str, run: int, spec: Spec) -> str:
    """What `place_cells` is to place with in the lanes of a run."""
    if spec.balance != "vertices" or spec.ties != "seeded" or spec.degenerate != "greedy" or spec.weight == "power":
        raise ValueError("the grid places by vertices, with seeded ties, and none, linear or exp weights")
    buffer = spec.buffer or "-"
    fields = ("place", spec.k, run, name, spec.heuristic, spec.weight, spec.slack_pct, spec.seed, spec.hash_fn, spec.big.kind, spec.big.x)
    return "\t".join(map(str, (*fields, buffer, spec.steps, spec.tries, spec.phi)))


def place_cells(spark: SparkSession, graphs: dict[str, tuple[str, DataFrame]], lanes: list[tuple], lines: list[str]) -> DataFrame:
    """(graph, family, heuristic, ordering, k, run, cut, edges, cut_frac, imbalance) of what `lines`
    place in `lanes` (graph, order, run, one method or none), a task each."""
    if not lanes:
        raise ValueError("nothing to place")
    at = {name: g for g, name in enumerate(graphs)}
    numbers = slots(spark, len(lanes))  # a partition each
    plan = [" ".join(repr(math.exp(-x)) for x in range(64)), *lines]
    plan += ["\t".join(map(str, ("lane", n, kind, run, *([only] if only else [])))) for n, (_, kind, run, only) in zip(numbers, lanes)]
    where = spark.createDataFrame([(at[lane[0]], n) for n, lane in zip(numbers, lanes)], "g int, lane int")
    blocks = packed(spark, [df for _, df in graphs.values()]).join(F.broadcast(where), "g")
    rows = blocks.select("g", "lane", "block", "vertices", "arcs", "at", "ranks", "ids", "degs", "near").repartition(len(lanes), "lane")
    cells = written(_by_task(rows, "\n".join(plan), CELL), "cells")
    pick = lambda values: F.element_at(F.array(*map(F.lit, values)), F.col("g") + 1)
    return cells.select(pick(list(graphs)).alias("graph"), pick([f for f, _ in graphs.values()]).alias("family"), *[c for c in cells.columns if c != "g"])


def run_cells(
    spark: SparkSession, graphs: dict[str, tuple[str, DataFrame]], heuristics: tuple[str, ...], kinds=("bfs", "dfs", "random"), ks=(4,),
    runs=(1,), slack: int = 5, offline_runs=(1,), once: tuple[str, ...] = (), split: bool = False, offline_of=None,
) -> DataFrame:
    """One row per (graph, heuristic, order, k, run) with cut, balance and gain.

    `graphs` gives (family, edges once each); heuristics in `once` run for the first run only;
    with `split` every heuristic has a task of its own; offline runs are made for the graphs in
    `offline_of`, for all if not given.  The gain is the share of the way from a random cut to the
    best of the offline runs.
    """
    lanes = []
    for name in graphs:
        some = heuristics if split else [""]
        lanes += [(name, "offline", run, "") for run in offline_runs if offline_of is None or name in offline_of]
        lanes += [(name, kind, run, h) for kind in kinds for run in runs for h in some]
    lanes.sort(key=lambda lane: (lane[1] != "offline", lane[2]))  # the longest begin first: offline ones, and first runs, which do all
    lines = ["\t".join(map(str, ("offline", k, run, slack, _states(run)))) for run in offline_runs for k in ks]
    for name in heuristics:
        for run in runs:
            if name in once and run > 1:
                continue
            for k in ks:
                spec = named(name, k, slack_pct=slack, seed=run)
                lines.append(place_line(name, run, spec.with_(**NIBBLE) if name == "nibble" else spec))
    cells = place_cells(spark, graphs, lanes, lines)
    best = cells.where("heuristic = 'offline'").groupBy("graph", "k").agg(F.min("cut_frac").alias("best"))
    rnd = (F.col("k") - 1) / F.col("k")
    gains = cells.join(F.broadcast(best), ["graph", "k"], "left").withColumn("gain", measures.gain_column(F.col("cut_frac"), F.col("best"), rnd))
    return gains.select("graph", "family", "heuristic", "ordering", "k", "run", "cut", "edges", "cut_frac", "imbalance", "best", "gain")


__all__ = ["Held", "grown", "packed", "place_cells", "place_line", "run_cells", "RESULT"]
