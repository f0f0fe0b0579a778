"""The comparison grid and the other experiment workloads, as result rows."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..operators import measures, orders
from ..operators.extensions import offline_from, restream
from ..operators.loader import fold_epochs, place
from ..operators.offline import offline_multilevel, refine
from ..operators.pagerank import Layout, iterate
from ..operators.stateless import by_metadata
from ..sources import generators, graphs
from .cells import place_cells, place_line, run_cells
from .spec import Spec, named
from .tables import written

ALL = (
    "avoid_big", "balanced", "prefer_big", "chunking", "dg", "edg", "erg", "et", "nibble", "hashing", "ldg", "lrg", "lt", "rg",
    "balance_big", "t",
)


def prepared(edges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(edges, arcs, vertices), written once for all methods."""
    edges = written(edges, "edges")
    arcs = written(graphs.normalise(edges), "arcs")
    return edges, arcs, written(graphs.vertices(arcs), "vertices")


def make_order(kind: str, arcs: DataFrame, vs: DataFrame, seed: int) -> DataFrame:
    made = {
        "random": lambda: orders.order_random(vs, seed),
        "bfs": lambda: orders.order_bfs(arcs, vs, seed, "exact"),
        "dfs": lambda: orders.order_dfs(arcs, vs, seed),
        "natural": lambda: orders.order_natural(vs),
    }[kind]()
    return written(made, "order")


def grid(
    spark: SparkSession, named_edges: dict[str, DataFrame | tuple], heuristics=ALL, kinds=("bfs", "dfs", "random"), ks=(4,), runs=(1,), slack: int = 5,
) -> DataFrame:
    """One row per (graph, heuristic, order, k, run); every method sees the same order.

    Graphs come as edges once each, or as `prepared` gives them.  The lower line is the partitioner
    on tables; the methods are placed side by side in tasks."""
    cells = [(name, kind, run, h) for name in named_edges for kind in kinds for run in runs for h in heuristics]
    lines = [place_line(h, run, named(h, k, slack_pct=slack, seed=run)) for h in heuristics for run in runs for k in ks]
    made = {name: e if isinstance(e, tuple) else prepared(e) for name, e in named_edges.items()}
    placed = place_cells(spark, {name: ("", edges) for name, (edges, _, _) in made.items()}, cells, lines)
    best = []
    for name, (edges, arcs, vs) in made.items():
        for k in ks:
            c = measures.cut(edges, offline_multilevel(arcs, vs, Spec(k=k, slack_pct=slack))).first()["cut_frac"]
            best.append((name, k, c, measures.random_bound(k)))
    lower = spark.createDataFrame(best, "graph string, k int, off double, rnd double")
    frac = F.round("cut_frac", 6)
    gain = measures.gain_column(frac, F.col("off"), F.col("rnd")).alias("gain")
    rows = placed.join(F.broadcast(lower), ["graph", "k"])
    return rows.select("graph", "heuristic", "ordering", "k", "run", "cut", "edges", frac.alias("cut_frac"), "imbalance", gain)


#: The grid's settings in the paper: parts, orders, repeats.
GRID_KS, GRID_KINDS, GRID_RUNS = (2, 4, 8, 16), ("bfs", "dfs", "random"), (1, 2, 3, 4, 5)
#: Methods without a buffer, which the size curve compares; a single fold of a large graph each.
UNBUFFERED = ("balanced", "chunking", "dg", "edg", "erg", "et", "hashing", "hashing_md5", "ldg", "lrg", "lt", "rg", "balance_big", "t")


def synthetic(spark: SparkSession, n: int = 1000, degree: int = 10) -> dict[str, tuple[str, DataFrame]]:
    """The four generated graphs with n vertices and the same number of edges per vertex."""
    scale = max(1, (n - 1).bit_length())
    made = {
        "pref_attach": generators.preferential_attachment(spark, n, degree),
        "recursive_matrix": generators.recursive_matrix(spark, scale, n * degree),
        "small_world": generators.small_world(spark, n, degree),
        "power_cluster": generators.clustered_power_law(spark, n, degree),
    }
    return {name: ("synthetic", written(e, name)) for name, e in made.items()}


def full_grid(spark: SparkSession, graphs_of: dict[str, tuple[str, DataFrame]], runs=GRID_RUNS) -> DataFrame:
    """All methods on all graphs, orders, numbers of parts and repeats."""
    return run_cells(spark, graphs_of, (*ALL, "hashing_md5"), GRID_KINDS, GRID_KS, runs, once=("nibble",))


def figure(spark: SparkSession, name: str, family: str, edges: DataFrame, k: int, runs=(1, 2, 3)) -> DataFrame:
    """Mean cut of every method and order on one graph, beside the random and the offline line."""
    cells = run_cells(spark, {name: (family, edges)}, (*ALL, "hashing_md5"), GRID_KINDS, (k,), runs, once=("nibble",))
    return cells.groupBy("graph", "heuristic", "ordering").agg(
        F.round(F.avg("cut_frac"), 6).alias("cut_frac"), F.round(F.avg("gain"), 6).alias("gain"), F.lit((k - 1) / k).alias("random_cut"),
        F.round(F.max("best"), 6).alias("offline_cut"),
    )


def size_scaling(
    spark: SparkSession, sizes=(1000, 10_000, 20_000, 30_000, 50_000, 100_000, 200_000), k: int = 4, degree: int = 10, offline_upto: int = 50_000,
) -> DataFrame:
    """Cut against size on small-world graphs of one degree in breadth-first order."""
    made = {f"small_world_{n}": ("synthetic", generators.small_world(spark, n, degree)) for n in sizes}
    some = {f"small_world_{n}" for n in sizes if n <= offline_upto}
    return run_cells(spark, made, UNBUFFERED, ("bfs",), (k,), (1,), split=True, offline_of=some)


def k_scaling(spark: SparkSession, n: int = 50_000, ks=(2, 4, 8, 16, 32, 64), edges_per_vertex: int = 10) -> DataFrame:
    """Cut against the number of parts on a clustered power-law graph in breadth-first order."""
    made = {f"power_cluster_{n}": ("synthetic", written(generators.clustered_power_law(spark, n, edges_per_vertex), "pl"))}
    some = ("balanced", "chunking", "dg", "edg", "hashing_md5", "ldg", "lrg", "rg", "balance_big")
    return run_cells(spark, made, some, ("bfs",), ks, (1,), split=True)


LAYOUTS = ("hashing_md5", "ldg_edges")


def pagerank_runs(edges_dir: DataFrame, k: int, repeats: int = 1, slack: int = 2, iterations: int = 5, kind: str = "natural") -> DataFrame:
    """Hashing by md5 against edge-balanced linear greedy: cut, messages of both
    kinds, seconds to place and to lay out, seconds and shuffle bytes of each run."""
    spark = edges_dir.sparkSession
    arcs_dir = written(edges_dir, "dir")
    edges, arcs, vs = prepared(graphs.undirected(arcs_dir))
    order = make_order(kind, arcs, vs, 1)
    rows = []
    for name in LAYOUTS:
        spec = Spec(k=k, balance="edges", slack_pct=slack) if name == "ldg_edges" else named(name, k)
        t = time.time()
        lookup = written(place(arcs, order, spec), "lookup")
        placing = time.time() - t
        cut = measures.cut(edges, lookup).first()["cut"]
        each, combined = (f(arcs_dir, lookup).first()[0] for f in (measures.messages_naive, measures.messages_combined))
        t = time.time()
        layout = Layout(arcs_dir, lookup, k)
        loading = time.time() - t
        for mode in ("naive", "combiner"):
            for run in range(repeats):
                before, t = measures.shuffle_written(spark), time.time()
                iterate(layout, iterations, mode=mode).agg(F.sum("rank")).first()
                took = time.time() - t
                moved = measures.shuffle_written(spark) - before
                rows.append((name, mode, run, cut, each if mode == "naive" else combined, placing, loading, took, moved))
    return spark.createDataFrame(
        rows, "method string, mode string, run int, cut long, messages long, place_s double, load_s double, run_s double, shuffle_bytes long"
    )


def pagerank_table(runs: DataFrame) -> DataFrame:
    """Mean and deviation of the runs by method and mode, and what each saves over md5 hashing."""
    rows = runs.groupBy("method", "mode").agg(
        F.first("cut").alias("cut"), F.first("messages").alias("messages"), F.avg("run_s").alias("mean_s"), F.stddev_samp("run_s").alias("std_s"),
        F.first("place_s").alias("place_s"), F.first("load_s").alias("load_s"), F.avg("shuffle_bytes").alias("shuffle_bytes"),
    )
    base = rows.where("method = 'hashing_md5'").select("mode", F.col("mean_s").alias("_s"), F.col("messages").alias("_m"), F.col("shuffle_bytes").alias("_b"))
    less = lambda name, of: (1 - F.col(name) / F.col(of)).alias(f"{name}_saved")
    return rows.join(F.broadcast(base), "mode").select(*rows.columns, less("mean_s", "_s"), less("messages", "_m"), less("shuffle_bytes", "_b"))


def changed_graph(edges: DataFrame, k: int = 4, share: float = 0.1, seed: int = 42) -> DataFrame:
    """After new edges arrive: the old placement kept, placed again from its own order, and refined."""
    spark = edges.sparkSession
    new = u32(seed, "new", F.col("src"), F.col("dst")) < int(share * 4294967296)
    old_edges, old_arcs, old_vs = prepared(edges.where(~new))
    all_edges, all_arcs, all_vs = prepared(edges)
    spec = Spec(k=k)
    first = written(place(old_arcs, make_order("random", old_arcs, old_vs, seed), spec), "first")
    late = all_vs.join(first, "v", "left_anti")
    at = first.agg(F.max("t")).first()[0] or 0
    kept = written(first.union(late.select("v", (F.col("v") + at + 1).alias("t"), F.pmod(u32(0, "hash", F.col("v")), F.lit(k)).cast("int").alias("part"))), "kept")
    again = written(restream(all_arcs, first, spec, extra=late), "again")
    moved = written(refine(kept, all_arcs, k, spec.capacity(all_vs.count())), "moved")
    rows = []
    for name, lookup in (("kept", kept), ("restreamed", again), ("refined", moved)):
        c = measures.cut(all_edges, lookup).first()
        stay = lookup.join(first.select("v", F.col("part").alias("was")), "v").where("part <> was").count()
        rows.append((name, c["cut"], c["cut_frac"], stay))
    return spark.createDataFrame(rows, "way string, cut long, cut_frac double, moved long")


def metadata_against_hashing(edges: DataFrame, groups: DataFrame, k: int = 4) -> DataFrame:
    """Cut of whole groups (v, grp) on one part each, of hashing and of linear greedy."""
    spark = edges.sparkSession
    edges, arcs, vs = prepared(edges)
    order = make_order("random", arcs, vs, 42)
    found = {"metadata": by_metadata(groups.join(vs, "v", "left_semi"), k)}
    found |= {name: place(arcs, order, named(name, k)) for name in ("hashing_md5", "ldg")}
    rows = [(name, *measures.cut(edges, written(lookup, name)).first()) for name, lookup in found.items()]
    return spark.createDataFrame(rows, "method string, cut long, edges long, cut_frac double")


def choice_by_records(cells: DataFrame, features: DataFrame) -> DataFrame:
    """For every graph the method that did best on the graph most like it, and what that is worth.

    `features` gives (graph, avg_deg, skew, clustering), a row per graph of the records; likeness
    is the distance of their logarithms.  The graph itself is left out."""
    gains = cells.where("heuristic <> 'offline'").groupBy("graph", "heuristic").agg(F.avg("gain").alias("gain"))
    best = gains.groupBy("graph").agg(F.max(F.struct("gain", "heuristic")).alias("b")).select("graph", F.col("b.heuristic").alias("best"), F.col("b.gain").alias("best_gain"))
    marks = features.select("graph", F.array(F.log("avg_deg"), F.log("skew"), F.log(F.col("clustering") + 0.01)).alias("x"))
    other = marks.join(best, "graph").select(F.col("graph").alias("like"), F.col("x").alias("y"), F.col("best").alias("chosen"))
    apart = F.aggregate(F.zip_with("x", "y", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda a, b: a + b)
    pairs = marks.join(F.broadcast(other), F.col("graph") != F.col("like"))  # a few graphs
    near = pairs.groupBy("graph").agg(F.min(F.struct(apart.alias("d"), "like", "chosen")).alias("n")).select("graph", "n.like", "n.chosen")
    got = gains.select("graph", F.col("heuristic").alias("chosen"), F.col("gain").alias("chosen_gain"))
    return near.join(got, ["graph", "chosen"]).join(best, "graph").select(
        "graph", "like", "chosen", F.round("chosen_gain", 6).alias("chosen_gain"), "best", F.round("best_gain", 6).alias("best_gain")
    )


def loaders_curve(edges: DataFrame, k: int = 4, loaders=(1, 2, 4, 8)) -> DataFrame:
    """Cut of parallel loaders that share only the look-up table."""
    spark = edges.sparkSession
    edges, arcs, vs = prepared(edges)
    order = make_order("random", arcs, vs, 42)
    rows = []
    for many in loaders:
        lookup = written(fold_epochs(arcs, order, Spec(k=k), many), "lookup")
        c = measures.cut(edges, lookup).first()
        rows.append((many, c["cut"], c["cut_frac"], measures.imbalance(lookup, k).first()[0]))
    return spark.createDataFrame(rows, "loaders int, cut long, cut_frac double, imbalance double")


def offline_start(edges: DataFrame, k: int = 4) -> DataFrame:
    """An offline improvement started from one-pass greedy and from hashing: moves and cut."""
    spark = edges.sparkSession
    edges, arcs, vs = prepared(edges)
    order = make_order("random", arcs, vs, 42)
    rows = []
    for name in ("hashing", "ldg"):
        start = written(place(arcs, order, named(name, k)), "start")
        end = written(refine(start, arcs, k, Spec(k=k).capacity(vs.count())), "end")
        moved = start.alias("a").join(end.alias("b"), "v").where("a.part <> b.part").count()
        rows.append((name, measures.cut(edges, start).first()["cut"], measures.cut(edges, end).first()["cut"], moved))
    return spark.createDataFrame(rows, "start string, cut_before long, cut_after long, moves long")


__all__ = [
    "grid", "full_grid", "figure", "size_scaling", "k_scaling", "pagerank_runs", "pagerank_table", "loaders_curve", "offline_start", "offline_from",
    "changed_graph", "metadata_against_hashing", "choice_by_records", "synthetic",
]
