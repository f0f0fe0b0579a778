"""Every query of the engine by name, with its SQL twin where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import extensions, measures, offline, orders, pagerank, stateless, stream
from .operators.loader import fold_epochs, place
from .plans import experiments, oracle, relational, sqlapi
from .plans.spec import BigRule, Spec, named
from .plans.tables import written
from .sources import generators, graphs
from .streaming import live

Query = Callable[[SparkSession, str], DataFrame]
_kept: dict[tuple, tuple] = {}


def graph(spark: SparkSession, sf: str, name: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(edges, arcs, vertices) of a graph, written once per session and input."""
    key = (spark.sparkContext.applicationId, sf, name)
    if key not in _kept:
        _kept[key] = experiments.prepared(graphs.edges(spark, sf, name))
    return _kept[key]


def ordered(spark: SparkSession, sf: str, name: str, kind: str) -> DataFrame:
    key = (spark.sparkContext.applicationId, sf, name, kind)
    if key not in _kept:
        edges, arcs, vs = graph(spark, sf, name)
        made = {
            "random": lambda: orders.order_random(vs),
            "natural": lambda: orders.order_natural(vs),
            "even_odd": lambda: orders.order_even_odd(vs),
            "even_odd_ascending": lambda: orders.order_even_odd(vs, shuffle=False),
            "bfs": lambda: orders.order_bfs(arcs, vs, mode="exact"),
            "dfs": lambda: orders.order_dfs(arcs, vs),
        }[kind]()
        _kept[key] = (written(made, "order"),)
    return _kept[key][0]


# --- graphs and catalogue -----------------------------------------------------------------


def _graph(name: str, spark, sf) -> DataFrame:
    return graphs.edges(spark, sf, name)


def _catalogue(spark, sf) -> DataFrame:
    rows = None
    for name in ("part_lattice", "user_follow", "page_links", "page_hosts", "turn_paths", "cust_supp"):
        row = measures.catalog_row(graph(spark, sf, name)[0], name, graphs.FAMILY[name])
        rows = row if rows is None else rows.union(row)
    return rows


def _per_graph(fn, name: str, spark, sf) -> DataFrame:
    return fn(graph(spark, sf, name)[1])


def _components(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "page_links")
    return orders.components(arcs, vs).groupBy("comp").agg(F.count("*").alias("members"))


# --- orders -------------------------------------------------------------------------------


def _order(name: str, kind: str, spark, sf) -> DataFrame:
    return ordered(spark, sf, name, kind)


def _order_by_time(spark, sf) -> DataFrame:
    e = spark.read.parquet(f"{sf}/events.parquet").select(F.col("event_id").alias("v"), "ts")
    return orders.order_given(e, "ts")


def _bfs_levels(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "cust_supp")
    return orders.bfs_levels(arcs, spark.range(1).select(F.col("id").alias("v"))).groupBy("level").agg(F.count("*").alias("vertices"))


def _order_levels(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "page_links")
    return orders.order_bfs(arcs, vs, mode="levels")


def _order_tree(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "page_links")
    return orders.order_dfs(arcs, vs, mode="tree")


def _order_crawl(spark, sf) -> DataFrame:
    edges, arcs, vs = graph(spark, sf, "doc_shared_lines")
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("v"), F.xxhash64("source").alias("grp"))
    return orders.order_crawl(arcs, vs.join(docs, "v"))


def _by_partition(spark, sf) -> DataFrame:
    order = ordered(spark, sf, "part_lattice", "natural")
    return orders.order_by_partition(place(graph(spark, sf, "part_lattice")[1], order, named("hashing", 4)))


# --- placements ---------------------------------------------------------------------------


def _placed(name: str, kind: str, spec: Spec, spark, sf) -> DataFrame:
    order = ordered(spark, sf, name, kind)
    return place(graph(spark, sf, name)[1], order, spec).select("v", "t", "part")


def _stateless(kind: str, order: str, spark, sf) -> DataFrame:
    o, k = ordered(spark, sf, "part_lattice", order), 4
    return {
        "balanced": lambda: stateless.balanced(o, k),
        "balanced_lowest": lambda: stateless.balanced(o, k, ties="lowest"),
        "chunking": lambda: stateless.chunking(o, k, Spec(k=k).capacity(o.count())),
        "hashing": lambda: stateless.hashing(o, k),
        "hashing_md5": lambda: stateless.hashing(o, k, "md5"),
    }[kind]()


def _metadata(spark, sf) -> DataFrame:
    hosts = graphs._hosts(spark, sf).select(F.col("page_id").alias("v"), F.col("host").alias("grp"))
    return stateless.by_metadata(hosts, 4)


def _epochs(spark, sf) -> DataFrame:
    order = ordered(spark, sf, "part_lattice", "random")
    return fold_epochs(graph(spark, sf, "part_lattice")[1], order, Spec(k=4), loaders=4)


def _offline(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "part_lattice")
    return offline.offline_multilevel(arcs, vs, Spec(k=4))


def _refine(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "page_links")
    order = ordered(spark, sf, "page_links", "random")
    return extensions.offline_from(arcs, order, Spec(k=4))


def _spectral(spark, sf) -> DataFrame:
    _, arcs, vs = graph(spark, sf, "page_links")
    return offline.spectral_split(arcs, vs)


def _restream(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "part_lattice")
    first = place(arcs, ordered(spark, sf, "part_lattice", "random"), Spec(k=4))
    return extensions.restream(arcs, written(first, "first"), Spec(k=4))


def _tree(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "page_links")
    return extensions.place_tree(arcs, ordered(spark, sf, "page_links", "random"), [2, 2], Spec(k=4))


def _pins(spark, sf) -> DataFrame:
    li = spark.read.parquet(f"{sf}/lineitem.parquet")
    return li.select(F.col("l_orderkey").alias("hedge"), F.col("l_partkey").alias("v")).distinct()


def _hyper(spark, sf) -> DataFrame:
    pins = _pins(spark, sf)
    order = orders.order_random(pins.select("v").distinct())
    return extensions.connectivity(pins, written(extensions.place_hyper(pins, order, Spec(k=4)), "hyper"))


def _hyper_hash(spark, sf) -> DataFrame:
    pins = _pins(spark, sf)
    return extensions.connectivity(pins, stateless.hashing(pins.select("v").distinct(), 4))


def _chosen(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "part_lattice")
    return extensions.place_chosen(arcs, ordered(spark, sf, "part_lattice", "natural"), 4, "natural")[1].select("v", "t", "part")


# --- measures -----------------------------------------------------------------------------


def _lookup(spark, sf, name="part_lattice", kind="random", k=4, method="hashing") -> DataFrame:
    return place(graph(spark, sf, name)[1], ordered(spark, sf, name, kind), named(method, k))


def _cut_by_k(spark, sf) -> DataFrame:
    edges, rows = graph(spark, sf, "cust_supp")[0], None
    for k in (2, 4, 8, 16, 32, 64):
        row = measures.cut(edges, _lookup(spark, sf, "cust_supp", "natural", k)).withColumn("k", F.lit(k))
        rows = row if rows is None else rows.union(row)
    return rows


def _gain_stateless(spark, sf) -> DataFrame:
    edges, rows = graph(spark, sf, "part_lattice")[0], None
    for kind in ("natural", "random"):
        for method in ("balanced", "chunking", "hashing"):
            c = measures.cut(edges, _lookup(spark, sf, kind=kind, method=method))
            row = c.select(F.lit(method).alias("heuristic"), F.lit(kind).alias("ordering"), "cut", "edges", F.round((0.75 - F.col("cut") / F.col("edges")) / 0.75, 6).alias("gain"))
            rows = row if rows is None else rows.union(row)
    return rows


def _measure(fn, spark, sf) -> DataFrame:
    edges, arcs, _ = graph(spark, sf, "part_lattice")
    return fn(edges, arcs, _lookup(spark, sf), ordered(spark, sf, "part_lattice", "random"))


_MEASURES = {
    "sizes": lambda e, a, p, o: measures.sizes(p, 4),
    "imbalance": lambda e, a, p, o: measures.imbalance(p, 4),
    "edge_loads": lambda e, a, p, o: measures.edge_loads(a, p, 4),
    "edge_imbalance": lambda e, a, p, o: measures.edge_imbalance(a, p, 4),
    "part_pairs_cube": lambda e, a, p, o: measures.part_pairs(e, p),
    "messages_naive": lambda e, a, p, o: measures.messages_naive(e, p),
    "messages_combined": lambda e, a, p, o: measures.messages_combined(e, p),
    "cut_curve": lambda e, a, p, o: measures.cut_curve(e, p),
    "first_edge": lambda e, a, p, o: measures.first_edge_position(e, o),
    "edge_length": lambda e, a, p, o: measures.edge_length(e, o),
    "conductance": lambda e, a, p, o: measures.conductance(a, p.where("part = 0").select("v")),
    "work_per_vertex": lambda e, a, p, o: measures.work_per_vertex(a),
    "backward_arcs": lambda e, a, p, o: stream.backward_arcs(a, o),
}


def _gain_table(spark, sf) -> DataFrame:
    """Gains of every method on one graph and order, offline below and random above."""
    res = experiments.grid(spark, {"page_links": graph(spark, sf, "page_links")}, kinds=("random",), ks=(4,))
    return res.select("heuristic", "cut", "edges", "cut_frac", F.round("imbalance", 6).alias("imbalance"), F.round("gain", 6).alias("gain"))


def _pagerank(mode: str, spark, sf) -> DataFrame:
    edges = graph(spark, sf, "page_links")[0]
    ranks = pagerank.pagerank(edges, _lookup(spark, sf, "page_links", "natural"), 4, mode=mode)
    return ranks.select("v", F.round("rank", 9).alias("rank"))


# --- generators and streaming -------------------------------------------------------------


def _generated(make, spark, sf) -> DataFrame:
    return measures.degree_stats(graphs.normalise(make(spark, sf)))


_GENERATORS = {
    "small_world": generators.customer_ring,
    "recursive_matrix": generators.customer_matrix,
    "pref_attach": lambda s, sf: generators.preferential_attachment(s, 1000),
    "power_cluster": lambda s, sf: generators.clustered_power_law(s, 1000),
}


def _stream_tumbling(spark, sf) -> DataFrame:
    out = live.run_available(live.tumbling(live.events_stream(spark, sf)), "complete")
    return out.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "user_id", "n")


def _stream_sliding(spark, sf) -> DataFrame:
    out = live.run_available(live.sliding(live.events_stream(spark, sf)), "complete")
    return out.select(F.date_format("window.start", "yyyy-MM-dd HH").alias("start"), "event_type", "n", F.round("v", 4).alias("v"))


def _stream_session(spark, sf) -> DataFrame:
    out = live.run_available(live.sessions(live.events_stream(spark, sf)), "complete")
    return out.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def _stream_dedup(spark, sf) -> DataFrame:
    twice = live.events_stream(spark, sf)
    out = live.run_available(live.deduplicated(twice.union(twice)))
    return out.groupBy("event_type").agg(F.count("*").alias("n"))


def _stream_place(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "page_links")
    order = ordered(spark, sf, "page_links", "random")
    path = live.vertex_files(arcs, order, 4)
    read = spark.readStream.schema("t bigint, v bigint, nbrs array<bigint>").option("maxFilesPerTrigger", 1).parquet(path)
    return live.place_by_batches(read, Spec(k=4), order.count())


def _udtf(spark, sf) -> DataFrame:
    _, arcs, _ = graph(spark, sf, "page_links")
    return sqlapi.place_sql(arcs, ordered(spark, sf, "page_links", "random"), 4)


# --- the experiments ----------------------------------------------------------------------

#: Graphs of the grid that come from the tables.
GRID = ("part_lattice", "user_follow", "page_links", "doc_shared_lines")


def _grid_cells(spark, sf) -> DataFrame:
    """The grid of all methods, orders, parts and repeats, run once per session and input."""
    key = (spark.sparkContext.applicationId, sf, "grid")
    if key not in _kept:
        some = {name: (graphs.FAMILY[name], graph(spark, sf, name)[0]) for name in GRID}
        _kept[key] = (written(experiments.full_grid(spark, some | experiments.synthetic(spark)), "grid"),)
    return _kept[key][0]


def _table_gains(spark, sf) -> DataFrame:
    return measures.gain_summary(_grid_cells(spark, sf).where("heuristic <> 'offline'"))


def _table_families(spark, sf) -> DataFrame:
    return measures.gain_by_family(_grid_cells(spark, sf).where("heuristic <> 'offline'"))


def _grid_means(spark, sf) -> DataFrame:
    rows = _grid_cells(spark, sf).groupBy("graph", "heuristic", "ordering", "k")
    return rows.agg(F.round(F.avg("cut_frac"), 6).alias("cut_frac"), F.round(F.avg("gain"), 6).alias("gain"), F.count("*").alias("runs"))


def _figure_cluster(spark, sf) -> DataFrame:
    return experiments.figure(spark, "power_cluster", "synthetic", written(generators.clustered_power_law(spark, 10_000, 13), "pl"), 4)


def _figure_social(spark, sf) -> DataFrame:
    return experiments.figure(spark, "cust_supp", "social", graph(spark, sf, "cust_supp")[0], 8, (1,))


def _figure_mesh(spark, sf) -> DataFrame:
    return experiments.figure(spark, "part_lattice", "mesh", graph(spark, sf, "part_lattice")[0], 4, (1, 2, 3, 4, 5))


def _rounded(cells: DataFrame) -> DataFrame:
    kept = ["graph", "heuristic", "ordering", "k", "run", "cut", "edges"]
    return cells.select(*kept, *[F.round(c, 6).alias(c) for c in ("cut_frac", "imbalance", "gain")])


def _figure_sizes(spark, sf) -> DataFrame:
    return _rounded(experiments.size_scaling(spark))


def _figure_parts(spark, sf) -> DataFrame:
    return _rounded(experiments.k_scaling(spark))


def _ranked_graph(spark, sf) -> DataFrame:
    """A directed graph with locality: the mesh of events in time."""
    return graphs.edges(spark, sf, "event_mesh")


def _pagerank_table(k: int, repeats: int, spark, sf) -> DataFrame:
    return experiments.pagerank_table(experiments.pagerank_runs(_ranked_graph(spark, sf), k, repeats))


def _choice(spark, sf) -> DataFrame:
    rows = None
    for name in GRID:
        arcs = graph(spark, sf, name)[1]
        one = measures.degree_stats(arcs).crossJoin(measures.clustering(arcs))  # a row each
        one = one.select(F.lit(name).alias("graph"), "avg_deg", (F.col("max_deg") / F.col("avg_deg")).alias("skew"), F.coalesce("clustering", F.lit(0.0)).alias("clustering"))
        rows = one if rows is None else rows.union(one)
    return experiments.choice_by_records(_grid_cells(spark, sf), written(rows, "features"))


def _metadata_cut(spark, sf) -> DataFrame:
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(F.col("doc_id").alias("v"), F.col("source").alias("grp"))
    return experiments.metadata_against_hashing(graph(spark, sf, "doc_shared_lines")[0], docs)


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Linear greedy beside hashing on the part lattice: cut, fraction and sizes."""
    edges, arcs, _ = graph(spark, sf, "part_lattice")
    order = ordered(spark, sf, "part_lattice", "random")
    rows = None
    for name in ("ldg", "hashing"):
        lookup = written(place(arcs, order, named(name, 4)), "lookup")
        row = measures.sizes(lookup, 4).crossJoin(measures.cut(edges, lookup)).withColumn("heuristic", F.lit(name))
        rows = row if rows is None else rows.union(row)
    return rows


# --- names --------------------------------------------------------------------------------

#: name: (graph, order, k, Spec arguments, arguments of the SQL fold or None)
PLACEMENTS: dict[str, tuple] = {}


def _placement(name, graph_name, kind, k=4, sql=None, **spec):
    PLACEMENTS[name] = (graph_name, kind, Spec(k=k, **spec), sql)


for _g, _tag in (("part_lattice", "lattice"), ("user_follow", "users"), ("page_links", "links"), ("doc_shared_lines", "docs")):
    for _w, _n in (("none", "dg"), ("linear", "ldg"), ("exp", "edg")):
        _placement(f"place_{_n}_{_tag}", _g, "random", heuristic="greedy", weight=_w, sql={"weight": _w})
for _w, _n in (("none", "rg"), ("linear", "lrg"), ("exp", "erg")):
    _placement(f"place_{_n}_lattice", "part_lattice", "random", heuristic="random_greedy", weight=_w, sql={"policy": "random_greedy", "weight": _w})
for _w, _n in (("none", "t"), ("linear", "lt"), ("exp", "et")):
    for _g, _tag in (("part_lattice", "lattice"), ("doc_shared_lines", "docs")):
        _placement(f"place_{_n}_{_tag}", _g, "random", heuristic="triangles", weight=_w, sql={"policy": "triangles", "weight": _w})
_placement("place_power_links", "page_links", "random", weight="power", power=2.0, sql={"weight": "power"})
_placement("place_ldg_natural", "part_lattice", "natural", sql={})
_placement("place_ldg_lowest", "part_lattice", "random", ties="lowest", sql={"ties": "lowest"})
_placement("place_ldg_edges_links", "page_links", "natural", balance="edges", slack_pct=2, sql={"balance": "edges", "slack": 2})
_placement("place_bb_links", "page_links", "random", heuristic="balance_big", weight="none", sql={"weight": "none", "big": True})
_placement("place_bb_docs", "doc_shared_lines", "random", heuristic="balance_big", weight="none", sql={"weight": "none", "big": True})
_placement("place_ldg_cycle", "cycle", "even_odd", k=2, sql={})
_placement("place_ldg_cycle_ascending", "cycle", "even_odd_ascending", k=2, sql={})
_placement("place_ldg_bfs", "part_lattice", "bfs")
_placement("place_ldg_dfs", "part_lattice", "dfs")
_placement("place_pb", "page_links", "random", heuristic="prefer_big", weight="none")
_placement("place_ab", "page_links", "random", heuristic="avoid_big", weight="none")
_placement("place_pb_quantile", "page_links", "random", heuristic="prefer_big", weight="none", big=BigRule("quantile", 0.95))
_placement("place_bb_running", "page_links", "random", heuristic="balance_big", weight="none", big=BigRule("running_mean", 2.0))
_placement("place_ge", "page_links", "random", heuristic="nibble", weight="none", buffer=64)

_STATELESS = [
    ("place_balanced", "balanced", "random"), ("place_balanced_lowest", "balanced_lowest", "random"), ("place_chunking_random", "chunking", "random"),
    ("place_chunking_natural", "chunking", "natural"), ("place_hashing", "hashing", "random"), ("place_hashing_md5", "hashing_md5", "random"),
]


def queries() -> dict[str, Query]:
    out: dict[str, Query] = {f"g_{name}": partial(_graph, name) for name in graphs.BUILDERS}
    out |= {
        "graph_catalog": _catalogue,
        "degree_stats_lattice": partial(_per_graph, measures.degree_stats, "part_lattice"),
        "degree_stats_links": partial(_per_graph, measures.degree_stats, "page_links"),
        "tail_exponent_links": partial(_per_graph, measures.tail_exponent, "page_links"),
        "clustering_part_lattice": partial(_per_graph, measures.clustering, "part_lattice"),
        "clustering_docs": partial(_per_graph, measures.clustering, "doc_shared_lines"),
        "components_pages": _components,
        "order_random": partial(_order, "part_lattice", "random"),
        "order_natural": partial(_order, "part_lattice", "natural"),
        "order_even_odd": partial(_order, "cycle", "even_odd"),
        "order_bfs": partial(_order, "part_lattice", "bfs"),
        "order_bfs_levels": _order_levels,
        "order_dfs": partial(_order, "part_lattice", "dfs"),
        "order_dfs_tree": _order_tree,
        "order_crawl": _order_crawl,
        "order_by_time": _order_by_time,
        "order_by_partition": _by_partition,
        "bfs_levels": _bfs_levels,
        "metadata_hosts": _metadata,
        "place_ldg_epochs": _epochs,
        "place_restream": _restream,
        "place_tree": _tree,
        "place_hyper": _hyper,
        "place_chosen": _chosen,
        "hyper_connectivity": _hyper_hash,
        "offline_multilevel": _offline,
        "offline_spectral": _spectral,
        "refine_from_ldg": _refine,
        "cut_by_k": _cut_by_k,
        "gain_table_stateless": _gain_stateless,
        "gain_table": _gain_table,
        "pagerank_5_naive": partial(_pagerank, "naive"),
        "pagerank_5_combiner": partial(_pagerank, "combiner"),
        "stream_tumbling": _stream_tumbling,
        "stream_sliding": _stream_sliding,
        "stream_session": _stream_session,
        "stream_dedup": _stream_dedup,
        "stream_place_ldg": _stream_place,
        "table_gains": _table_gains,
        "table_gains_by_family": _table_families,
        "grid_means": _grid_means,
        "figure_power_cluster": _figure_cluster,
        "figure_social": _figure_social,
        "figure_mesh": _figure_mesh,
        "figure_sizes": _figure_sizes,
        "figure_parts": _figure_parts,
        "table_pagerank_16": partial(_pagerank_table, 16, 2),
        "loaders_curve": lambda spark, sf: experiments.loaders_curve(graph(spark, sf, "part_lattice")[0]),
        "offline_start": lambda spark, sf: experiments.offline_start(graph(spark, sf, "page_links")[0]),
        "changed_graph": lambda spark, sf: experiments.changed_graph(graph(spark, sf, "part_lattice")[0]),
        "metadata_against_hashing": _metadata_cut,
        "choice_by_records": _choice,
        "op_udtf": _udtf,
    }
    out |= {name: partial(_stateless, kind, order) for name, kind, order in _STATELESS}
    out |= {name: partial(_placed, g, kind, spec) for name, (g, kind, spec, _) in PLACEMENTS.items()}
    out |= {f"measure_{name}": partial(_measure, fn) for name, fn in _MEASURES.items()}
    out |= {f"gen_{name}": partial(_generated, make) for name, make in _GENERATORS.items()}
    out |= relational.queries()
    return out


def oracle_sql() -> dict[str, str]:
    head, parts = oracle.head, oracle.PARTS
    lat = head("part_lattice", "random") + ",\n" + oracle.stateless("hashing", 4)
    both = lat + ",\n" + parts
    out = {f"g_{name}": f"SELECT src::BIGINT AS src, dst::BIGINT AS dst FROM ({sql})" for name, sql in oracle.GRAPH.items()}
    for name in ("part_lattice", "cycle"):
        for kind in ("random", "natural") if name == "part_lattice" else ("even_odd",):
            out[f"order_{kind}"] = head(name, kind) + " SELECT v, t FROM ord"
    out["order_by_time"] = "SELECT event_id AS v, row_number() OVER (ORDER BY ts, event_id) AS t FROM events"
    out["order_by_partition"] = (
        head("part_lattice", "natural") + ",\n" + oracle.stateless("hashing", 4) + " SELECT v, row_number() OVER (ORDER BY part, t) AS t FROM placed"
    )
    for name, kind, order in _STATELESS:
        out[name] = head("part_lattice", order) + ",\n" + oracle.stateless(kind, 4) + " SELECT v, t, part FROM placed"
    for name, (g, kind, spec, sql) in PLACEMENTS.items():
        if sql is not None:
            out[name] = head(g, kind) + ",\n" + oracle.fold(spec.k, **sql) + " SELECT v, t, part FROM placed"
    out["place_ldg_lowest"] = head("part_lattice", "random") + ",\n" + oracle.fold(4, ties="lowest") + " SELECT v, t, part FROM placed"
    rows = [
        f"SELECT '{n}' AS name, '{graphs.FAMILY[n]}' AS family, count(DISTINCT v) AS vertices, count(*) // 2 AS edges FROM "
        f"(WITH g AS ({oracle.GRAPH[n]}) SELECT src AS v FROM g UNION ALL SELECT dst FROM g)"
        for n in ("part_lattice", "user_follow", "page_links", "page_hosts", "turn_paths", "cust_supp")
    ]
    out["graph_catalog"] = " UNION ALL ".join(rows)
    for name, tag in (("part_lattice", "lattice"), ("page_links", "links")):
        out[f"degree_stats_{tag}"] = head(name) + """
SELECT count(*) AS vertices, min(d) AS min_deg, max(d) AS max_deg, round(avg(d), 6) AS avg_deg
FROM (SELECT src, count(*) AS d FROM arcs GROUP BY src)"""
    for name, tag in (("part_lattice", "clustering_part_lattice"), ("doc_shared_lines", "clustering_docs")):
        out[tag] = head(name) + """,
tri AS (SELECT count(*) AS triangles FROM arcs a JOIN arcs b ON a.src = b.src JOIN arcs c ON c.src = a.dst AND c.dst = b.dst
        WHERE a.src < a.dst AND a.dst < b.dst),
w AS (SELECT sum(d * (d - 1) // 2)::BIGINT AS wedges FROM (SELECT src, count(*) AS d FROM arcs GROUP BY src))
SELECT triangles, wedges, round(3 * triangles / wedges, 6) AS clustering FROM tri, w"""
    out["components_pages"] = head("page_links") + """,
reach AS (SELECT v, v AS r FROM vs UNION SELECT reach.v, arcs.dst FROM reach JOIN arcs ON arcs.src = reach.r)
SELECT comp, count(*) AS members FROM (SELECT v, min(r) AS comp FROM reach GROUP BY v) GROUP BY comp"""
    out["bfs_levels"] = head("cust_supp") + """,
walk AS (SELECT 0::BIGINT AS v, 0 AS level UNION SELECT arcs.dst, walk.level + 1 FROM walk JOIN arcs ON arcs.src = walk.v WHERE walk.level < 12)
SELECT level, count(*) AS vertices FROM (SELECT v, min(level) AS level FROM walk GROUP BY v) GROUP BY level"""
    m = "measure_"
    out[m + "sizes"] = lat + " SELECT p::INT AS part, count(v) AS vertices FROM range(4) g(p) LEFT JOIN placed ON part = p GROUP BY p"
    out[m + "imbalance"] = lat + " SELECT round(max(c) * 4 / sum(c) - 1, 6) AS imbalance FROM (SELECT count(*) AS c FROM placed GROUP BY part)"
    loads = "SELECT p::INT AS part, count(src) AS load FROM range(4) g(p) LEFT JOIN (SELECT src, part FROM arcs JOIN placed ON v = src) ON part = p GROUP BY p"
    out[m + "edge_loads"] = f"{lat} {loads}"
    out[m + "edge_imbalance"] = f"{lat} SELECT round(max(load) * 4 / sum(load) - 1, 6) AS edge_imbalance FROM ({loads})"
    out[m + "part_pairs_cube"] = both + " SELECT p1, p2, count(*) AS edges FROM both_ends GROUP BY CUBE (p1, p2)"
    out[m + "messages_naive"] = both + " SELECT count(*) FILTER (p1 <> p2) AS messages FROM both_ends"
    out[m + "messages_combined"] = both + " SELECT count(*) AS messages FROM (SELECT DISTINCT p1, dst FROM both_ends WHERE p1 <> p2)"
    out[m + "cut_curve"] = both + """
SELECT block, round(sum(x) OVER (ORDER BY block) / sum(m) OVER (ORDER BY block), 6) AS cut_frac FROM
(SELECT (greatest(t1, t2) - 1) // 100 AS block, sum((p1 <> p2)::INT) AS x, count(*) AS m FROM both_ends GROUP BY 1)"""
    out[m + "first_edge"] = both + " SELECT min(greatest(t1, t2)) AS first_edge FROM both_ends"
    out[m + "edge_length"] = both + " SELECT round(avg(abs(t1 - t2)), 6) AS mean_length, max(abs(t1 - t2)) AS max_length FROM both_ends"
    out[m + "conductance"] = lat + """,
m AS (SELECT a.part = 0 AS x, b.part = 0 AS y FROM arcs JOIN placed a ON a.v = src JOIN placed b ON b.v = dst)
SELECT round(count(*) FILTER (x AND NOT y) / least(count(*) FILTER (x), count(*) FILTER (NOT x)), 6) AS conductance FROM m"""
    out[m + "work_per_vertex"] = head("part_lattice") + " SELECT count(*) // 2 AS lookups, count(DISTINCT src) AS vertices FROM arcs"
    out[m + "backward_arcs"] = lat + " SELECT a.t, b.t AS tu FROM arcs JOIN ord a ON a.v = src JOIN ord b ON b.v = dst WHERE b.t < a.t"
    out["cut_by_k"] = head("cust_supp") + " " + " UNION ALL ".join(
        f"SELECT count(*) FILTER (src % {k} <> dst % {k}) AS cut, count(*) AS edges, round(avg((src % {k} <> dst % {k})::INT), 6) AS cut_frac, {k} AS k FROM e"
        for k in (2, 4, 8, 16, 32, 64)
    )
    gains = [
        f"SELECT * FROM ({head('part_lattice', o)},\n{oracle.stateless(h, 4)},\n{parts} SELECT '{h}' AS heuristic, '{o}' AS ordering, count(*) FILTER (p1 <> p2) AS cut, "
        "count(*) AS edges, round((0.75 - count(*) FILTER (p1 <> p2) / count(*)) / 0.75, 6) AS gain FROM both_ends)"
        for o in ("natural", "random")
        for h in ("balanced", "chunking", "hashing")
    ]
    out["gain_table_stateless"] = " UNION ALL ".join(gains)
    ranks = [head("page_links"), "n AS (SELECT count(*) AS n FROM vs)", "outs AS (SELECT src, count(*) AS o FROM e GROUP BY src)", "r0 AS (SELECT v, 1.0::DOUBLE / n AS r FROM vs, n)"]
    for i in range(5):
        ranks.append(f"c{i} AS (SELECT vs.v, coalesce(sum(r / o), 0) AS c FROM vs LEFT JOIN (SELECT e.dst, r, o FROM e JOIN outs USING (src) JOIN r{i} ON r{i}.v = e.src) ON dst = vs.v GROUP BY vs.v)")
        ranks.append(f"r{i + 1} AS (SELECT v, 0.15::DOUBLE / n + 0.85::DOUBLE * (c + (1 - (SELECT sum(c) FROM c{i})) / n) AS r FROM c{i}, n)")
    out["pagerank_5_naive"] = out["pagerank_5_combiner"] = ",\n".join(ranks) + " SELECT v, round(r, 9) AS rank FROM r5"
    out["hyper_connectivity"] = """
SELECT sum(p - 1)::BIGINT AS connectivity, count(*) AS hyperedges FROM
(SELECT l_orderkey, count(DISTINCT l_partkey % 4) AS p FROM lineitem GROUP BY l_orderkey)"""
    out["stream_tumbling"] = "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, user_id, count(*) AS n FROM events GROUP BY 1, 2"
    out["stream_dedup"] = "SELECT event_type, 2 * count(*) // 2 AS n FROM events GROUP BY event_type"
    out["stream_sliding"] = """
SELECT strftime(s, '%Y-%m-%d %H') AS start, event_type, count(*) AS n, round(sum(value), 4) AS v FROM
(SELECT *, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - to_hours((6 * k)::INT) AS s FROM events, range(4) g(k)) GROUP BY 1, 2"""
    out["stream_session"] = """
SELECT user_id, count(*) AS sessions, max(n) AS longest FROM (
  SELECT user_id, g, count(*) AS n FROM (
    SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (
      SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events))
  GROUP BY user_id, g) GROUP BY user_id"""
    out["op_udtf"] = head("page_links", "random") + ",\n" + oracle.fold(4) + " SELECT v, t, part FROM placed"
    out["stream_place_ldg"] = out["op_udtf"]
    for kind in ("bfs", "dfs"):
        out[f"order_{kind}"] = head("part_lattice", kind) + " SELECT v, t FROM ord"
        out[f"place_ldg_{kind}"] = head("part_lattice", kind) + ",\n" + oracle.fold(4) + " SELECT v, t, part FROM placed"
    out["order_bfs_levels"] = head("page_links", "bfs") + " SELECT v, t FROM ord"
    out["metadata_hosts"], out["g_vec_knn"] = oracle.METADATA, oracle.KNN
    out["gen_small_world"], out["gen_recursive_matrix"] = oracle.generated("small_world"), oracle.generated("rmat")
    return out | relational.oracle_sql()
