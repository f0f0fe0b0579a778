"""Orders, components, sources, streaming and the table function."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamcut.operators import measures, orders
from streamcut.operators.loader import place
from streamcut.operators.pagerank import pagerank
from streamcut.plans import relational, sqlapi
from streamcut.plans.spec import Spec, named
from streamcut.sources import edges as io
from streamcut.sources import generators, graphs
from streamcut.sources.graphs import normalise, vertices
from streamcut.streaming import live

PATHS = [(0, 1), (1, 2), (2, 3), (10, 11), (11, 12), (0, 4), (4, 5)]


def ranks(order):
    return {r["v"]: r["t"] for r in order.collect()}


def parts(lookup):
    return {r["v"]: r["part"] for r in lookup.collect()}


def graph(spark):
    arcs = normalise(spark.createDataFrame(PATHS, "src long, dst long"))
    return arcs, vertices(arcs).union(spark.createDataFrame([(99,)], "v long"))


def test_orders_are_permutations(spark):
    arcs, vs = graph(spark)
    n = vs.count()
    made = [
        orders.order_random(vs), orders.order_natural(vs), orders.order_even_odd(vs), orders.order_bfs(arcs, vs),
        orders.order_bfs(arcs, vs, mode="exact"), orders.order_dfs(arcs, vs), orders.order_dfs(arcs, vs, mode="tree"),
    ]
    for o in made:
        assert sorted(ranks(o).values()) == list(range(1, n + 1))


def test_level_rounds_equal_the_queue(spark):
    arcs, vs = graph(spark)
    assert ranks(orders.order_bfs(arcs, vs)) == ranks(orders.order_bfs(arcs, vs, mode="exact"))


def test_ranges_number_like_one_task(spark):
    df = spark.range(500).select(((F.col("id") * 7919) % 503).alias("v"))
    assert ranks(orders.rank_rows(df, ["v"], one_task=10)) == ranks(orders.rank_rows(df, ["v"]))


def test_components_of_a_long_path_and_unfinished_search(spark):
    ids = random.Random(1).sample(range(10**9), 3000)
    path = spark.createDataFrame(list(zip(ids, ids[1:])), "src long, dst long")
    assert {r["comp"] for r in orders.components(path).collect()} == {min(ids)}
    short = spark.createDataFrame([(i, i + 1) for i in range(6)], "src long, dst long")
    root = spark.createDataFrame([(0,)], "v long")
    with pytest.raises(RuntimeError):
        orders.bfs_levels(short, root, most_rounds=3)
    assert orders.bfs_levels(short, root, most_rounds=9).count() == 7


def test_components(spark):
    arcs, vs = graph(spark)
    got = {r["v"]: r["comp"] for r in orders.components(arcs, vs).collect()}
    assert got == {0: 0, 1: 0, 2: 0, 3: 0, 4: 0, 5: 0, 10: 10, 11: 10, 12: 10, 99: 99}


def test_pagerank_modes_agree_and_sum_to_one(spark):
    arcs, vs = graph(spark)
    lookup = place(arcs, orders.order_natural(vs), named("hashing", 2))
    d = spark.createDataFrame(PATHS, "src long, dst long")
    a, b = ({r["v"]: r["rank"] for r in pagerank(d, lookup, 2, mode=m).collect()} for m in ("naive", "combiner"))
    assert abs(sum(a.values()) - 1) < 1e-9 and all(abs(a[v] - b[v]) < 1e-12 for v in a)


def test_messages(spark):
    d = spark.createDataFrame([(0, 1), (2, 1), (4, 1), (1, 0)], "src long, dst long")
    lookup = spark.createDataFrame([(0, 1, 0), (2, 2, 0), (4, 3, 0), (1, 4, 1)], "v long, t long, part int")
    assert measures.messages_naive(d, lookup).first()[0] == 4
    assert measures.messages_combined(d, lookup).first()[0] == 2


def test_readers(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# a comment\n1 2\n\n3\t4\n")
    assert sorted(map(tuple, io.read_edge_list(spark, str(tmp_path / "e.txt")).collect())) == [(1, 2), (3, 4)]
    (tmp_path / "a.txt").write_text("1: 2 3\n4:\n")
    assert sorted(map(tuple, io.read_adjacency(spark, str(tmp_path / "a.txt")).collect())) == [(1, 2), (1, 3)]
    spark.dataSource.register(io.RingSource)
    ring = spark.read.format("ring").option("n", 10).load()
    assert ring.count() == 10 and ring.where("src = 9").first()["dst"] == 0


def test_written_by_part_reads_one_part(spark, tmp_path):
    df = spark.createDataFrame([(1, 2, 0), (3, 4, 1)], "src long, dst long, part int")
    io.write_by_part(df, str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).where("part = 1").count() == 1


def test_generators_have_their_size(spark):
    assert generators.small_world(spark, 200, 6).count() > 500
    ba = generators.preferential_attachment(spark, 200, 3)
    assert vertices(ba).count() >= 190 and ba.where("src >= dst").count() == 0
    assert generators.recursive_matrix(spark, 7, 400).count() > 200


def test_live_batches_place_every_vertex_once(spark):
    arcs, vs = graph(spark)
    order = orders.order_natural(vs)
    path = live.vertex_files(arcs, order, 3)
    read = spark.readStream.schema("t bigint, v bigint, nbrs array<bigint>").option("maxFilesPerTrigger", 1).parquet(path)
    got = parts(live.place_by_batches(read, Spec(k=2), 10))
    assert len(got) == 10


def test_one_batch_equals_the_exact_loader(spark):
    arcs, vs = graph(spark)
    order = orders.order_natural(vs)
    path = live.vertex_files(arcs, order, 1)
    read = spark.readStream.schema("t bigint, v bigint, nbrs array<bigint>").parquet(path)
    assert parts(live.place_by_batches(read, Spec(k=2), 10)) == parts(place(arcs, order, Spec(k=2)))


def test_table_function_equals_the_exact_loader(spark):
    arcs, vs = graph(spark)
    order = orders.order_natural(vs)
    assert parts(sqlapi.place_sql(arcs, order, 2)) == parts(place(arcs, order, Spec(k=2)))


def test_nearest_vectors_are_exact_beyond_two_thousand(spark, tmp_path):
    r = np.random.default_rng(5)
    x = r.normal(size=(2500, 16))
    x[7] = x[8]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3).write.parquet(f"{tmp_path}/embeddings.parquet")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    s = np.round(u @ u.T, 9)
    np.fill_diagonal(s, -2)
    want = {tuple(sorted((i, int(j)))) for i in range(len(x)) for j in np.lexsort((np.arange(len(x)), -s[i]))[:8]}
    got = {(e["src"], e["dst"]) for e in graphs.vec_knn(spark, str(tmp_path)).collect()}
    assert got == want
    near = {(e["q"], e["place"]): e["vec_id"] for e in relational.join_knn(spark, str(tmp_path)).collect()}
    assert near == {(i, p + 1): int(j) for i in range(len(x)) for p, j in enumerate(np.lexsort((np.arange(len(x)), -s[i]))[:8])}
