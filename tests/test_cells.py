"""The grid in tasks against the exact loader, the offline partitioner, layouts and PageRank."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from streamcut.operators import measures, orders
from streamcut.operators.loader import place
from streamcut.operators.offline import multilevel_lists, optimal_bruteforce
from streamcut.operators.pagerank import Layout, colocated, messages, pagerank
from streamcut.operators.policies import Bigness
from streamcut.plans import experiments
from streamcut.plans.cells import Held, run_cells
from streamcut.plans.spec import BigRule, Spec, named
from streamcut.sources import graphs

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def links(spark):
    return experiments.prepared(graphs.edges(spark, SF, "page_links"))


def held_of(edges):
    rows = np.array([tuple(r) for r in edges.select("src", "dst").collect()])
    return Held(rows[:, 0], rows[:, 1])


@pytest.mark.parametrize("kind", ["random", "bfs", "dfs"])
def test_a_task_draws_the_same_order(links, kind):
    edges, arcs, vs = links
    held = held_of(edges)
    want = [r["v"] for r in experiments.make_order(kind, arcs, vs, 3).orderBy("t").collect()]
    assert held.ids[held.order(kind, 3)].tolist() == want


def test_a_task_places_as_the_exact_loader(links):
    edges, arcs, vs = links
    held, order = held_of(edges), experiments.make_order("random", arcs, vs, 42)
    mine = held.order("random", 42)
    for name in ("dg", "ldg", "edg", "rg", "lt", "balance_big", "prefer_big", "avoid_big", "balanced", "chunking", "hashing_md5"):
        want = {r["v"]: r["part"] for r in place(arcs, order, named(name, 4)).collect()}
        got = dict(zip(held.ids.tolist(), held.placed(mine, named(name, 4)).tolist()))
        assert got == want, name


def test_offline_partitioner_reaches_the_optimum_of_small_graphs():
    cliques = [(a, b) for base in (0, 5) for a in range(base, base + 5) for b in range(a + 1, base + 5)] + [(0, 5)]
    held = Held(*np.array(cliques).T)
    assert held.cut(multilevel_lists(held.near, 2, 5)) == optimal_bruteforce(cliques, 10, 2, 5) == 1


def test_running_mean_knows_arrivals_only():
    big = Bigness(Spec(k=2, big=BigRule("running_mean", 2.0)), 2.0)
    assert [big(d) for d in (4, 1, 9, 2)] == [False, False, False, False]
    assert big(20)
    with pytest.raises(ValueError):
        BigRule("median")


def test_grid_rows_and_gains(spark, links):
    cells = run_cells(spark, {"links": ("web", links[0])}, ("ldg", "hashing_md5", "prefer_big"), ("bfs", "random"), (2, 4), (1, 2))
    rows = cells.collect()
    assert len(rows) == 2 + 3 * 2 * 2 * 2
    mean = {r["heuristic"]: r["g"] for r in cells.groupBy("heuristic").agg(F.avg("gain").alias("g")).collect()}
    assert mean["offline"] == 1.0 and mean["ldg"] > mean["hashing_md5"] and abs(mean["hashing_md5"]) < 0.3
    assert set(measures.gain_summary(cells.where("heuristic <> 'offline'")).columns) == {"heuristic", "bfs", "dfs", "random"}
    assert measures.gain_by_family(cells.where("heuristic <> 'offline'")).where("family is null").first()["runs"] == 24


def test_layout_keeps_messages_of_cut_arcs_only(spark, links):
    edges, arcs, vs = links
    lookup = place(arcs, experiments.make_order("natural", arcs, vs, 1), named("ldg", 4))
    layout = Layout(edges, lookup, 4)
    assert layout.remote.count() == measures.messages_naive(edges, lookup).first()[0]
    ranks = layout.vertices.select("part", "v", F.lit(1.0).alias("rank"))
    with colocated(spark):
        plan = messages(layout, ranks, "naive")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1  # the messages; the join reads both sides in place


def test_pagerank_does_not_depend_on_layout_or_mode(links):
    edges, arcs, vs = links
    order = experiments.make_order("natural", arcs, vs, 1)
    found = [
        {r["v"]: r["rank"] for r in pagerank(edges, place(arcs, order, named(name, k)), k, 3, mode=mode).collect()}
        for name, k, mode in (("ldg", 4, "naive"), ("hashing_md5", 3, "combiner"))
    ]
    assert found[0].keys() == found[1].keys() and math.isclose(sum(found[0].values()), 1.0, rel_tol=1e-9)
    assert all(math.isclose(found[0][v], found[1][v], rel_tol=1e-9) for v in found[0])


def test_order_of_a_vertex_stream(spark, links):
    _, arcs, vs = links
    assert orders.order_random(vs, 5).count() == vs.count()
