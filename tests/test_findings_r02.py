"""Findings of round 2: results against the SQL twins on inputs that showed them."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from streamcut import catalogue
from streamcut.operators import measures
from streamcut.operators.loader import place
from streamcut.operators.offline import multilevel_lists, offline_multilevel
from streamcut.plans import experiments
from streamcut.plans.cells import NIBBLE, Held, packed, run_cells
from streamcut.plans.spec import Spec, named
from streamcut.sources import graphs

SF = "/root/testdata/sf0.001"


@pytest.fixture
def against_sql(spark, tmp_path):
    """Whether a query gives the rows of its SQL twin on given tables."""

    def run(name, tables):
        con = duckdb.connect()
        for table, rows in tables.items():
            path = f"{tmp_path}/{table}.parquet"
            rows.to_parquet(path, index=False, coerce_timestamps="us")
            con.execute(f"CREATE VIEW {table} AS SELECT * FROM read_parquet('{path}')")
        got = catalogue.queries()[name](spark, str(tmp_path))
        want = con.execute(catalogue.oracle_sql()[name]).fetchall()
        assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
        return got

    return run


def test_lines_of_one_number_are_one_vertex(against_sql):
    """part keys of a million and more run into the next line number."""
    line = pd.DataFrame({"l_orderkey": [1, 1, 2], "l_linenumber": [1, 2, 1], "l_partkey": [1_000_005, 5, 7]})
    assert against_sql("g_order_lines", {"lineitem": line.astype({"l_linenumber": "int32"})}).count() == 2


def _events(rows):
    e = pd.DataFrame(rows, columns=["event_id", "user_id", "at"])
    e["ts"] = pd.Timestamp("2024-01-01 23:50:00") + pd.to_timedelta(e.pop("at"), unit="s")
    return e.astype({"event_id": "Int64", "user_id": "Int64"})


def test_interval_join_counts_without_pairs(spark, against_sql):
    """600 users with 20 events at the same times made 9,600 pairs an event; no join may make pairs."""
    rows = [(20 * u + i, u, 60 * i + (i % 3) / 4) for u in range(300) for i in range(20)]
    got = against_sql("op_join_interval", {"events": _events(rows)})
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "e2" not in plan and got.agg(F.max("near")).first()[0] == 299 * 20


def test_interval_join_on_odd_rows(against_sql):
    rows = [(1, 1, 0), (2, 2, 300), (3, 2, 301), (4, 1, 602), (5, 3, 902.9), (6, 3, 903), (None, 1, 5), (7, None, 5), (8, 4, 100_000)]
    rows += [(9, 1, 10), (9, 2, 12), (9, 3, 900), (10, 5, 11), (10, 5, 11), (11, 5, 900), (11, 5, 10), (1, 6, 2)]
    against_sql("op_join_interval", {"events": _events(rows)})


@pytest.mark.parametrize("name", ["gen_small_world", "gen_recursive_matrix"])
def test_generated_graphs_grow_with_their_table(name, against_sql):
    """the graphs came from numbers, whatever the tables held."""
    keys = pd.Series([*range(3, 40), *range(500, 620, 3), None], dtype="Int64")
    few = against_sql(name, {"customer": pd.DataFrame({"c_custkey": keys}), "supplier": pd.DataFrame({"s_suppkey": range(20)})}).first()
    keys = pd.concat([keys, keys + 1000])
    many = against_sql(name, {"customer": pd.DataFrame({"c_custkey": keys}), "supplier": pd.DataFrame({"s_suppkey": range(129)})}).first()
    assert few["vertices"] < many["vertices"] <= 256


def test_python_penalty_reads_lines(against_sql):
    """the sizes came from a range of numbers."""
    lines = pd.DataFrame({"l_suppkey": pd.Series([1] * 8 + [2] * 5 + [7] + [None] * 3, dtype="Int64")})
    rows = {r["l_suppkey"]: r["weight"] for r in against_sql("op_udf", {"lineitem": lines}).collect()}
    assert rows == {1: 0.0, 2: 0.375, 7: 0.875, None: 0.625}


def test_grid_tasks_place_as_python_does(spark):
    """F2, F4 to F8: every method, order and number of parts, and the offline line, in the packed task."""
    edges = graphs.edges(spark, SF, "part_lattice").localCheckpoint()
    some = (*experiments.ALL, "hashing_md5")
    cells = run_cells(spark, {"lattice": ("mesh", edges)}, some, ("bfs", "dfs", "random"), (2, 4), (1, 2), once=("nibble",))
    got = {(r["heuristic"], r["ordering"], r["k"], r["run"]): r["cut"] for r in cells.collect()}
    held = Held(*np.array([tuple(r) for r in edges.collect()]).T)
    want = {}
    for k in (2, 4):
        want["offline", "offline", k, 1] = held.cut(multilevel_lists(held.near, k, Spec(k=k).capacity(len(held.ids)), 1))
        for kind in ("bfs", "dfs", "random"):
            for run in (1, 2):
                for name in some:
                    if name != "nibble" or run == 1:
                        spec = named(name, k, seed=run)
                        want[name, kind, k, run] = held.cut(held.placed(held.order(kind, run), spec.with_(**NIBBLE) if name == "nibble" else spec))
    assert got == want


def test_grid_packs_a_graph_once_in_few_bytes(spark):
    """4 bytes an arc and a few a vertex reach a task, not rows of two ids and five keys."""
    edges = graphs.edges(spark, SF, "cust_supp").localCheckpoint()
    blocks = packed(spark, [edges, edges.where("src % 4 = 0")]).where("g = 0").collect()
    arcs, vertices = 2 * edges.count(), graphs.vertices(edges).count()
    assert {(r["vertices"], r["arcs"]) for r in blocks} == {(vertices, arcs)}
    assert sum(len(r["near"]) for r in blocks) == 4 * arcs
    near = np.concatenate([np.frombuffer(r["near"], "<i4") for r in sorted(blocks, key=lambda r: r["at"])])
    degs, ids = np.zeros(vertices, int), np.zeros(vertices, int)
    for r in blocks:
        ranks = np.frombuffer(r["ranks"], "<i4")
        ids[ranks] = np.frombuffer(r["ids"], "<i8")
        degs[ranks] += np.frombuffer(r["degs"], "<i4")
    both = np.stack((np.repeat(ids, degs), ids[near]), 1)
    assert {tuple(x) for x in both.tolist() if x[0] < x[1]} == {tuple(sorted(r)) for r in edges.collect()} and len(both) == arcs


def test_gain_table_places_in_one_job(spark):
    """results of the loader and the partitioner on tables, with no jobs per method."""
    edges, arcs, vs = experiments.prepared(graphs.edges(spark, SF, "page_links"))
    jobs = {}
    for some in (("ldg",), ("ldg", "rg", "balance_big", "nibble", "hashing")):
        spark.sparkContext.setJobGroup(f"F3-{len(some)}", "")
        rows = experiments.grid(spark, {"page_links": edges}, some, kinds=("random",)).collect()
        jobs[len(some)] = len(spark.sparkContext.statusTracker().getJobIdsForGroup(f"F3-{len(some)}"))
    spark.sparkContext.setJobGroup("other", "")
    assert jobs[5] - jobs[1] < 10
    order, spec = experiments.make_order("random", arcs, vs, 1), Spec(k=4)
    best = measures.cut(edges, offline_multilevel(arcs, vs, spec)).first()["cut_frac"]
    assert len(rows) == 5
    for r in rows:
        lookup = place(arcs, order, named(r["heuristic"], 4, seed=1)).localCheckpoint()
        c = measures.cut(edges, lookup).first()
        top = lookup.groupBy("part").count().agg(F.max("count")).first()[0]
        want = (c["cut"], c["edges"], c["cut_frac"], top * 4 / vs.count() - 1, measures.gain(c["cut_frac"], best, 0.75))
        assert tuple(r[x] for x in ("cut", "edges", "cut_frac", "imbalance", "gain")) == pytest.approx(want, abs=1e-12)


def test_offline_line_with_heavy_arcs(spark):
    """weights of coarse arcs lie in a byte each, those of 255 and more beside."""
    ring = [(i, (i + 1) % 300) for i in range(300) for _ in range(130 if i % 3 else 300)]
    edges = spark.createDataFrame(ring, "src long, dst long")
    cells = run_cells(spark, {"ring": ("mesh", edges)}, ("hashing",), ("natural",), (2,))
    held = Held(*np.array(ring).T)
    want = held.cut(multilevel_lists(held.near, 2, Spec(k=2).capacity(300), 1))
    assert cells.where("heuristic = 'offline'").first()["cut"] == want


def test_offline_levels_come_back_from_the_coarser_ones(spark):
    """the clusters of a level are cut out of the next one's; before, two numbers a vertex and level were kept."""
    from streamcut.plans.cells import _task_class

    ints = lambda xs: [a := spark.sparkContext._gateway.new_array(spark._jvm.int, len(xs)), [a.__setitem__(i, int(x)) for i, x in enumerate(xs)]][0]
    divided = next(m for m in _task_class(spark).getDeclaringClass().getDeclaredMethods() if m.getName() == "divided")
    divided.setAccessible(True)
    rng, size, levels = np.random.default_rng(1), 60, []
    group, by, heavy = np.arange(60), np.arange(60), np.ones(60, int)
    for less in (40, 25, 14, 8):
        to = np.concatenate((rng.permutation(less), rng.choice(less, size - less, replace=False)))
        levels.append((group, by, heavy, to))
        group, heavy, size = to[group], np.bincount(to, heavy).astype(int), less
        by = by[np.argsort(group[by], kind="stable")]
    for group_was, by_was, heavy_was, to in reversed(levels):
        args = spark.sparkContext._gateway.new_array(spark._jvm.java.lang.Object, 5)
        for i, xs in enumerate((group, by, to, heavy_was, heavy)):
            args[i] = ints(xs)
        divided.invoke(None, args)
        group, heavy = np.array(list(args[0])), heavy_was
        by = by[np.argsort(group[by], kind="stable")]
        assert group.tolist() == group_was.tolist() and by.tolist() == by_was.tolist()
