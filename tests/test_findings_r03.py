"""Findings of round 3."""

import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from streamcut.functions.rng import u32
from streamcut.operators.offline import _grow
from streamcut.plans.cells import grown, run_cells
from streamcut.plans.spec import Spec
from streamcut.plans.tables import written
from streamcut.sources import graphs


@pytest.mark.parametrize("heaviest, slack, k", [(1, 5, 4), (9, 0, 3), (40, 5, 7), (400, 5, 2)])
def test_growth_in_the_jvm_is_that_of_python(spark, heaviest, slack, k):
    """the same parts, also where weights leave some vertices no room, by ids that are no numbers from 0."""
    rng = np.random.default_rng(heaviest)
    ids = np.sort(rng.choice(10_000, 300, replace=False)) - 2000
    vs = pd.DataFrame({"v": ids, "w": rng.integers(1, heaviest + 1, 300)})
    ends = pd.DataFrame({"a": rng.choice(ids[5:], 900), "b": rng.choice(ids[5:], 900), "m": rng.choice([1, 2, 254, 255, 9000], 900)})
    ends = ends[ends["a"] != ends["b"]].drop_duplicates(["a", "b"])
    es = pd.concat([ends.set_axis(["src", "dst", "m"], axis=1), ends.set_axis(["dst", "src", "m"], axis=1)])
    es = es.groupby(["src", "dst"], as_index=False)["m"].sum()
    capacity = Spec(k=k, slack_pct=slack).capacity(int(vs["w"].sum()))
    rows = pd.concat([pd.DataFrame({"src": vs["v"], "dst": None, "m": vs["w"]}), es]).astype({"dst": "Int64"})
    want = _grow(k, capacity, 42)(rows)
    got = grown(spark.createDataFrame(vs), spark.createDataFrame(es), k, capacity, 42).collect()
    assert len(got) == 300 and {r["v"]: r["part"] for r in got} == dict(zip(want["v"], want["part"]))


def test_growth_of_a_graph_that_did_not_get_smaller(spark):
    """20,000 pages share 200 targets, so matching stops at once and one task grows nearly all of them;
    a look at the whole front for each vertex took time in its square."""
    link = (F.col("id") / 6).cast("long") * 2, F.pmod(u32(3, "to", F.col("id")), F.lit(200)) * 2 + 1
    arcs = written(graphs.normalise(spark.range(120_000).select(link[0].alias("src"), link[1].alias("dst"))).withColumn("m", F.lit(1).cast("long")), "arcs")
    vs = written(graphs.vertices(arcs).withColumn("w", F.lit(1).cast("long")), "vertices")
    capacity, began = Spec(k=4).capacity(20_200), time.time()
    sizes = {r["part"]: r["n"] for r in grown(vs, arcs, 4, capacity, 42).groupBy("part").agg(F.count("*").alias("n")).collect()}
    assert time.time() - began < 30
    assert sum(sizes.values()) == 20_200 and max(sizes.values()) <= capacity


def test_lanes_in_one_task(spark, monkeypatch):
    """where a session deals lanes to other partitions than there are lanes, some meet in one task;
    their graphs were then loaded into one another."""
    ring = spark.createDataFrame([(i, (i + 1) % 40) for i in range(40)], "src long, dst long")
    star = spark.createDataFrame([(0, i) for i in range(1, 30)], "src long, dst long")
    run = lambda: sorted(map(tuple, run_cells(spark, {"ring": ("", ring), "star": ("", star)}, ("ldg", "hashing"), ("random", "bfs"), (2,)).collect()))
    want, kind, repartition = run(), type(ring), type(ring).repartition
    monkeypatch.setattr(kind, "repartition", lambda self, many, *cols: repartition(self, 2 if cols == ("lane",) else many, *cols))
    assert run() == want and len(want) == 10
