"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from streamcut.operators import measures, orders  # noqa: E402
from streamcut.operators.loader import fold_epochs, place  # noqa: E402
from streamcut.operators.pagerank import Layout, iterate  # noqa: E402
from streamcut.plans.experiments import prepared  # noqa: E402
from streamcut.plans.spec import Spec, named  # noqa: E402
from streamcut.plans.tables import written  # noqa: E402
from streamcut.sources import generators, graphs  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", cpus)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    seconds: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name, run):
        t = time.time()
        got = run()
        seconds[name] = round(time.time() - t, 2)
        return got

    edges, arcs, vs = timed("build_order_part", lambda: prepared(graphs.edges(spark, sf, "order_part")))
    order = timed("order_random", lambda: written(orders.order_random(vs), "order"))
    natural = timed("order_natural", lambda: written(orders.order_natural(vs), "order"))
    n, m = vs.count(), edges.count()
    for name, spec in (("hashing", named("hashing", 16)), ("hashing_md5", named("hashing_md5", 16)), ("ldg", named("ldg", 16)), ("balance_big", named("balance_big", 16)), ("ldg_edges", Spec(k=16, balance="edges", slack_pct=2))):
        lookup = timed(f"place_{name}", lambda: written(place(arcs, natural, spec), "lookup"))  # noqa: B023
        facts[f"cut_{name}"] = measures.cut(edges, lookup).first()["cut_frac"]
        if name in ("hashing_md5", "ldg_edges"):
            facts[f"messages_{name}"] = measures.messages_naive(edges, lookup).first()[0]
            facts[f"combined_{name}"] = measures.messages_combined(edges, lookup).first()[0]
            layout = timed(f"layout_{name}", lambda: Layout(edges, lookup, 16))  # noqa: B023
            for mode in ("naive", "combiner"):
                before = measures.shuffle_written(spark)
                timed(f"pagerank_{mode}_{name}", lambda: iterate(layout, 5, mode=mode).agg(F.sum("rank")).first())  # noqa: B023
                facts[f"shuffle_bytes_{mode}_{name}"] = measures.shuffle_written(spark) - before
    parallel = timed("place_ldg_8_loaders", lambda: written(fold_epochs(arcs, order, Spec(k=16), 8, first=4096), "lookup"))
    facts["cut_ldg_8_loaders"] = measures.cut(edges, parallel).first()["cut_frac"]

    lattice, larcs, lvs = prepared(graphs.edges(spark, sf, "part_lattice"))
    lorder = written(orders.order_natural(lvs), "order")
    for name in ("chunking", "ldg", "hashing"):
        lookup = timed(f"lattice_{name}", lambda: written(place(larcs, lorder, named(name, 4)), "lookup"))  # noqa: B023
        facts[f"lattice_cut_{name}"] = measures.cut(lattice, lookup).first()["cut_frac"]

    world, warcs, wvs = prepared(generators.small_world(spark, 20_000))
    worder = written(orders.order_bfs(warcs, wvs, mode="exact"), "order")
    lookup = timed("small_world_ldg", lambda: written(place(warcs, worder, named("ldg", 4)), "lookup"))
    facts["small_world_cut_ldg"] = measures.cut(world, lookup).first()["cut_frac"]

    facts["vertices_per_s_ldg"] = round(n / seconds["place_ldg"])
    facts["arcs_per_s_ldg"] = round(2 * m / seconds["place_ldg"])
    spark.stop()
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 2), "unit": "sec", "queries": seconds, "facts": facts, "sf": sf}))


if __name__ == "__main__":
    main()
