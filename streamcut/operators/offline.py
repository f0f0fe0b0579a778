"""Partitioning with the whole graph in view: a lower line for the one-pass methods.

Multilevel: coarsen by heavy-edge matching, partition the coarsest graph by seeded greedy
growth in one task, project back and refine by capacity-bounded boundary moves.
"""

from __future__ import annotations

from itertools import product

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..plans.cells import grown
from ..plans.spec import Spec
from ..plans.tables import written


def _match(vs: DataFrame, es: DataFrame, seed: int, level: int, heaviest: int) -> DataFrame:
    """(v, to): matched pairs get the smaller id, others themselves."""
    free = vs.select("v", "w")
    found = None
    for sub in range(3):
        a, b = free.select(F.col("v").alias("src"), F.col("w").alias("wa")), free.select(F.col("v").alias("dst"), F.col("w").alias("wb"))
        open_ = es.join(a, "src").join(b, "dst").where(F.col("wa") + F.col("wb") <= heaviest)
        lot = u32(seed, f"match{level}-{sub}", F.least("src", "dst"), F.greatest("src", "dst"))
        best = open_.groupBy("src").agg(F.max(F.struct("m", lot.alias("lot"), "dst")).alias("b")).select("src", F.col("b.dst").alias("dst"))
        mutual = best.join(best.select(F.col("dst").alias("src"), F.col("src").alias("dst")), ["src", "dst"]).where("src < dst")
        mutual = written(mutual.select("src", "dst"), "match")
        found = mutual if found is None else found.union(mutual)
        free = written(free.join(mutual.select(F.explode(F.array("src", "dst")).alias("v")), "v", "left_anti"), "free")
    pairs = found.select(F.col("dst").alias("v"), F.col("src").alias("to"))
    return written(vs.select("v").join(pairs, "v", "left").select("v", F.coalesce("to", "v").alias("to")), "to")


def _grow(k: int, capacity: int, seed: int, tries: int = 8):
    """Best of several seeded greedy-growth partitions of a small weighted graph; `cells.grown` is the
    same in the JVM, for graphs of any size that one task holds."""
    from ..functions.rng import draw

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        weight = dict(pdf[pdf["dst"].isna()][["src", "m"]].astype("int64").itertuples(index=False))
        near: dict[int, list[tuple[int, int]]] = {v: [] for v in weight}
        for s, d, m in pdf[~pdf["dst"].isna()].astype("int64").itertuples(index=False):
            near[s].append((d, m))
        total, best, best_cut = sum(weight.values()), None, None
        for trial in range(tries):
            part, load = {}, [0] * k
            rest = sorted(weight, key=lambda v: (draw(seed, f"grow{trial}", v), v))
            at = 0
            for p in range(k):
                pull: dict[int, int] = {}
                goal = min(capacity, -(-total * (p + 1) // k) - sum(load))
                while load[p] < goal:
                    v = max((x for x in pull if load[p] + weight[x] <= capacity), key=lambda x: (pull[x], -x), default=None)
                    if v is None:
                        while at < len(rest) and rest[at] in part:
                            at += 1
                        v = next((x for x in rest[at:] if x not in part and load[p] + weight[x] <= capacity), None)
                        if v is None:
                            break
                    pull.pop(v, None)
                    part[v] = p
                    load[p] += weight[v]
                    for u, m in near[v]:
                        if u not in part:
                            pull[u] = pull.get(u, 0) + m
            for v in rest:
                if v not in part:
                    p = min(range(k), key=lambda i: (load[i] + weight[v] > capacity, load[i]))
                    part[v] = p
                    load[p] += weight[v]
            for _ in range(6):  # in-task moves while they help
                moved = 0
                for v in rest:
                    pull = [0] * k
                    for u, m in near[v]:
                        pull[part[u]] += m
                    own = part[v]
                    p = max((i for i in range(k) if i == own or load[i] + weight[v] <= capacity), key=lambda i: (pull[i], i == own))
                    if pull[p] > pull[own]:
                        part[v] = p
                        load[own] -= weight[v]
                        load[p] += weight[v]
                        moved += 1
                if not moved:
                    break
            cut = sum(m for v in near for u, m in near[v] if part[u] != part[v])
            over = sum(max(0, x - capacity) for x in load)
            if best_cut is None or (over, cut) < best_cut:
                best, best_cut = dict(part), (over, cut)
        return pd.DataFrame({"v": list(best), "part": pd.array(list(best.values()), "int32")})

    return run


def refine(lookup: DataFrame, arcs: DataFrame, k: int, capacity: int, rounds: int = 4, seed: int = 42, weighted: DataFrame | None = None) -> DataFrame:
    """Local improvement: vertices that gain move to their best other part; moves between two
    parts swap in equal numbers, and the surplus goes only where there is room.

    `weighted` gives (v, w) where vertices stand for several; `arcs` may carry a weight m.
    """
    es = arcs if "m" in arcs.columns else arcs.withColumn("m", F.lit(1))
    now = lookup.select("v", "part")
    now = now.join(weighted, "v") if weighted is not None else now.withColumn("w", F.lit(1))
    now = written(now, "refine")
    for r in range(rounds):
        pulls = es.join(now.select(F.col("v").alias("dst"), F.col("part").alias("p")), "dst").groupBy(F.col("src").alias("v"), "p").agg(F.sum("m").alias("m"))
        own = now.join(pulls, "v")
        inside = F.coalesce(F.max(F.when(F.col("p") == F.col("part"), F.col("m"))), F.lit(0))
        best = F.max(F.when(F.col("p") != F.col("part"), F.struct("m", (-F.col("p")).alias("np"))))
        wish = own.groupBy("v", "part", "w").agg(inside.alias("inside"), best.alias("b")).where(F.col("b").isNotNull())
        wish = wish.select("v", "part", "w", (-F.col("b.np")).cast("int").alias("to"), (F.col("b.m") - F.col("inside")).alias("gain")).where("gain > 0")
        ahead = F.pmod(u32(seed, f"refine{r}", F.col("v")), F.lit(3)) > 0  # not all neighbours move at once
        line = Window.partitionBy("part", "to").orderBy(F.desc("gain"), "v")
        wish = written(wish.where(ahead).withColumn("upto", F.sum("w").over(line.rowsBetween(Window.unboundedPreceding, 0))), "wish")
        flow = {(a, b): int(w) for a, b, w in wish.groupBy("part", "to").agg(F.sum("w")).collect()}  # k * k rows
        if not flow:
            break
        size = {p: int(s) for p, s in now.groupBy("part").agg(F.sum("w")).collect()}
        room = {p: capacity - size.get(p, 0) for p in range(k)}
        quota = {}
        for (a, b), w in sorted(flow.items()):
            quota[a, b] = min(w, flow.get((b, a), 0))
        for (a, b), w in sorted(flow.items(), key=lambda x: -x[1]):
            more = min(w - quota[a, b], max(0, room[b]))
            quota[a, b] += more
            room[b] -= more
        allowed = lookup.sparkSession.createDataFrame([(a, b, q) for (a, b), q in quota.items()], "part int, to int, quota long")
        moves = wish.join(F.broadcast(allowed), ["part", "to"]).where("upto <= quota").select("v", "to")
        nxt = written(now.join(moves, "v", "left").select("v", F.coalesce("to", "part").alias("part"), "w"), "refine")
        worst = max(int(s) for _, s in nxt.groupBy("part").agg(F.sum("w")).collect())
        if worst > capacity and worst > max(size.values()):  # uneven weights on both sides of a swap
            break
        now = nxt
    return now.select("v", "part")


def offline_multilevel(arcs: DataFrame, vs: DataFrame, spec: Spec) -> DataFrame:
    """(v, part) under the same capacity as the one-pass methods."""
    n = vs.count()
    capacity, k = spec.capacity(n), spec.k
    level_v = written(vs.select("v", F.lit(1).cast("long").alias("w")), "level")
    level_e = written(arcs.select("src", "dst", F.lit(1).cast("long").alias("m")), "level")
    stack = []
    target = max(50 * k, 2000)
    size = n
    while size > target:
        to = _match(level_v, level_e, spec.seed, len(stack), max(2, capacity // 20))
        up_v = written(level_v.join(to, "v").groupBy(F.col("to").alias("v")).agg(F.sum("w").alias("w")), "level")
        a, b = to.select(F.col("v").alias("src"), F.col("to").alias("a")), to.select(F.col("v").alias("dst"), F.col("to").alias("b"))
        up_e = level_e.join(a, "src").join(b, "dst").where("a <> b").groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("m").alias("m"))
        stack.append((level_v, level_e, to))
        level_v, level_e = up_v, written(up_e, "level")
        smaller = level_v.count()
        if smaller > 0.95 * size:
            break
        size = smaller
    lookup = written(grown(level_v, level_e, k, capacity, spec.seed), "grown")
    while stack:
        level_v, level_e, to = stack.pop()
        lookup = to.join(lookup.select(F.col("v").alias("to"), "part"), "to").select("v", "part")
        lookup = refine(lookup, level_e, k, capacity, 4, spec.seed, level_v)
    return lookup


def multilevel_lists(near: list[list[int]], k: int, capacity: int, seed: int = 42, coarsest: int = 40):
    """Parts of a graph that one task holds: coarsened by heavy edges, grown, and refined on the
    way back.  `near` lists the neighbours of vertices 0..n-1."""
    import numpy as np

    from ..functions.rng import draw

    graph: list[dict[int, int]] = [dict.fromkeys(x, 1) for x in near]
    weight, levels, turn = [1] * len(graph), [], 0
    heaviest = max(2, capacity // 8)
    while len(graph) > coarsest * k:
        turn += 1
        lots = np.random.default_rng(draw(seed, "coarsen", turn)).permutation(len(graph)).tolist()
        to, size = [-1] * len(graph), 0
        for v in lots:
            if to[v] < 0:
                mate, pull = -1, 0.0
                for u, m in graph[v].items():
                    if to[u] < 0 and weight[u] + weight[v] <= heaviest and m / weight[u] > pull:
                        mate, pull = u, m / weight[u]
                to[v] = size
                if mate >= 0:
                    to[mate] = size
                size += 1
        if size > 0.95 * len(graph):
            break
        levels.append((graph, weight, to))
        up: list[dict[int, int]] = [{} for _ in range(size)]
        heavy = [0] * size
        for v, links in enumerate(graph):
            a = to[v]
            heavy[a] += weight[v]
            row = up[a]
            for u, m in links.items():
                b = to[u]
                if a != b:
                    row[b] = row.get(b, 0) + m
        graph, weight = up, heavy
    rows = [(v, None, w) for v, w in enumerate(weight)] + [(v, u, m) for v, links in enumerate(graph) for u, m in links.items()]
    grown = _grow(k, capacity, seed)(pd.DataFrame(rows, columns=["src", "dst", "m"], dtype=object).assign(dst=lambda d: d["dst"].astype("Int64")))
    part = [0] * len(graph)
    for v, p in zip(grown["v"], grown["part"]):
        part[int(v)] = int(p)
    part = _moved(graph, weight, part, k, capacity)
    while levels:
        graph, weight, to = levels.pop()
        part = _moved(graph, weight, [part[x] for x in to], k, capacity)
    return np.array(part, np.int64)


def _moved(graph: list[dict[int, int]], weight: list[int], part: list[int], k: int, capacity: int, passes: int = 8) -> list[int]:
    """Moves of single vertices that lessen the cut, or keep it and even out sizes; overfull parts
    give up what costs least first."""
    load = [0] * k
    for v, p in enumerate(part):
        load[p] += weight[v]
    for _ in range(passes):
        moves = 0
        for v, links in enumerate(graph):
            own, pull = part[v], {}
            for u, m in links.items():
                pull[part[u]] = pull.get(part[u], 0) + m
            over = load[own] > capacity
            if not over and len(pull) <= (own in pull):
                continue
            inside, best, best_key = pull.get(own, 0), own, (0, 0)
            for p in range(k) if over else pull:
                if p != own and load[p] + weight[v] <= capacity:
                    key = (pull.get(p, 0) - inside, load[own] - load[p] - weight[v])
                    if (over and best == own) or key > best_key:
                        best, best_key = p, key
            if best != own:
                part[v] = best
                load[own] -= weight[v]
                load[best] += weight[v]
                moves += 1
        if not moves:
            break
    return part


def optimal_bruteforce(arcs: list[tuple[int, int]], n: int, k: int, capacity: int) -> int:
    """Least number of cut edges over all assignments of vertices 0..n-1 (n up to 12)."""
    if n > 12:
        raise ValueError("brute force serves at most 12 vertices")
    best = None
    for parts in product(range(k), repeat=n):
        if all(parts.count(p) <= capacity for p in range(k)):
            cut = sum(parts[a] != parts[b] for a, b in arcs)
            best = cut if best is None else min(best, cut)
    return best


def spectral_split(arcs: DataFrame, vs: DataFrame, rounds: int = 60, seed: int = 42) -> DataFrame:
    """Two halves by the second eigenvector of the lazy walk, found by power steps with joins."""
    deg = arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("d"))
    vec = written(vs.join(deg, "v").select("v", "d", (u32(seed, "spectral", F.col("v")) / 4294967296.0 - 0.5).alias("x")), "spectral")
    for _ in range(rounds):
        mean = vec.agg(F.sum(F.col("x") * F.col("d")) / F.sum("d")).first()[0] or 0.0
        flat = vec.select("v", "d", (F.col("x") - F.lit(mean)).alias("x"))
        near = arcs.join(flat.select(F.col("v").alias("dst"), "x"), "dst").groupBy(F.col("src").alias("v")).agg(F.avg("x").alias("y"))
        vec = written(flat.join(near, "v").select("v", "d", (0.5 * F.col("x") + 0.5 * F.col("y")).alias("x")), "spectral")
    middle = vec.agg(F.percentile_approx("x", 0.5, 100_000)).first()[0]
    return vec.select("v", (F.col("x") > middle).cast("int").alias("part"))
