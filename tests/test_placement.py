"""Heuristics against a reference fold, invariants and equivalences on small graphs."""

import random

import pytest

from streamcut.functions.rng import draw
from streamcut.operators import measures, orders, stateless
from streamcut.operators.extensions import place_tree, restream
from streamcut.operators.loader import fold_epochs, place
from streamcut.operators.offline import offline_multilevel, optimal_bruteforce
from streamcut.plans.experiments import ALL
from streamcut.plans.spec import BigRule, Spec, named
from streamcut.sources.graphs import normalise, vertices

CLIQUES = [(a, b) for base in (0, 5) for a in range(base, base + 5) for b in range(a + 1, base + 5)] + [(4, 5)]
CYCLE = [(0, 1), (1, 2), (2, 3), (0, 3)]
STAR = [(0, i) for i in range(1, 10)]
PENDANT = [(0, 1), (0, 2), (0, 3), (1, 2), (1, 3), (2, 3), (3, 4)]


def frames(spark, edges, order=None, n=None):
    e = spark.createDataFrame(edges or [], "src long, dst long")
    arcs = normalise(e)
    vs = sorted({v for x in edges for v in x} | set(range(n or 0)))
    order = order or vs
    o = spark.createDataFrame([(v, t + 1) for t, v in enumerate(order)], "v long, t long")
    return e, arcs, o


def got(lookup):
    return {r["v"]: r["part"] for r in lookup.collect()}


def reference(edges, order, spec):
    """Forty plain lines: one vertex after another."""
    near = {v: set() for v in order}
    for a, b in edges:
        if a != b:
            near[a].add(b)
            near[b].add(a)
    cap, size, part = spec.capacity(len(order)), [0] * spec.k, {}
    for v in order:
        counts = [sum(1 for u in near[v] if part.get(u) == i) for i in range(spec.k)]
        best = None
        for i in range(spec.k):
            if size[i] >= cap:
                continue
            c = counts[i]
            if spec.heuristic == "balanced":
                score = 0
            elif spec.heuristic == "triangles":
                mine = [u for u in near[v] if part.get(u) == i]
                e = sum(1 for x in mine for y in mine if x < y and y in near[x])
                ratio = 2.0 * e / (c * (c - 1)) if c > 1 else 0.0
                score = (ratio * ((cap - size[i]) / cap if spec.weight == "linear" else 1.0), c * (cap - size[i]) if spec.weight == "linear" else c)
            else:
                score = c * (cap - size[i]) if spec.weight == "linear" else c
            key = (score, -size[i], draw(spec.seed, "tie", size[i], i), -i)
            if best is None or key > best[0]:
                best = (key, i)
        part[v] = best[1]
        size[best[1]] += 1
    return part


@pytest.mark.parametrize("edges", [CLIQUES, CYCLE, STAR, PENDANT], ids=["cliques", "cycle", "star", "pendant"])
@pytest.mark.parametrize("heuristic,weight", [("greedy", "linear"), ("greedy", "none"), ("triangles", "linear"), ("triangles", "none"), ("balanced", "none")])
def test_matches_reference_fold(spark, edges, heuristic, weight):
    vs = sorted({v for e in edges for v in e})
    random.Random(3).shuffle(vs)
    for k in (2, 3):
        spec = Spec(k=k, heuristic=heuristic, weight=weight)
        _, arcs, order = frames(spark, edges, vs)
        assert got(place(arcs, order, spec)) == reference(edges, vs, spec)


@pytest.mark.parametrize("name", ALL)
def test_invariants(spark, name):
    _, arcs, order = frames(spark, CLIQUES, n=12)
    spec = named(name, 3, buffer=4 if name in ("prefer_big", "avoid_big", "nibble") else None)
    parts = got(place(arcs, order, spec))
    assert sorted(parts) == list(range(12)) and all(0 <= p < 3 for p in parts.values())
    if name != "hashing":
        assert max(list(parts.values()).count(p) for p in range(3)) <= spec.capacity(12)


def test_linear_greedy_finds_the_bridge(spark):
    e, arcs, order = frames(spark, CLIQUES)
    assert optimal_bruteforce(CLIQUES, 10, 2, 5) == 1
    lookup = place(arcs, order, named("ldg", 2, slack_pct=0))
    assert measures.cut(e, lookup).first()["cut"] <= measures.cut(e, place(arcs, order, named("balanced", 2, slack_pct=0))).first()["cut"]


def test_offline_finds_the_bridge(spark):
    e, arcs, order = frames(spark, CLIQUES)
    assert measures.cut(e, offline_multilevel(arcs, order.select("v"), Spec(k=2, slack_pct=0))).first()["cut"] == 1


def test_edge_cases(spark):
    e, arcs, order = frames(spark, [], n=6)
    assert sorted(got(place(arcs, order, named("ldg", 2))).values()) == [0, 0, 0, 1, 1, 1]
    assert measures.cut(e, place(arcs, order, named("ldg", 2))).first()["cut_frac"] is None
    assert set(got(place(*frames(spark, CYCLE)[1:], named("ldg", 1))).values()) == {0}
    assert len(set(got(place(*frames(spark, CYCLE)[1:], named("ldg", 9))).values())) == 4
    _, arcs, order = frames(spark, [], n=0)
    assert place(arcs, order, named("ldg", 3)).count() == 0


def test_normalise_drops_loops_and_repeats(spark):
    arcs = normalise(spark.createDataFrame([(1, 1), (1, 2), (2, 1), (1, 2), (3, 2), (3, 3)], "src long, dst long"))
    assert sorted(map(tuple, arcs.collect())) == [(1, 2), (2, 1), (2, 3), (3, 2)]
    assert sorted(r[0] for r in vertices(arcs).collect()) == [1, 2, 3]


def test_balanced_closed_form_equals_the_fold(spark):
    order = list(range(23))
    for k in (2, 4, 7):
        spec = Spec(k=k, heuristic="balanced")
        _, _, o = frames(spark, [], order, 23)
        assert got(stateless.balanced(o, k)) == reference([], order, spec)


def test_consecutive_ids_make_hashing_balanced(spark):
    _, arcs, order = frames(spark, CYCLE)
    assert got(stateless.hashing(order, 2)) == got(stateless.balanced(order, 2, ties="lowest"))


def test_chunking_keeps_a_good_partition(spark):
    e, arcs, order = frames(spark, CLIQUES)
    best = offline_multilevel(arcs, order.select("v"), Spec(k=2, slack_pct=0)).join(order, "v").select("v", "t", "part")
    again = stateless.chunking(orders.order_by_partition(best), 2, 5)
    assert measures.cut(e, again).first()["cut"] == 1


def test_one_loader_in_epochs_is_the_exact_loader(spark):
    _, arcs, order = frames(spark, CLIQUES + STAR)
    spec = named("ldg", 3)
    assert got(fold_epochs(arcs, order, spec, loaders=1)) == got(place(arcs, order, spec))


def test_parallel_loaders_place_all_within_capacity(spark):
    edges = [(i, (i + 1) % 60) for i in range(60)] + [(i, (i + 7) % 60) for i in range(60)]
    _, arcs, order = frames(spark, edges)
    spec = named("ldg", 4)
    parts = got(fold_epochs(arcs, order, spec, loaders=3, first=8))
    assert len(parts) == 60 and max(list(parts.values()).count(p) for p in range(4)) <= spec.capacity(60)


def test_power_one_is_linear_and_small_buffers_are_none(spark):
    _, arcs, order = frames(spark, CLIQUES + STAR)
    fixed = BigRule("fixed", 4)
    same = lambda a, b: got(place(arcs, order, a)) == got(place(arcs, order, b))
    assert same(Spec(k=3, heuristic="prefer_big", weight="none", buffer=1, big=fixed), Spec(k=3, heuristic="balance_big", weight="none", big=fixed))
    assert same(Spec(k=3, heuristic="avoid_big", weight="none", buffer=1, big=fixed), Spec(k=3, heuristic="greedy", weight="none"))


def test_prefix_decisions_do_not_move(spark):
    order = list(range(10))
    spec = named("ldg", 2)
    whole = reference(CLIQUES, order, spec)
    _, arcs, o = frames(spark, CLIQUES)
    assert got(place(arcs, o, spec)) == whole


def test_same_result_whatever_the_partitioning(spark):
    _, arcs, order = frames(spark, CLIQUES)
    assert got(place(arcs.repartition(1), order.repartition(5), named("lrg", 2))) == got(place(arcs.repartition(7), order, named("lrg", 2)))


def test_gain_reproduces_printed_figures():
    rows = [(61.7, 58.9, 75, 82), (63.2, 58.9, 75, 73), (48, 32.2, 87.5, 71.3), (48.7, 32.2, 87.5, 70), (50.8, 32.2, 87.5, 66), (4.7, 0.7, 75, 94.7), (5.7, 0.7, 75, 93.3)]
    for h, off, rnd, printed in rows:
        assert abs(100 * measures.gain(h, off, rnd) - printed) < 0.7
    assert measures.gain(1, 1, 1) is None


def test_tree_and_restream(spark):
    e, arcs, order = frames(spark, CLIQUES)
    parts = got(place_tree(arcs, order, [2, 2], named("ldg", 4)))
    assert len(parts) == 10 and set(parts.values()) <= {0, 1, 2, 3}
    first = place(arcs, order, named("ldg", 2)).persist()
    again = restream(arcs, first, named("ldg", 2))
    assert again.count() == 10


def test_random_cut_sits_on_its_line(spark):
    rnd = random.Random(5)
    edges = [(a, b) for a in range(200) for b in rnd.sample(range(200), 4) if a < b]
    e, arcs, order = frames(spark, edges)
    frac = measures.cut(e, stateless.hashing(order, 4, "md5")).first()["cut_frac"]
    assert abs(frac - 0.75) < 0.1
