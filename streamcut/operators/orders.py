"""Stream orders: who arrives when.  Every order is (v, t), t from 1."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..plans.tables import written
from ..sources.graphs import normalise, vertices

#: Rows up to which one task may number them all; beyond, ranges are numbered side by side.
ONE_TASK_ROWS = 200_000


def rank_rows(df: DataFrame, by: list, name: str = "t", one_task: int = ONE_TASK_ROWS) -> DataFrame:
    """`df` with its rows numbered from 1 in the total order `by`.

    Large inputs are sorted in ranges; the ranges' row counts (one number per partition) give
    the offsets, so no task sees more than its own range.
    """
    if df.limit(one_task + 1).count() <= one_task:
        return df.withColumn(name, F.row_number().over(Window.orderBy(*by)).cast("long"))
    n = max(8, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    keys = [c if isinstance(c, Column) else F.col(c) for c in by]
    ranged = df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).withColumn("_id", F.monotonically_increasing_id())
    ranged = written(ranged, "ranked")
    ranged = ranged.withColumn("_p", F.shiftright("_id", 33))
    counts = sorted(map(tuple, ranged.groupBy("_p").count().collect()))
    offsets, total = [], 0
    for p, c in counts:
        offsets.append((p, total))
        total += c
    shift = F.broadcast(df.sparkSession.createDataFrame(offsets, "_p long, _o long"))  # one row per partition
    inside = F.col("_id").bitwiseAND((1 << 33) - 1)
    return ranged.join(shift, "_p").withColumn(name, inside + F.col("_o") + 1).drop("_p", "_o", "_id")


def order_random(vs: DataFrame, seed: int = 42) -> DataFrame:
    """Seeded permutation: by a hash of the vertex."""
    keyed = vs.select("v", F.md5(F.concat_ws(":", F.lit(str(seed)), F.col("v").cast("string"))).alias("_h"))
    return rank_rows(keyed, ["_h", "v"]).select("v", "t")


def order_natural(vs: DataFrame) -> DataFrame:
    return rank_rows(vs.select("v"), ["v"]).select("v", "t")


def order_given(df: DataFrame, col: str) -> DataFrame:
    """By a column of the user, ties by vertex."""
    return rank_rows(df.select("v", F.col(col).alias("_c")), ["_c", "v"]).select("v", "t")


def order_even_odd(vs: DataFrame, shuffle: bool = True, seed: int = 42) -> DataFrame:
    """Even ids before odd ids; inside a class seeded or ascending."""
    inner = u32(seed, None, F.col("v")) if shuffle else F.lit(0)
    keyed = vs.select("v", F.pmod("v", F.lit(2)).alias("_e"), inner.alias("_h"))
    return rank_rows(keyed, ["_e", "_h", "v"]).select("v", "t")


def order_by_partition(lookup: DataFrame) -> DataFrame:
    """All of part 0, then all of part 1, and so on; inside a part as they came."""
    return rank_rows(lookup.select("v", "part", F.col("t").alias("_t")), ["part", "_t"]).select("v", "t")


def components(arcs: DataFrame, vs: DataFrame | None = None) -> DataFrame:
    """(v, comp): the least vertex reachable, by least-neighbour steps that also hang the vertex
    a label names, and pointer jumping, until no label changes."""
    arcs = written(normalise(arcs), "cc-arcs")
    all_v = vertices(arcs) if vs is None else vs.select("v").distinct()
    near = arcs.groupBy(F.col("src").alias("v")).agg(F.min("dst").alias("m"))
    label = written(all_v.join(near, "v", "left").select("v", F.least("v", F.coalesce("m", "v")).alias("comp")), "cc")
    while True:
        seen = arcs.join(label.select(F.col("v").alias("dst"), "comp"), "dst").groupBy(F.col("src").alias("v")).agg(F.min("comp").alias("c"))
        own = F.struct("v", F.least("comp", F.coalesce("c", "comp")).alias("comp"), F.col("comp").alias("was"))
        root = F.struct(F.col("comp").alias("v"), F.coalesce("c", "comp").alias("comp"), F.lit(None).cast("long").alias("was"))
        offers = label.join(seen, "v", "left").select(F.explode(F.array(own, root)).alias("o")).select("o.*")
        step = written(offers.groupBy("v").agg(F.min("comp").alias("comp"), F.max("was").alias("was")), "cc-hung")
        jump = step.select(F.col("v").alias("comp"), F.col("comp").alias("over"))
        step = written(step.join(jump, "comp").select("v", F.least("comp", "over").alias("comp"), "was"), "cc")
        label = step.select("v", "comp")
        if step.where("comp <> was").isEmpty():
            return label


def _roots(comps: DataFrame, seed: int) -> DataFrame:
    """One seeded root per component, with the seeded rank of the component."""
    pick = comps.groupBy("comp").agg(F.min(F.struct(u32(seed, "root", F.col("v")).alias("h"), "v")).alias("r"))
    ranked = rank_rows(pick.select("comp", F.col("r.v").alias("root"), u32(seed, "comp", F.col("comp")).alias("_h")), ["_h", "comp"], "crank")
    return ranked.select("comp", "root", "crank")


def bfs_levels(arcs: DataFrame, roots: DataFrame, most_rounds: int = 2000) -> DataFrame:
    """(v, level): hops from the nearest of `roots` (v)."""
    arcs = written(normalise(arcs), "bfs-arcs")
    frontier = written(roots.select("v", F.lit(0).alias("level")), "bfs")
    levels = [frontier]
    seen = frontier.select("v")
    for level in range(1, most_rounds):
        nxt = arcs.join(frontier.select(F.col("v").alias("src")), "src").select(F.col("dst").alias("v")).distinct()
        frontier = written(nxt.join(seen, "v", "left_anti").select("v", F.lit(level).alias("level")), "bfs")
        if frontier.isEmpty():
            break
        levels.append(frontier)
        seen = seen.union(frontier.select("v"))
    else:
        raise RuntimeError(f"breadth-first search not finished after {most_rounds} rounds")
    return reduce(DataFrame.union, levels)


_SEARCH = "v long, crank long, pos long"


def _search(kind: str, seed: int):
    """In-task queue or stack search over one component's arcs (src, dst, root, crank)."""

    def run(table):
        import pyarrow as pa

        from ..functions.rng import draw

        cols = table.to_pydict()
        near: dict[int, list[int]] = {}
        for s, d in zip(cols["src"], cols["dst"]):
            if d is not None:
                near.setdefault(s, []).append(d)
        for x in near.values():
            x.sort(key=lambda v: (draw(seed, None, v), v))
        root, crank = cols["root"][0], cols["crank"][0]
        out: list[int] = []
        seen = set()
        if kind == "bfs":
            out, seen = [root], {root}
            for v in out:
                for w in near.get(v, ()):
                    if w not in seen:
                        seen.add(w)
                        out.append(w)
        else:
            stack = [root]
            while stack:
                v = stack.pop()
                if v not in seen:
                    seen.add(v)
                    out.append(v)
                    stack += [w for w in reversed(near.get(v, ())) if w not in seen]
        return pa.table({"v": pa.array(out, pa.int64()), "crank": pa.array([crank] * len(out), pa.int64()), "pos": pa.array(range(len(out)), pa.int64())})

    return run


def _searched(arcs: DataFrame, vs: DataFrame, kind: str, seed: int) -> DataFrame:
    arcs = normalise(arcs)
    comps = components(arcs, vs)
    roots = _roots(comps, seed)
    rows = comps.join(arcs.withColumnRenamed("src", "v"), "v", "left").join(roots, "comp")
    rows = rows.select("comp", F.col("v").alias("src"), "dst", "root", "crank")
    found = rows.groupBy("comp").applyInArrow(_search(kind, seed), _SEARCH)
    return rank_rows(found, ["crank", "pos"]).select("v", "t")


def order_dfs(arcs: DataFrame, vs: DataFrame, seed: int = 42, mode: str = "exact") -> DataFrame:
    """Depth-first: exact within each component (components in parallel), or the preorder of
    the breadth-first tree (`tree`), which is no true depth-first order but needs no task to
    hold a component."""
    if mode == "exact":
        return _searched(arcs, vs, "dfs", seed)
    return _tree_preorder(arcs, vs, seed)


def order_bfs(arcs: DataFrame, vs: DataFrame, seed: int = 42, mode: str = "levels") -> DataFrame:
    """Breadth-first queue order from a seeded root per component, components in seeded order.

    `levels` advances all components one hop per round with joins; `exact` runs a queue per
    component in one task.  Both give the same order.
    """
    if mode == "exact":
        return _searched(arcs, vs, "bfs", seed)
    return rank_rows(_bfs_tree(arcs, vs, seed), ["crank", "level", "pos"]).select("v", "t")


def _bfs_tree(arcs: DataFrame, vs: DataFrame, seed: int, most_rounds: int = 2000) -> DataFrame:
    """(v, parent, crank, level, pos): pos orders a component's level by the parent's place,
    then by hash, as a queue does."""
    arcs = written(normalise(arcs), "bfs-arcs")
    roots = _roots(components(arcs, vs), seed)
    frontier = roots.select(
        F.col("root").alias("v"), F.lit(None).cast("long").alias("parent"), "crank", F.lit(0).alias("level"), F.lit(1).cast("long").alias("pos")
    )
    frontier = written(frontier, "bfs")
    levels, seen = [frontier], frontier.select("v")
    for level in range(1, most_rounds):
        reach = arcs.join(frontier.select(F.col("v").alias("src"), "crank", "pos"), "src")
        best = reach.groupBy(F.col("dst").alias("v")).agg(F.min(F.struct("pos", F.col("src").alias("parent"), "crank")).alias("b"))
        new = best.join(seen, "v", "left_anti").select("v", "b.parent", "b.crank", F.lit(level).alias("level"), F.col("b.pos").alias("_pp"), u32(seed, None, F.col("v")).alias("_h"))
        new = rank_rows(written(new, "bfs-new"), ["crank", "_pp", "_h", "v"], "pos")
        frontier = written(new.select("v", "parent", "crank", "level", "pos"), "bfs")
        if frontier.isEmpty():
            break
        levels.append(frontier)
        seen = seen.union(frontier.select("v"))
    else:
        raise RuntimeError(f"breadth-first search not finished after {most_rounds} rounds")
    return reduce(DataFrame.union, levels)


def _tree_preorder(arcs: DataFrame, vs: DataFrame, seed: int) -> DataFrame:
    tree = written(_bfs_tree(arcs, vs, seed), "tree")
    deepest = tree.agg(F.max("level")).first()[0] or 0
    sizes = tree.where(F.col("level") == deepest).select("v", "parent", F.lit(1).cast("long").alias("size"))
    done = [sizes]
    for level in range(deepest - 1, -1, -1):  # subtree sizes from the deepest level up
        below = done[-1].groupBy(F.col("parent").alias("v")).agg(F.sum("size").alias("s"))
        here = tree.where(F.col("level") == level).select("v", "parent")
        done.append(written(here.join(below, "v", "left").select("v", "parent", (F.coalesce("s", F.lit(0)) + 1).alias("size")), "sizes"))
    size = written(reduce(DataFrame.union, done).select("v", "size"), "sizes")
    kids = tree.join(size, "v")
    before = Window.partitionBy("parent").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    kids = written(kids.withColumn("skip", F.when(F.col("level") > 0, F.coalesce(F.sum("size").over(before), F.lit(0)))), "kids")
    place = kids.where("level = 0").select("v", "crank", F.lit(0).cast("long").alias("pre"))
    out = [place]
    for level in range(1, deepest + 1):  # places from the root down
        here = kids.where(F.col("level") == level).select("v", "crank", "parent", "skip")
        up = out[-1].select(F.col("v").alias("parent"), F.col("pre").alias("pp"))
        out.append(written(here.join(up, "parent").select("v", "crank", (F.col("pp") + 1 + F.col("skip")).alias("pre")), "places"))
    return rank_rows(reduce(DataFrame.union, out), ["crank", "pre"]).select("v", "t")


def order_crawl(arcs: DataFrame, group_of: DataFrame, seed: int = 42) -> DataFrame:
    """As crawlers do: breadth-first over groups (v, grp), depth-first inside each."""
    far = arcs.join(group_of.select(F.col("v").alias("src"), F.col("grp").alias("g1")), "src").join(
        group_of.select(F.col("v").alias("dst"), F.col("grp").alias("g2")), "dst"
    )
    groups = group_of.select(F.col("grp").alias("v")).distinct()
    outer = order_bfs(far.where("g1 <> g2").select(F.col("g1").alias("src"), F.col("g2").alias("dst")), groups, seed)
    inner = order_dfs(far.where("g1 = g2").select("src", "dst"), group_of.select("v"), seed)
    both = group_of.join(outer.select(F.col("v").alias("grp"), F.col("t").alias("gt")), "grp").join(inner.withColumnRenamed("t", "vt"), "v")
    return rank_rows(both.select("v", "gt", "vt"), ["gt", "vt"]).select("v", "t")
