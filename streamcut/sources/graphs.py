"""Graphs from the given tables, as undirected edges (src < dst) or directed arcs.

Bipartite ids: left key * 2, right key * 2 + 1.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def _t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def normalise(arcs: DataFrame) -> DataFrame:
    """Both directions of every arc, no loops, no repeats: a vertex comes with all its edges."""
    one = arcs.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src <> dst")
    return one.union(one.select("dst", "src")).distinct()


def undirected(arcs: DataFrame) -> DataFrame:
    """Every edge once, from the smaller to the larger end."""
    one = arcs.where("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"))
    return one.distinct()


def vertices(arcs: DataFrame) -> DataFrame:
    return arcs.select(F.col("src").alias("v")).union(arcs.select("dst")).distinct()


def _left(key: Column) -> Column:
    return key.cast("long") * 2


def _right(key: Column) -> Column:
    return key.cast("long") * 2 + 1


def _pairs(df: DataFrame, a: Column, b: Column) -> DataFrame:
    return df.select(_left(a).alias("src"), _right(b).alias("dst")).distinct()


def part_lattice(spark, sf, width: int = 50) -> DataFrame:
    """Part keys on a grid of `width` columns: right, down and diagonal neighbours."""
    p = _t(spark, sf, "part").select(F.col("p_partkey").alias("src"))
    inner = F.pmod("src", F.lit(width)) < width - 1
    steps = F.filter(
        F.array(F.when(inner, F.lit(1)), F.lit(width), F.when(inner, F.lit(width + 1))), lambda s: s.isNotNull()
    )
    reach = p.select("src", F.explode(steps).alias("s")).select("src", (F.col("src") + F.col("s")).alias("dst"))
    return reach.join(p.select(F.col("src").alias("dst")), "dst", "left_semi").select("src", "dst")


def event_mesh(spark, sf) -> DataFrame:
    """Events to the next event of all, and to the next of their user."""
    from ..operators.orders import rank_rows

    e = _t(spark, sf, "events").select("event_id", "ts", "user_id")
    ranked = rank_rows(e, ["ts", "event_id"], "r").select("event_id", "r")
    line = ranked.join(ranked.select((F.col("r") - 1).alias("r"), F.col("event_id").alias("nxt")), "r").select("event_id", "nxt")
    own = Window.partitionBy("user_id").orderBy("ts", "event_id")
    mine = e.select("event_id", F.lead("event_id").over(own).alias("nxt")).where("nxt is not null")
    both = line.union(mine)
    return undirected(both.select(F.col("event_id").alias("src"), F.col("nxt").alias("dst")))


def part_copurchase(spark, sf) -> DataFrame:
    """Two parts in one order; orders hold a handful of lines, so the self-join stays small."""
    li = _t(spark, sf, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = li.select("l_orderkey", F.col("l_partkey").alias("dst"))
    return li.join(other, "l_orderkey").where("l_partkey < dst").select(F.col("l_partkey").alias("src"), "dst").distinct()


def _sales(spark, sf) -> DataFrame:
    li = _t(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    return li.join(_t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")


def cust_supp(spark, sf) -> DataFrame:
    return _pairs(_sales(spark, sf), F.col("o_custkey"), F.col("l_suppkey"))


def cust_part(spark, sf) -> DataFrame:
    return _pairs(_sales(spark, sf), F.col("o_custkey"), F.col("l_partkey"))


def part_supp(spark, sf) -> DataFrame:
    return _pairs(_t(spark, sf, "lineitem"), F.col("l_partkey"), F.col("l_suppkey"))


def order_part(spark, sf) -> DataFrame:
    return _pairs(_t(spark, sf, "lineitem"), F.col("l_orderkey"), F.col("l_partkey"))


def user_follow(spark, sf) -> DataFrame:
    """Users to the next acting user."""
    from ..operators.orders import rank_rows

    e = rank_rows(_t(spark, sf, "events").select("event_id", "ts", "user_id"), ["ts", "event_id"], "r").select("r", "user_id")
    nxt = e.select((F.col("r") - 1).alias("r"), F.col("user_id").alias("nxt"))
    both = e.join(nxt, "r").where("user_id <> nxt")
    return undirected(both.select(F.col("user_id").alias("src"), F.col("nxt").alias("dst")))


def _links(spark, sf) -> DataFrame:
    p = _t(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return p.distinct()


def dense_ids(df: DataFrame, col: str, name: str) -> DataFrame:
    """(col, name): numbers from 0 for the distinct strings, in their order."""
    from ..operators.orders import rank_rows

    return rank_rows(df.select(col).distinct(), [col], "_r").select(col, (F.col("_r") - 1).alias(name))


def page_links(spark, sf) -> DataFrame:
    """Pages to the distinct targets of their links."""
    links = _links(spark, sf)
    return links.join(dense_ids(links, "href", "h"), "href").select(_left(F.col("page_id")).alias("src"), _right(F.col("h")).alias("dst"))


def _hosts(spark, sf) -> DataFrame:
    return _t(spark, sf, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]*)", 1).alias("host"))


def page_hosts(spark, sf) -> DataFrame:
    hosts = _hosts(spark, sf)
    return hosts.join(dense_ids(hosts, "host", "h"), "host").select(_left(F.col("page_id")).alias("src"), _right(F.col("h")).alias("dst"))


def doc_shared_lines(spark, sf, least: int = 2, most: int = 20) -> DataFrame:
    """Documents sharing a line that 2 to 20 documents hold."""
    lines = _t(spark, sf, "documents").select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line"))
    lines = lines.where(F.length(F.trim("line")) > 0).select("doc_id", F.md5("line").alias("line"))
    some = lines.groupBy("line").agg(F.count("*").alias("m")).where(F.col("m").between(least, most)).select("line")
    held = lines.join(some, "line")
    pairs = held.join(held.select("line", F.col("doc_id").alias("dst")), "line").where("doc_id < dst")
    return pairs.select(F.col("doc_id").alias("src"), "dst").distinct()


#: Vectors in a block; a pair of blocks is compared as one matrix product.
KNN_BLOCK = 2048


def _packed(batches):
    """Blocks of at most KNN_BLOCK unit vectors: ids and the matrix as bytes."""
    for batch in batches:
        for at in range(0, batch.num_rows, KNN_BLOCK):
            some = batch.slice(at, KNN_BLOCK)
            x = np.array(some.column(1).to_pylist(), dtype=np.float64)
            with np.errstate(invalid="ignore", divide="ignore"):
                x = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
            ids = some.column(0).to_numpy().astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array([ids.tobytes()], pa.binary()), pa.array([x.tobytes()], pa.binary())], names=["ids", "x"])


def _block_nearest(k: int):
    """The k nearest in one block of each vector of another, with all that tie or nearly do."""

    def run(batches):
        for batch in batches:
            for a, x, b, y in zip(*(c.to_pylist() for c in batch.columns)):
                a, b = np.frombuffer(a, np.int64), np.frombuffer(b, np.int64)
                s = np.frombuffer(x).reshape(len(a), -1) @ np.frombuffer(y).reshape(len(b), -1).T
                s[np.isnan(s) | (a[:, None] == b[None, :])] = -np.inf
                least = np.full(len(a), -np.inf) if len(b) <= k else np.partition(s, len(b) - k, axis=1)[:, len(b) - k]
                i, j = np.nonzero((s >= least[:, None] - 1e-8) & np.isfinite(s))
                # of what ties after rounding, the k least ids suffice
                order = np.lexsort((b[j], -np.round(s[i, j], 9), i))
                i, j = i[order], j[order]
                stay = np.arange(len(i)) - np.searchsorted(i, i) < k
                i, j = i[stay], j[stay]
                cols = [pa.array(a[i]), pa.array(b[j]), pa.array(np.round(s[i, j], 9))]
                yield pa.RecordBatch.from_arrays(cols, names=["vec_id", "w", "s"])

    return run


def nearest(e: DataFrame, k: int = 8) -> DataFrame:
    """(vec_id, w, s, r): the k nearest others of every vector by cosine, exactly, ties by id.

    Blocks meet in pairs, each pair keeps k per vector, and the best of these are ranked.
    """
    from ..plans.tables import written

    rows = e.where("vec_id is not null and embedding is not null").select(F.col("vec_id").cast("long"), F.col("embedding").cast("array<double>"))
    blocks = written(rows.mapInArrow(_packed, "ids binary, x binary"), "knn-blocks")
    tasks = max(8, int(e.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    mine = blocks.repartition(tasks)
    pairs = mine.crossJoin(blocks.select(F.col("ids").alias("ids2"), F.col("x").alias("x2")))
    near = pairs.mapInArrow(_block_nearest(k), "vec_id long, w long, s double")
    best = Window.partitionBy("vec_id").orderBy(F.desc("s"), "w")
    return near.withColumn("r", F.row_number().over(best)).where(F.col("r") <= k)


def vec_knn(spark, sf, k: int = 8) -> DataFrame:
    """The k nearest by cosine, symmetrised."""
    top = nearest(_t(spark, sf, "embeddings"), k)
    return undirected(top.select(F.col("vec_id").alias("src"), F.col("w").alias("dst")))


def geo_tree(spark, sf) -> DataFrame:
    """Orders to customers to nations to regions; ids are key * 4 + kind."""
    level = lambda df, a, ka, b, kb: df.select((F.col(a) * 4 + ka).cast("long").alias("src"), (F.col(b) * 4 + kb).cast("long").alias("dst"))
    o = level(_t(spark, sf, "orders"), "o_orderkey", 0, "o_custkey", 1)
    c = level(_t(spark, sf, "customer"), "c_custkey", 1, "c_nationkey", 2)
    n = level(_t(spark, sf, "nation"), "n_nationkey", 2, "n_regionkey", 3)
    return o.union(c).union(n)


def turn_paths(spark, sf) -> DataFrame:
    """Turns of a conversation one after another; ids are conversation * 1000 + turn."""
    c = _t(spark, sf, "conversations").select("conv_id", "turn")
    nxt = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    ends = c.withColumn("nxt", nxt).where("nxt is not null")
    return ends.select((F.col("conv_id") * 1000 + F.col("turn")).alias("src"), (F.col("conv_id") * 1000 + F.col("nxt")).alias("dst"))


def order_lines(spark, sf) -> DataFrame:
    """Orders to their lines, numbered by order, line number and part; lines of one number, which
    part keys from a million on allow, are one vertex."""
    li = _t(spark, sf, "lineitem")
    line = F.col("l_orderkey") * 100_000_000 + F.col("l_linenumber").cast("long") * 1_000_000 + F.col("l_partkey")
    return li.select(_left(F.col("l_orderkey")).alias("src"), (line.cast("long") * 2 + 1).alias("dst")).distinct()


def cycle(spark, sf) -> DataFrame:
    """Part key p to (p + 1) mod n."""
    p = _t(spark, sf, "part").select(F.col("p_partkey").alias("src"))
    n = p.count()
    return undirected(p.select("src", F.pmod(F.col("src") + 1, F.lit(n)).alias("dst")))


def user_keys(spark, sf) -> DataFrame:
    e = _t(spark, sf, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k")).where("k is not null")
    return _pairs(e, F.col("user_id"), F.col("k"))


BUILDERS = {
    "part_lattice": part_lattice, "event_mesh": event_mesh, "part_copurchase": part_copurchase, "cust_supp": cust_supp,
    "cust_part": cust_part, "part_supp": part_supp, "order_part": order_part, "user_follow": user_follow,
    "page_links": page_links, "page_hosts": page_hosts, "doc_shared_lines": doc_shared_lines, "vec_knn": vec_knn,
    "geo_tree": geo_tree, "turn_paths": turn_paths, "order_lines": order_lines, "cycle": cycle, "user_keys": user_keys,
}
FAMILY = {
    "part_lattice": "mesh", "event_mesh": "mesh", "part_copurchase": "social", "cust_supp": "social", "cust_part": "social",
    "part_supp": "affiliation", "order_part": "affiliation", "user_follow": "protein", "page_links": "web", "page_hosts": "web",
    "doc_shared_lines": "citation", "vec_knn": "geometric", "geo_tree": "tree", "turn_paths": "tree", "order_lines": "tree",
    "cycle": "cycle", "user_keys": "affiliation",
}


def edges(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return BUILDERS[name](spark, sf)
