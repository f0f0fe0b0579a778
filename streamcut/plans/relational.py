"""The relational operators a user of the methods needs around them, each as one query."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.rng import u32
from ..functions.weights import w_linear
from ..sources.graphs import nearest
from .tables import written


def _t(spark, sf, name) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def scan_filter_project(spark, sf):
    li = _t(spark, sf, "lineitem").where((F.col("l_returnflag") == "R") & F.col("l_discount").between(0.05, 0.07))
    return li.select(F.col("l_orderkey").alias("src"), F.col("l_partkey").alias("dst"))


def join_inner(spark, sf):
    """Trade between nations: lines by nation of customer and supplier."""
    nation = _t(spark, sf, "nation").select("n_nationkey", "n_name")  # 25 rows by definition of the schema
    li = _t(spark, sf, "lineitem").select("l_orderkey", "l_suppkey")
    o = _t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey").alias("c_custkey"))
    c = _t(spark, sf, "customer").select("c_custkey", "c_nationkey")
    s = _t(spark, sf, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    both = li.join(o, "l_orderkey").join(c, "c_custkey").join(s, "l_suppkey").where("c_nationkey <> s_nationkey")
    both = both.groupBy("c_nationkey", "s_nationkey").agg(F.count("*").alias("arcs"))
    buyer = nation.select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("buyer"))
    seller = nation.select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_name").alias("seller"))
    return both.join(buyer, "c_nationkey").join(seller, "s_nationkey").select("buyer", "seller", "arcs")


def join_left(spark, sf):
    """Orders without lines: isolated vertices."""
    lines = _t(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"))
    o = _t(spark, sf, "orders").select("o_orderkey").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return o.where("n is null").select("o_orderkey")


def _with_part_zero(spark, sf):
    li = _t(spark, sf, "lineitem")
    zero = li.where("l_partkey = 0").select("l_orderkey").distinct()
    return li.join(zero, "l_orderkey", "left_semi").select("l_partkey").distinct()


def join_semi(spark, sf):
    """Parts bought together with part 0."""
    return _t(spark, sf, "part").select("p_partkey").join(_with_part_zero(spark, sf), F.col("p_partkey") == F.col("l_partkey"), "left_semi")


def join_anti(spark, sf):
    """Parts never bought together with part 0."""
    return _t(spark, sf, "part").select("p_partkey").join(_with_part_zero(spark, sf), F.col("p_partkey") == F.col("l_partkey"), "left_anti")


def join_full(spark, sf):
    """Two placements compared per vertex."""
    p = _t(spark, sf, "part").select(F.col("p_partkey").alias("v"))
    a = p.where("v % 3 <> 0").select("v", F.pmod("v", F.lit(4)).cast("int").alias("a"))
    b = p.where("v % 5 <> 0").select("v", F.floor(F.col("v") / 500).cast("int").alias("b"))
    state = F.when(F.col("a").isNull() | F.col("b").isNull(), "missing").when(F.col("a") == F.col("b"), "same").otherwise("moved")
    return a.join(b, "v", "full").groupBy(state.alias("state")).agg(F.count("*").alias("n"))


def join_theta(spark, sf):
    """Parts whose price lies within 1 below that of a part of the same brand and size."""
    p = _t(spark, sf, "part").select("p_partkey", "p_brand", "p_size", "p_retailprice")
    q = p.select(F.col("p_partkey").alias("q_partkey"), "p_brand", "p_size", F.col("p_retailprice").alias("q_price"))
    both = p.join(q, ["p_brand", "p_size"]).where((F.col("q_price") < F.col("p_retailprice")) & (F.col("q_price") >= F.col("p_retailprice") - 100))
    return both.select("p_partkey", "q_partkey")


def join_interval(spark, sf, minutes: int = 5):
    """Events of other users within some minutes after an event of each user.

    A user's reach is merged to intervals without overlap; the events in one are the difference of
    two running counts over the seconds, so no pair of events is made.  A user's own events all
    lie in the user's reach and are taken off.  Event ids of several rows are paired, as they count once.
    """
    width = minutes * 60
    e = _t(spark, sf, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("s"))
    e = e.where("event_id is not null and user_id is not null and s is not null").distinct()
    rows = F.count("*").over(Window.partitionBy("event_id"))
    e = written(e.withColumn("rows", rows), "interval-events")
    once = e.where("rows = 1")
    line = Window.partitionBy("user_id").orderBy("s")
    starts = e.select("user_id", "s").distinct().withColumn("new", F.coalesce(F.col("s") - F.lag("s").over(line) > width, F.lit(True)).cast("int"))
    reach = starts.withColumn("piece", F.sum("new").over(line)).groupBy("user_id", "piece").agg(F.min("s").alias("lo"), (F.max("s") + width).alias("hi"))
    reach = written(reach.select("user_id", "lo", "hi"), "interval-reach")

    ends = reach.select(F.explode(F.array(F.col("lo") - 1, F.col("hi"))).alias("s"), F.lit(0).alias("c"))
    seconds = once.select("s", F.lit(1).alias("c")).union(ends).groupBy("s").agg(F.sum("c").alias("c"))
    seconds = seconds.withColumn("day", F.floor(F.col("s") / 86400))
    inner = Window.partitionBy("day").orderBy("s")  # at most a row a second
    days = seconds.groupBy("day").agg(F.sum("c").alias("c"))
    days = days.select("day", (F.sum("c").over(Window.orderBy("day")) - F.col("c")).alias("before"))  # a row a day
    upto = seconds.withColumn("n", F.sum("c").over(inner)).join(F.broadcast(days), "day").select("s", (F.col("n") + F.col("before")).alias("n"))
    upto = written(upto, "interval-upto")
    low, high = (upto.select(F.col("s").alias(x), F.col("n").alias(f"n_{x}")) for x in ("at", "hi"))
    met = reach.withColumn("at", F.col("lo") - 1).join(low, "at").join(high, "hi").select("user_id", (F.col("n_hi") - F.col("n_at")).alias("near"))
    near = met.union(once.select("user_id", F.lit(-1).cast("long")))

    many = e.where("rows > 1")
    if not many.isEmpty():
        bucket = F.floor(F.col("s") / width)
        a = e.select("event_id", "user_id", "s", bucket.alias("b"))
        z = many.select(F.col("event_id").alias("e2"), F.col("user_id").alias("u2"), F.col("s").alias("s2"), F.explode(F.array(bucket, bucket - 1)).alias("b"))
        pairs = a.join(z, "b").where((F.col("s2") >= F.col("s")) & (F.col("s2") - F.col("s") <= width) & (F.col("event_id") != F.col("e2")) & (F.col("user_id") != F.col("u2")))
        near = near.union(pairs.select("user_id", "e2").distinct().select("user_id", F.lit(1).cast("long")))
    return near.groupBy("user_id").agg(F.sum("near").alias("near")).where("near > 0")


def join_asof(spark, sf):
    """Each event with the latest earlier purchase of its user."""
    e = _t(spark, sf, "events").select("event_id", "user_id", "ts", "event_type")
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return e.select("event_id", F.last(bought, ignorenulls=True).over(before).alias("purchase_id"))


def join_cross_knn(spark, sf):
    """Every vector's similarity to its nearest other, by cosine, in blocks."""
    near = nearest(_t(spark, sf, "embeddings"), 1)
    return near.select(F.col("vec_id").alias("q"), F.round("s", 6).alias("similarity"))


def join_knn(spark, sf, k: int = 8):
    """Every vector with its k nearest others, by cosine, exactly."""
    near = nearest(_t(spark, sf, "embeddings"), k)
    return near.select(F.col("vec_id").alias("q"), F.col("r").alias("place"), F.col("w").alias("vec_id"), F.round("s", 9).alias("similarity"))


def agg_distinct(spark, sf):
    """Distinct suppliers per customer."""
    o = _t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return _t(spark, sf, "lineitem").join(o, "l_orderkey").groupBy("o_custkey").agg(F.countDistinct("l_suppkey").alias("suppliers"))


def _sales(spark, sf):
    o = _t(spark, sf, "orders").select("o_custkey", "o_orderstatus")
    c = _t(spark, sf, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey", "c_mktsegment")
    n = _t(spark, sf, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_regionkey")
    r = _t(spark, sf, "region").select(F.col("r_regionkey").alias("n_regionkey"), "r_name")
    return o.join(c, "o_custkey").join(n, "c_nationkey").join(r, "n_regionkey")


def agg_rollup(spark, sf):
    return _sales(spark, sf).rollup("r_name", "c_mktsegment").agg(F.count("*").alias("orders"))


def agg_cube(spark, sf):
    return _sales(spark, sf).cube("r_name", "o_orderstatus").agg(F.count("*").alias("orders"))


def agg_sets(spark, sf):
    s = _sales(spark, sf)
    return s.groupingSets([[F.col("r_name")], [F.col("c_mktsegment")]], F.col("r_name"), F.col("c_mktsegment")).agg(F.count("*").alias("orders"))


def pivot(spark, sf):
    return _sales(spark, sf).groupBy("r_name").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).select("r_name", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in "FOP"])


def window_rank(spark, sf):
    """Customers by number of orders within their nation."""
    n = _t(spark, sf, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))
    c = _t(spark, sf, "customer").join(n, F.col("c_custkey") == F.col("o_custkey"))
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("n"), "c_custkey")
    return c.select("c_custkey", F.rank().over(Window.partitionBy("c_nationkey").orderBy(F.desc("n"))).alias("rank"), F.row_number().over(w).alias("place"), F.ntile(4).over(w).alias("quarter"))


def window_frame(spark, sf):
    """Mean value of an event and the two before it, per user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return _t(spark, sf, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("mean3"))


def window_lead(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, sf, "events").select("event_id", F.lead("event_id").over(w).alias("nxt"), F.lag("event_id").over(w).alias("prv"))


def topk(spark, sf):
    """Ten parts on most lines."""
    return _t(spark, sf, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").limit(10)


def _pairs(spark, sf, flag):
    li = _t(spark, sf, "lineitem").where(F.col("l_returnflag") == flag)
    return li.select("l_partkey", "l_suppkey").distinct()


def set_union(spark, sf):
    return _pairs(spark, sf, "A").union(_pairs(spark, sf, "R")).distinct()


def set_intersect(spark, sf):
    return _pairs(spark, sf, "A").intersect(_pairs(spark, sf, "R"))


def set_except(spark, sf):
    return _pairs(spark, sf, "A").exceptAll(_pairs(spark, sf, "R"))


def json_keys(spark, sf):
    e = _t(spark, sf, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return e.where("k is not null").groupBy("k").agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"))


def regex_links(spark, sf):
    p = _t(spark, sf, "pages")
    return p.select("page_id", F.regexp_extract("url", "^[a-z]+://([^/]*)", 1).alias("host"), F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).cast("long").alias("links"))


def text_shingles(spark, sf):
    """Lines that several documents hold, by their digest."""
    lines = _t(spark, sf, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length(F.trim("line")) > 0)
    return lines.groupBy(F.md5("line").alias("line")).agg(F.countDistinct("doc_id").alias("documents")).where("documents > 1")


def date_growth(spark, sf):
    """Arcs per month of the order."""
    o = _t(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.date_format("o_orderdate", "yyyy-MM").alias("month"))
    return _t(spark, sf, "lineitem").join(o, "l_orderkey").groupBy("month").agg(F.count("*").alias("arcs"))


def array_map(spark, sf):
    """Suppliers of a part as a sorted list: its length, ends, and how many fall to each part of 4."""
    s = _t(spark, sf, "lineitem").groupBy("l_partkey").agg(F.array_sort(F.collect_set("l_suppkey")).alias("s"))
    held = F.map_from_entries(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: F.struct(i, F.size(F.filter("s", lambda x: x % 4 == i)))))
    return s.select("l_partkey", F.size("s").cast("long").alias("n"), F.element_at("s", 1).alias("first"), F.element_at("s", -1).alias("last"), held[0].cast("long").alias("in_part_0"))


def udf_weight(spark, sf):
    """The linear penalty by a Python function: suppliers filled with their lines, the largest full."""
    weigh = F.udf(w_linear, "double")
    n = _t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("size"))
    both = n.crossJoin(F.broadcast(n.agg(F.max("size").alias("capacity"))))  # a row
    return both.select("l_suppkey", "size", F.round(weigh("size", "capacity"), 6).alias("weight"))


def pandas_udf_gini(spark, sf):
    """Evenness of line counts per supplier: Gini coefficient by a grouped pandas function."""

    @F.pandas_udf("double")
    def gini(x: pd.Series) -> float:
        v = x.sort_values().to_numpy(dtype=float)
        n = len(v)
        return float((2 * (v * range(1, n + 1)).sum() / (n * v.sum()) - (n + 1) / n) if n and v.sum() else 0.0)

    n = _t(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"))
    return n.agg(F.round(gini("n"), 6).alias("gini"))


def sample(spark, sf):
    """One arc in ten by a portable draw, and the cut that it estimates."""
    li = _t(spark, sf, "lineitem").select("l_partkey", "l_suppkey").distinct()
    picked = li.where(u32(42, "sample", F.col("l_partkey"), F.col("l_suppkey")) < 429496730)
    return picked.agg(F.count("*").alias("arcs"), F.round(F.avg((F.col("l_partkey") % 4 != F.col("l_suppkey") % 4).cast("double")), 6).alias("cut_frac"))


OPS = {
    "op_scan_filter_project": scan_filter_project, "op_join_inner": join_inner, "op_join_left": join_left, "op_join_semi": join_semi,
    "op_join_anti": join_anti, "op_join_full": join_full, "op_join_theta": join_theta, "op_join_interval": join_interval,
    "op_join_asof": join_asof, "op_join_cross_knn": join_cross_knn, "op_join_knn": join_knn, "op_agg_distinct": agg_distinct, "op_agg_rollup": agg_rollup,
    "op_agg_cube": agg_cube, "op_agg_sets": agg_sets, "op_pivot": pivot, "op_window_rank": window_rank, "op_window_frame": window_frame,
    "op_window_lead": window_lead, "op_topk": topk, "op_set_union": set_union, "op_set_intersect": set_intersect,
    "op_set_except": set_except, "op_json": json_keys, "op_regex": regex_links, "op_text_shingles": text_shingles,
    "op_date": date_growth, "op_array_map": array_map, "op_udf": udf_weight, "op_pandas_udf": pandas_udf_gini, "op_sample": sample,
}

_SALES = """orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"""
_ZERO = """SELECT l_partkey FROM lineitem WHERE l_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_partkey = 0)"""
_A, _R = (f"SELECT DISTINCT l_partkey, l_suppkey FROM lineitem WHERE l_returnflag = '{f}'" for f in "AR")

SQL = {
    "op_scan_filter_project": "SELECT l_orderkey AS src, l_partkey AS dst FROM lineitem WHERE l_returnflag = 'R' AND l_discount BETWEEN 0.05::DOUBLE AND 0.07::DOUBLE",
    "op_join_inner": """SELECT b.n_name AS buyer, s.n_name AS seller, count(*) AS arcs FROM lineitem JOIN orders ON o_orderkey = l_orderkey
        JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey JOIN nation b ON b.n_nationkey = c_nationkey
        JOIN nation s ON s.n_nationkey = s_nationkey WHERE c_nationkey <> s_nationkey GROUP BY ALL""",
    "op_join_left": "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "op_join_semi": f"SELECT p_partkey FROM part WHERE p_partkey IN ({_ZERO})",
    "op_join_anti": f"SELECT p_partkey FROM part WHERE p_partkey NOT IN ({_ZERO})",
    "op_join_full": """SELECT CASE WHEN a IS NULL OR b IS NULL THEN 'missing' WHEN a = b THEN 'same' ELSE 'moved' END AS state, count(*) AS n FROM
        (SELECT p_partkey AS v, p_partkey % 4 AS a FROM part WHERE p_partkey % 3 <> 0) FULL JOIN
        (SELECT p_partkey AS v, p_partkey // 500 AS b FROM part WHERE p_partkey % 5 <> 0) USING (v) GROUP BY 1""",
    "op_join_theta": """SELECT p.p_partkey, q.p_partkey AS q_partkey FROM part p JOIN part q USING (p_brand, p_size)
        WHERE q.p_retailprice < p.p_retailprice AND q.p_retailprice >= p.p_retailprice - 100""",
    "op_join_interval": """SELECT a.user_id, count(DISTINCT b.event_id) AS near FROM
        (SELECT *, floor(epoch(ts))::BIGINT AS s FROM events) a JOIN (SELECT *, floor(epoch(ts))::BIGINT AS s FROM events) b
        ON b.s BETWEEN a.s AND a.s + 300 WHERE a.event_id <> b.event_id AND a.user_id <> b.user_id GROUP BY a.user_id""",
    "op_join_asof": """SELECT event_id, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS)
        OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS purchase_id FROM events""",
    "op_join_cross_knn": """SELECT q.vec_id AS q, max(round(list_cosine_similarity(q.embedding::DOUBLE[], e.embedding::DOUBLE[]), 6)) AS similarity
        FROM embeddings q JOIN embeddings e ON q.vec_id <> e.vec_id GROUP BY 1""",
    "op_join_knn": """WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings)
        SELECT a.vec_id AS q, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(a.x, b.x) DESC, b.vec_id) AS place,
               b.vec_id, round(list_cosine_similarity(a.x, b.x), 9) AS similarity
        FROM e a JOIN e b ON a.vec_id <> b.vec_id QUALIFY place <= 8""",
    "op_agg_distinct": "SELECT o_custkey, count(DISTINCT l_suppkey) AS suppliers FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1",
    "op_agg_rollup": f"SELECT r_name, c_mktsegment, count(*) AS orders FROM {_SALES} GROUP BY ROLLUP (r_name, c_mktsegment)",
    "op_agg_cube": f"SELECT r_name, o_orderstatus, count(*) AS orders FROM {_SALES} GROUP BY CUBE (r_name, o_orderstatus)",
    "op_agg_sets": f"SELECT r_name, c_mktsegment, count(*) AS orders FROM {_SALES} GROUP BY GROUPING SETS ((r_name), (c_mktsegment))",
    "op_pivot": f"SELECT r_name, {', '.join(f'''count(*) FILTER (o_orderstatus = '{c}') AS {c.lower()}''' for c in 'FOP')} FROM {_SALES} GROUP BY r_name",
    "op_window_rank": """SELECT c_custkey, rank() OVER (PARTITION BY c_nationkey ORDER BY n DESC)::INT AS rank,
        row_number() OVER w::INT AS place, ntile(4) OVER w::INT AS quarter FROM
        customer JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey WINDOW w AS (PARTITION BY c_nationkey ORDER BY n DESC, c_custkey)""",
    "op_window_frame": "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS mean3 FROM events",
    "op_window_lead": "SELECT event_id, lead(event_id) OVER w AS nxt, lag(event_id) OVER w AS prv FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "op_topk": "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY 1 ORDER BY n DESC, l_partkey LIMIT 10",
    "op_set_union": f"{_A} UNION {_R}",
    "op_set_intersect": f"{_A} INTERSECT {_R}",
    "op_set_except": f"{_A} EXCEPT {_R}",
    "op_json": """SELECT k, count(*) AS n, count(DISTINCT user_id) AS users FROM
        (SELECT user_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events) WHERE k IS NOT NULL GROUP BY k""",
    "op_regex": """SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]*)', 1) AS host, len(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS links FROM pages""",
    "op_text_shingles": """SELECT md5(line) AS line, count(DISTINCT doc_id) AS documents FROM
        (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) > 0 GROUP BY 1 HAVING count(DISTINCT doc_id) > 1""",
    "op_date": "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS arcs FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1",
    "op_array_map": """SELECT l_partkey, len(s) AS n, s[1] AS first, s[-1] AS last, len(list_filter(s, lambda x: x % 4 = 0)) AS in_part_0 FROM
        (SELECT l_partkey, list_sort(list(DISTINCT l_suppkey)) AS s FROM lineitem GROUP BY 1)""",
    "op_udf": """SELECT l_suppkey, n AS size, round((max(n) OVER () - n) / (max(n) OVER ())::DOUBLE, 6) AS weight FROM
        (SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1)""",
    "op_pandas_udf": """SELECT round(2 * sum(n * r)::DOUBLE / (max(r) * sum(n)) - (max(r) + 1) / max(r)::DOUBLE, 6) AS gini FROM
        (SELECT n, row_number() OVER (ORDER BY n) AS r FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_suppkey))""",
    "op_sample": """SELECT count(*) AS arcs, round(avg((l_partkey % 4 <> l_suppkey % 4)::INT), 6) AS cut_frac FROM
        (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) WHERE ('0x' || substr(md5('42:sample:' || l_partkey || ':' || l_suppkey), 1, 8))::BIGINT < 429496730""",
}


def queries() -> dict:
    return dict(OPS)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
